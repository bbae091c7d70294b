"""Layouts: rows written to blocks, and the catalog that says what each block can hold.

A block is a unit of storage: the folder ``batch=K/day=D/block=B`` of a version holds its rows and nothing else, in
one file.  A scan that is told which blocks to read opens no other file.  A write of more than ``FILES`` blocks has
neighbouring blocks of a day share a file instead, in order, named by the first; the column ``sub`` then counts from it,
and a scan that opens the file drops the rows of its other blocks.  The files hold the table's own columns; feature
vectors are used to route rows and are not stored.

The catalog lies beside the data: ``features``, ``blocks`` (one row per block, written by the executors from what the
files hold) and ``layouts`` with one row per commit, naming version and last batch, so a reader sees a commit whole or
not at all.  A load or append that failed before its commit leaves files that no reader looks at and the next attempt
overwrites.  Readers keep the catalog in memory: eight bytes a word of the union vector, and per zone column two
ends and a count of nulls, for each block.
"""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..functions import vectors as V
from ..functions.predicates import from_json, to_json
from ..plans.sqlfilters import families
from ..storage import durable
from . import cluster
from .mining import Feature

BLOCK_SPACE = 10_000_000
#: Rows of a routing table up to which it is broadcast; beyond, the join is shuffled.  Both give the same rows.
BROADCAST_ROWS = 1_000_000
#: Blocks that one writing task gets on average.
BLOCKS_A_TASK = 32
#: Blocks of one write up to which each is a file of its own; beyond, as many share one as make about ``SHARED`` files.
FILES, SHARED = 2500, 1000
#: Quantiles by which a vector too heavy for one block is cut along a column.
QUANTILES = 64
ZONES = ("o_orderdate", "l_shipdate", "l_quantity", "l_discount", "l_returnflag", "l_linestatus", "o_orderpriority", "c_mktsegment",
         "c_region", "s_region", "p_type", "p_brand", "p_size")
#: Columns of the engine, never part of the table's own.
OWN = ("block", "block_id", "fv", "day", "batch", "sub")
KEYS = [T.StructField("batch", T.IntegerType()), T.StructField("day", T.StringType()), T.StructField("block", T.LongType())]
SUB = T.StructField("sub", T.IntegerType())


def number() -> F.Column:
    """A stored row's block."""
    return F.col("block") + F.coalesce("sub", F.lit(0))


@dataclass
class Layout:
    """What the catalog knows: features in bit order and one row per block (kept in driver memory)."""

    features: list[Feature]
    blocks: pd.DataFrame
    zones: dict[str, str]
    schema: T.StructType | None = None
    path: str | None = None
    version: int = 0
    name: str = ""
    batch: int = 0
    #: Whether ``blocks`` leaves out some that the data folder has.
    partial: bool = False
    #: Days of a raw layout that commits of this one took over, with the raw batch up to which they did.
    closed: dict[str, int] = field(default_factory=dict)
    steps: dict[str, float] = field(default_factory=dict)

    @property
    def rows(self) -> int:
        return int(self.blocks["n"].sum())

    @property
    def data(self) -> str:
        return f"{self.path}/v={self.version}/data"

    def unions(self) -> np.ndarray:
        """Union vectors, a row of words per block."""
        key = (self.version, self.batch, len(self.blocks))
        if self.__dict__.get("_unions", (None,))[0] != key:
            words = np.array(self.blocks["uv"].tolist(), np.int64).reshape(len(self.blocks), V.n_words(len(self.features)))
            self.__dict__["_unions"] = (key, words)
        return self.__dict__["_unions"][1]


def block_id(part: str = "part_key", block: str = "block"):
    return (F.datediff(F.col(part), F.lit("1970-01-01")).cast("long") * BLOCK_SPACE + F.col(block)).alias("block_id")


def weights_of(features: list[Feature], kind: str) -> list[float]:
    return [float(f.support) if kind == "support" else 1.0 for f in features]


def own_columns(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c not in OWN]


# --- routing -----------------------------------------------------------------------------------------


def analyse(df: DataFrame, features: list[Feature], min_size: int, weights: str = "support", block_weight: str = "rows", leftover: str = "keep",
            method=cluster.agglomerate, split_oversize: bool = True, steps: dict | None = None) -> DataFrame:
    """(part_key, fv, block, n, pieces): augmentation, reduction and clustering of all date partitions."""
    began = time.time()
    counts = V.count_vectors(V.with_vector(df, [f.sql for f in features]))
    if steps is not None:  # timed apart, for the breakdown
        counts = durable(counts)
        steps["augment_reduce"] = time.time() - began
        began = time.time()
    out = durable(cluster.route(counts, weights_of(features, weights), min_size, block_weight, leftover, method, split_oversize))
    if steps is not None:
        steps["cluster"] = time.time() - began
    return out


def _spread(*salt) -> F.Column:
    """A number in [0, 1) from a row's values."""
    return F.pmod(F.xxhash64(*salt), F.lit(1 << 20)) / F.lit(float(1 << 20))


def assign(df: DataFrame, features: list[Feature], routing: DataFrame, order_by: str | None = None) -> DataFrame:
    """Rows with ``fv`` and ``block``.

    A vector with several pieces is cut by a hash of the row, or along the quantiles of ``order_by``, which one
    partial aggregation estimates for all such vectors; rows between two quantiles, or equal to several of them, are
    spread by the hash.  No window and no sort: a vector that holds most of a month is no task of its own."""
    names = own_columns(df)
    small = routing.count() <= BROADCAST_ROWS
    hint = F.broadcast if small else (lambda x: x)
    rows = V.with_vector(df, [f.sql for f in features])
    key = [F.col("part_key") == F.col("__p"), F.col("fv") == F.col("__v")]
    table = routing.select(F.col("part_key").alias("__p"), F.col("fv").alias("__v"), "block", "pieces")
    at = _spread(F.lit(17), *[c for c in names if c != "part_key"])
    if order_by is not None:
        kind = df.schema[order_by].dataType
        value = F.unix_micros(F.col(order_by).cast("timestamp")) if isinstance(kind, T.DateType | T.TimestampType | T.TimestampNTZType) else F.col(order_by)
        value = F.coalesce(value.cast("double"), F.lit(float("-inf")))
        heavy = table.where("pieces > 1").select("__p", "__v")
        cuts = (
            rows.select("part_key", "fv", value.alias("__x")).join(hint(heavy), key).groupBy("__p", "__v")
            .agg(F.percentile_approx("__x", [i / QUANTILES for i in range(1, QUANTILES)], 1000).alias("__cuts"))
        )
        table = durable(table.join(cuts, ["__p", "__v"], "left"))
        low, high = (F.size(F.filter("__cuts", f)) for f in (lambda x: x < value, lambda x: x <= value))
        step = low + F.floor(_spread(F.lit(18), *[c for c in names if c != "part_key"]) * (high - low + 1))
        at = F.when(F.col("__cuts").isNull(), at).otherwise((step + at) / F.lit(float(QUANTILES)))
    piece = F.when(F.col("pieces") > 1, F.least(F.floor(at * F.col("pieces")), F.col("pieces") - 1)).otherwise(F.lit(0)).cast("long")
    return rows.join(hint(table), key).withColumn("block", F.col("block") + piece).select(*names, "fv", "block")


# --- catalog of rows ---------------------------------------------------------------------------------


def block_table(df: DataFrame, zones: list[str], unions: list, *more: str) -> DataFrame:
    """Per block: rows, union vector, and per zone column least and greatest value and nulls; partial aggregation
    leaves one row per task and block."""
    stats = [x for c in zones for x in (F.min(c).alias(f"lo_{c}"), F.max(c).alias(f"hi_{c}"), F.sum(F.col(c).isNull().cast("long")).alias(f"nulls_{c}"))]
    return df.groupBy("part_key", "block", *more).agg(F.count("*").alias("n"), F.array(*unions).alias("uv"), *stats).withColumn("block_id", block_id())


def layout_zones(schema: T.StructType, zones=None) -> dict[str, str]:
    kinds = families(schema)
    return {c: kinds[c] for c in (zones or ZONES) if c in kinds and kinds[c] != "any"}


def plain(blocks: pd.DataFrame, zones: dict[str, str]) -> pd.DataFrame:
    """Numbers as floats (NaN, which sorts last, as infinity), times as ISO text, sorted by block."""
    blocks = blocks.copy()
    for c, kind in zones.items():
        for side in ("lo", "hi"):
            v = blocks[f"{side}_{c}"]
            if kind == "numeric":
                empty = blocks[f"nulls_{c}"] >= blocks["n"]
                v = v.astype(float).where(~v.isna() | empty, np.inf)
            elif kind == "temporal":
                v = pd.to_datetime(v).dt.strftime("%Y-%m-%d %H:%M:%S.%f").str.replace(r"( 00:00:00)?\.000000$", "", regex=True)
            blocks[f"{side}_{c}"] = v
    blocks["part_key"] = pd.to_datetime(blocks["part_key"]).dt.strftime("%Y-%m-%d")
    return blocks.sort_values("block_id").reset_index(drop=True)


def describe(rows: DataFrame, features: list[Feature] | None = None, zones: list[str] | None = None, name: str = "") -> Layout:
    """The catalog of rows that carry part_key and block; nothing is written."""
    features = features or []
    use = layout_zones(rows.schema, zones)
    unions = [F.bit_or(w) for w in V.word_columns([f.sql for f in features])]
    blocks = block_table(rows, list(use), unions).toArrow().to_pandas()
    blocks["organised"], blocks["batch"], blocks["span"] = True, 0, 1
    kept = [f for f in rows.schema.fields if f.name not in OWN]
    return Layout(features, plain(blocks, use), use, T.StructType(kept), name=name)


def write(rows: DataFrame, path: str, version: int, features: list[Feature], zones: list[str] | None = None, name: str = "", organised: bool = True,
          commit: bool = True, batch: int = 0, order_by: str | None = None, blocks: int | None = None, closed: dict[str, int] | None = None) -> Layout:
    """Writes rows that carry part_key and block as one batch, in place of an earlier attempt at it, a block a file;
    has the executors write what those files hold to the catalog; commits.

    ``blocks``: about how many there are, if known; it sets the number of writing tasks.  The exchange is keyed by
    block, so one date partition is written by as many tasks as it has blocks for."""
    spark, started = rows.sparkSession, time.time()
    names, use = own_columns(rows), layout_zones(rows.schema, zones)
    schema = T.StructType([f for f in rows.schema.fields if f.name in names])
    if blocks is None:
        blocks = rows.agg(F.approx_count_distinct(F.struct("part_key", "block"))).first()[0]
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-blocks // BLOCKS_A_TASK))
    span = 1 if blocks <= FILES else -(-blocks // SHARED)
    data = rows.select(*names, F.date_format("part_key", "yyyy-MM-dd").alias("day"), "block")
    if span > 1:
        data = data.withColumn("sub", (F.col("block") % span).cast("int")).withColumn("block", F.col("block") - F.col("sub"))
        parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-SHARED // BLOCKS_A_TASK))
    data = data.repartition(parts, "day", "block").sortWithinPartitions("day", "block", *(["sub"] if span > 1 else []), *([order_by] if order_by else []))
    layout = Layout(features, pd.DataFrame(), use, schema, path, version, name, batch, closed=closed or {})
    data.write.partitionBy("day", "block").mode("overwrite").parquet(f"{layout.data}/batch={batch}")
    layout.steps["route_and_write"] = time.time() - started
    started = time.time()
    back = numbered(spark.read.schema(T.StructType([*schema.fields, SUB, *KEYS[1:]])).parquet(f"{layout.data}/batch={batch}"))
    full = V.split((1 << len(features)) - 1, len(features))
    unions = [F.bit_or(w) for w in V.word_columns([f.sql for f in features])] if organised else [F.max(F.lit(w).cast("long")) for w in full]
    table = block_table(back, list(use), unions).withColumn("organised", F.lit(organised)).withColumn("span", F.lit(span))
    at = f"{path}/v={version}/blocks/batch={batch}"
    table.write.mode("overwrite").parquet(at)
    layout.blocks = plain(frame(spark, at).assign(batch=batch), use)
    layout.steps["catalog"] = time.time() - started
    if commit:
        save(spark, layout)
    return layout


def load(df: DataFrame, features: list[Feature], path: str, min_size: int, version: int = 1, weights: str = "support", block_weight: str = "rows",
         leftover: str = "keep", order_by: str | None = None, zones: list[str] | None = None, name: str = "features", method=cluster.agglomerate,
         closed: dict[str, int] | None = None) -> Layout:
    """The whole loading workflow on rows that carry part_key."""
    steps: dict[str, float] = {}
    routing = analyse(df, features, min_size, weights, block_weight, leftover, method, steps=steps)
    layout = write(assign(df, features, routing, order_by), path, version, features, zones, name, order_by=order_by, blocks=pieces(routing), closed=closed)
    layout.steps = steps | layout.steps
    return layout


def pieces(routing: DataFrame) -> int:
    return routing.groupBy("part_key", "block").agg(F.max("pieces").alias("k")).agg(F.coalesce(F.sum("k"), F.lit(1))).first()[0]


# --- commits -----------------------------------------------------------------------------------------


def save(spark: SparkSession, layout: Layout) -> None:
    """Features of a version, then the one row that makes a batch current."""
    if layout.batch == 0:
        save_features(spark, layout.features, layout.path, layout.version)
    row = [(layout.name, layout.version, layout.batch, json.dumps(layout.zones), layout.schema.json(), len(layout.features), time.time(), json.dumps(layout.closed))]
    columns = "layout string, version int, last_batch int, zones string, schema string, num_features int, valid_from double, closed string"
    spark.createDataFrame(row, columns).coalesce(1).write.mode("append").parquet(f"{layout.path}/layouts")


def save_features(spark: SparkSession, features: list[Feature], path: str, version: int) -> None:
    rows = [(i, i, to_json(f.cnf), f.sql, f.support) for i, f in enumerate(features)]
    spark.createDataFrame(rows, "feature_id int, bit int, cnf string, sql string, support long").coalesce(1).write.mode("overwrite").parquet(f"{path}/v={version}/features")


def versions(spark: SparkSession, path: str) -> DataFrame:
    """All commits and until when each was current."""
    w = Window.partitionBy("layout").orderBy("version", "last_batch", "valid_from")
    return spark.read.parquet(f"{path}/layouts").withColumn("valid_to", F.lead("valid_from").over(w)).withColumn("current", F.col("valid_to").isNull())


def assemble(path: str, commits: pd.DataFrame, version: int | None, read) -> Layout:
    """A layout from its catalog tables; ``read`` gives the pandas frame of a path."""
    known = commits if version is None else commits[commits["version"] == version]
    row = known.sort_values(["version", "last_batch", "valid_from"]).iloc[-1]
    at = f"{path}/v={row['version']}"
    found = read(f"{at}/features").sort_values("bit")
    features = [Feature(from_json(c), int(s)) for c, s in zip(found["cnf"], found["support"], strict=True)]
    blocks = read(f"{at}/blocks")
    blocks["batch"] = blocks["batch"].astype(int)
    blocks["span"] = blocks["span"].fillna(1).astype(int) if "span" in blocks else 1
    zones = json.loads(row["zones"])
    blocks = plain(blocks[blocks["batch"] <= row["last_batch"]], zones)
    closed: dict[str, int] = {}
    for c in known.sort_values(["version", "last_batch", "valid_from"])["closed"]:
        closed |= json.loads(c)
    return Layout(features, blocks, zones, T.StructType.fromJson(json.loads(row["schema"])), path, int(row["version"]), row["layout"], int(row["last_batch"]), closed=closed)


def open_layout(spark: SparkSession, path: str, version: int | None = None) -> Layout:
    """The current version, or a given one, from its catalog."""
    return assemble(path, frame(spark, f"{path}/layouts"), version, lambda p: frame(spark, p))


def append(spark: SparkSession, layout: Layout, df: DataFrame, min_size: int, order_by: str | None = None, closed: dict[str, int] | None = None, **options) -> Layout:
    """A batch joins the layout; the files that are there stay as they are.  A date partition that it adds to numbers
    its new blocks after the old ones."""
    routing = analyse(df, layout.features, min_size, **options)
    rows = assign(df, layout.features, routing, order_by)
    taken = layout.blocks.groupby("part_key")["block"].max()
    days = spark.createDataFrame([(d, int(b) + 1) for d, b in taken.items()] or [("", 0)], "__day string, __first long")  # a row per date partition
    rows = rows.join(days, F.date_format("part_key", "yyyy-MM-dd") == F.col("__day"), "left")
    rows = rows.withColumn("block", F.col("block") + F.coalesce("__first", F.lit(0))).drop("__day", "__first")
    part = write(rows, layout.path, layout.version, layout.features, list(layout.zones), layout.name, batch=layout.batch + 1, order_by=order_by, blocks=pieces(routing), closed=closed)
    layout.closed |= closed or {}
    layout.blocks = pd.concat([layout.blocks, part.blocks], ignore_index=True).sort_values("block_id").reset_index(drop=True)
    layout.batch = part.batch
    return layout


def frame(spark: SparkSession, path: str) -> pd.DataFrame:
    """A catalog table on the driver, in columns all the way: a catalog may have some hundred thousand blocks."""
    return spark.read.parquet(path).toArrow().to_pandas()


def stored(spark: SparkSession, layout: Layout) -> DataFrame:
    """Every committed row with its folder's keys and ``sub``, its block's number counted from the folder's (null: 0)."""
    return spark.read.schema(T.StructType([*layout.schema.fields, SUB, *KEYS])).parquet(layout.data).where(F.col("batch") <= layout.batch)


def numbered(rows: DataFrame) -> DataFrame:
    """Stored rows with their own block in place of the folder's."""
    return rows.withColumn("block", number()).drop("sub")


def all_rows(spark: SparkSession, layout: Layout) -> DataFrame:
    """Every committed row with its block."""
    return numbered(stored(spark, layout))


def first_of_file(blocks: pd.DataFrame) -> pd.Series:
    """The block that names the folder each block lies in."""
    return blocks["block"] - blocks["block"] % blocks["span"]


def folders(layout: Layout, kept: pd.DataFrame) -> list[str]:
    """The folders that hold some blocks, each once."""
    named = zip(kept["batch"], kept["part_key"], first_of_file(kept), strict=True)
    return list(dict.fromkeys(f"{layout.data}/batch={k}/day={d}/block={b}" for k, d, b in named))


def reorganise(spark: SparkSession, layout: Layout, features: list[Feature], min_size: int, **options) -> Layout:
    """A new version of the same rows for a changed workload; readers of the old version go on until they reopen."""
    rows = all_rows(spark, layout).select(*layout.schema.names)
    return load(rows, features, layout.path, min_size, version=layout.version + 1, zones=list(layout.zones), name=layout.name, **options)
