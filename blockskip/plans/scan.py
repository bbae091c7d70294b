"""Skip-aware scans: the query's own filter decides which blocks are opened; the rest of its plan is untouched.

The kept blocks reach the scan as one binary literal, a byte per block, and an expression over the folder columns that
looks a block up in it.  Spark takes it as a partition filter, so it is answered on the driver, over the file listing
that the session made once, for any number of stretches; the scan's files are exactly the kept blocks'."""

from __future__ import annotations

import re
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import predicates as P
from ..functions import vectors as V
from ..operators import layout as L
from ..operators.layout import Layout
from . import skipping, sqlfilters

#: Bytes of the literal up to which it is used; a catalog so sparse that it would be larger has its folders named instead.
LITERAL_BYTES = 16_000_000


def base(spark: SparkSession, layout: Layout) -> DataFrame:
    """All blocks of a layout as a relation, listed once a session and commit."""
    key = (spark.sparkContext.applicationId, layout.path, layout.version, layout.batch)
    if layout.__dict__.get("_base_key") != key:
        layout.__dict__["_base"] = L.stored(spark, layout)
        layout.__dict__["_base_key"] = key
    return layout.__dict__["_base"]


def _places(layout: Layout) -> tuple[np.ndarray, np.ndarray, F.Column, F.Column, int]:
    """Each block's place in the literal and that of its folder, the expression that finds a folder's from its names,
    whether a folder has a place at all, and the literal's size."""
    days = pd.to_datetime(layout.blocks["part_key"])
    day = F.to_date("day")
    if (days.dt.day == 1).all():
        number, column = days.dt.year * 12 + days.dt.month, F.year(day) * 12 + F.month(day)
    else:
        number, column = (days - pd.Timestamp("1970-01-01")).dt.days, F.datediff(day, F.lit("1970-01-01"))
    first, stride = int(number.min()), int(layout.blocks["block"].max()) + 1
    size = (int(number.max()) - first + 1) * stride
    within = (column >= first) & (column <= int(number.max())) & (F.col("block") < stride)
    start = (number - first) * stride
    at, opened = ((start + b).to_numpy(np.int64) for b in (layout.blocks["block"], L.first_of_file(layout.blocks)))
    return at, opened, (column - first) * stride + F.col("block"), within, size


def _kept(spark: SparkSession, layout: Layout, keep: np.ndarray) -> DataFrame:
    rows = base(spark, layout)
    if keep.all() and not layout.partial:
        return rows
    if "_places" not in layout.__dict__ or layout.__dict__["_places"][0] != (layout.batch, len(layout.blocks)):
        layout.__dict__["_places"] = ((layout.batch, len(layout.blocks)), _places(layout))
    at, opened, place, within, size = layout.__dict__["_places"][1]
    if size > LITERAL_BYTES:
        if (layout.blocks["span"] > 1).any():
            return _kept_by_join(spark, layout, keep)
        return spark.read.schema(rows.schema).option("basePath", layout.data).parquet(*L.folders(layout, layout.blocks[keep]))

    def flagged(places: np.ndarray, place: F.Column) -> F.Column:
        flags = np.zeros(size, np.uint8)
        flags[places] = 1
        return F.substring(F.lit(bytearray(flags.tobytes())), place.cast("int") + 1, F.lit(1)) == F.lit(bytearray(b"\x01"))

    out = rows.where(within).where(flagged(opened[keep], place))
    if (layout.blocks["span"] > 1).any():  # a file may hold blocks that were not kept
        out = out.where(flagged(at[keep], place + F.coalesce("sub", F.lit(0))))
    return out


def _kept_by_join(spark: SparkSession, layout: Layout, keep: np.ndarray) -> DataFrame:
    """The same of a sparse catalog whose blocks share files: the files by name, their rows by a join with the kept blocks."""
    kept = layout.blocks[keep]
    rows = spark.read.schema(base(spark, layout).schema).option("basePath", layout.data).parquet(*L.folders(layout, kept))
    names = pd.DataFrame({"__batch": kept["batch"], "__day": kept["part_key"], "__block": kept["block"]})
    wanted = spark.createDataFrame(names, "__batch int, __day string, __block long")
    on = [F.col("batch") == F.col("__batch"), F.col("day") == F.col("__day"), L.number() == F.col("__block")]
    return rows.join(F.broadcast(wanted), on, "left_semi")


def relation(spark: SparkSession, layout: Layout, q: P.Conjunction, use_features: bool = True, use_ranges: bool = True) -> DataFrame:
    """The blocks that may hold a row passing q, as a relation of the table's own columns."""
    if "_cache" in layout.__dict__:
        rows, qv = layout.__dict__["_cache"], skipping.query_vector(q, layout.features) if use_features else -1
        for i in range(len(layout.features)):
            rows = rows if qv >> i & 1 else rows.where(F.col(f"__u{i}") == 1)
        return rows.select(*layout.schema.names)
    keep = skipping.plan(layout, q, use_features, use_ranges)
    if not keep.any():
        return spark.createDataFrame([], layout.schema)
    return _kept(spark, layout, keep).select(*layout.schema.names)


def read(spark: SparkSession, layout: Layout, condition: str, **how) -> DataFrame:
    """Rows that pass a condition.  The condition stays above the scan, so a block kept for nothing costs only time."""
    q = sqlfilters.condition(spark, condition, sqlfilters.families(layout.schema))
    return relation(spark, layout, q, **how).where(condition)


def sql(spark: SparkSession, text: str, layouts: dict[str, Layout], **how) -> DataFrame:
    """A query over laid-out tables: each is replaced by its pruned relation, and the text runs as it is."""
    for name, layout in layouts.items():
        if re.search(rf"\b{re.escape(name)}\b", text):
            kinds = sqlfilters.families(layout.schema)
            q = sqlfilters.extract(spark, text, kinds, set(kinds))
            relation(spark, layout, q, **how).createOrReplaceTempView(name)
    return spark.sql(text)


def memory_resident(spark: SparkSession, layout: Layout) -> Layout:
    """The layout with its rows persisted in order of block, in column batches of about half a block, each row beside
    its block's union bits.  A scan of what is returned asks for the bits that its query vector has at 0, and Spark's own
    statistics of cached batches then leave out blocks by feature as they do by value range; ``release`` ends it."""
    out, key = replace(layout), "spark.sql.inMemoryColumnarStorage.batchSize"
    before, m = spark.conf.get(key), len(layout.features)
    spark.conf.set(key, str(max(1, layout.rows // max(1, 2 * len(layout.blocks)))))
    unions = [V.join(u) for u in layout.unions()]
    table = pd.DataFrame({"batch": layout.blocks["batch"], "day": layout.blocks["part_key"], "block": layout.blocks["block"],
                          **{f"__u{i}": [u >> i & 1 for u in unions] for i in range(m)}})
    bits = spark.createDataFrame(table, T.StructType([*L.KEYS, *[T.StructField(f"__u{i}", T.ByteType()) for i in range(m)]]))
    rows = L.numbered(base(spark, layout)).join(F.broadcast(bits), ["batch", "day", "block"])  # a file's rows come together as they lie: no exchange
    out.__dict__["_cache"] = rows.sortWithinPartitions("day", "block").drop("batch", "day", "block").persist()
    out.__dict__["_cache"].count()
    spark.conf.set(key, before)
    return out


def release(layout: Layout) -> None:
    layout.__dict__.pop("_cache").unpersist()
