"""Registered queries of the layout engine and the SQL they are held against."""

from __future__ import annotations

import re
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .functions import predicates as P
from .functions import vectors as V
from .operators import baselines, cluster, metrics, mining
from .operators import layout as L
from .plans import scan, skipping, sqlfilters
from .sources import tables, workload
from .storage import durable, fresh, remove
from .streaming import ingest

TRAIN, TEST = workload.generate(1, 100, "train"), workload.generate(2, 10, "test")
FIRST = {q["template"]: q for q in reversed(TEST)}
NUM_FEATURES, MIN_SIZE = 15, 50

#: Hand-given features for queries whose SQL must state them.
FIXED = [
    "l_shipdate >= '1996-01-01' AND l_shipdate < '1997-01-01'", "l_shipdate >= '1997-01-01' AND l_shipdate < '1998-01-01'",
    "l_shipdate >= '1998-01-01' AND l_shipdate < '1999-01-01'", "l_discount >= 0.05 AND l_quantity < 24", "l_returnflag = 'R'",
    "l_linestatus = 'F' AND o_orderpriority IN ('1-URGENT', '2-HIGH')", "c_mktsegment = 'BUILDING'", "c_region = 'ASIA' AND s_region = 'ASIA'",
    "p_type = 'PROMO'", "p_brand = 'Brand#12' OR p_brand = 'Brand#23'", "c_nationkey = s_nationkey", "NOT l_quantity < 40",
]
EVENT_FEATURES = ["event_type = 'purchase'", "get_json_object(props, '$.k') = '69'", "event_type = 'error' AND value < 10"]
DOC_FEATURES = ["lang = 'en'", "quality = 1", "toxic = 1 AND n_chars < 2000", "n_chars >= 1000", "quality IS NULL"]

_MEMO: dict = {}


def memo(key, make: Callable):
    if key not in _MEMO:
        _MEMO[key] = make()
    return _MEMO[key]


def _app(spark: SparkSession) -> str:
    return spark.sparkContext.applicationId


def parsed(spark: SparkSession, log: list[dict], name: str) -> list[P.Conjunction]:
    return memo(("parsed", name), lambda: [sqlfilters.extract(spark, q["sql"]) for q in log])


def train_log(spark: SparkSession) -> list[tuple[int, int, P.Conjunction]]:
    return [(q["query_id"], q["weight"], c) for q, c in zip(TRAIN, parsed(spark, TRAIN, "train"), strict=True)]


def features(spark: SparkSession, sf_dir: str, policy: str = "benefit", m: int = NUM_FEATURES) -> list[mining.Feature]:
    return memo(("features", sf_dir, policy, m, _app(spark)), lambda: mining.select(spark, train_log(spark), tables.denormalized(spark, sf_dir), m, policy, 8))


def fixed(spark: SparkSession, texts: list[str], kinds: dict | None = None) -> list[mining.Feature]:
    return [mining.Feature(sqlfilters.condition(spark, t, kinds), 1) for t in texts]


def main_layout(spark: SparkSession, sf_dir: str) -> L.Layout:
    """The denormalised table by month, then by features."""

    def make():
        return L.load(tables.denormalized(spark, sf_dir), features(spark, sf_dir), fresh(spark, "layout"), min_size(spark, sf_dir), order_by="l_shipdate")

    return memo(("layout", sf_dir, _app(spark)), make)


def min_size(spark: SparkSession, sf_dir: str) -> int:
    """Rows of a block: as many as give some two thousand blocks of the table, 50 at least."""
    return memo(("rows", sf_dir), lambda: max(MIN_SIZE, tables.table(spark, sf_dir, "lineitem").count() // 2400))


def event_layout(spark: SparkSession, sf_dir: str) -> L.Layout:
    return memo(("events", sf_dir, _app(spark)), lambda: L.load(
        tables.events_by_day(spark, sf_dir), fixed(spark, EVENT_FEATURES), fresh(spark, "events"), 20, zones=["ts", "user_id", "event_type", "value"]))


def document_layout(spark: SparkSession, sf_dir: str) -> L.Layout:
    def make():
        rows = tables.documents_with_labels(spark, sf_dir).withColumn("part_key", F.lit("2024-01-01").cast("timestamp_ntz"))
        return L.load(rows, fixed(spark, DOC_FEATURES), fresh(spark, "documents"), 20, zones=["lang", "n_chars", "quality", "toxic"])

    return memo(("documents", sf_dir, _app(spark)), make)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
D = f"WITH denorm AS ({tables.DENORMALIZED_SQL})"


def query(sql: str | None = None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return put


# --- tables and workloads ----------------------------------------------------------------------------

_SHOWN = ["l_orderkey", "l_linenumber", "l_quantity", "l_shipdate", "o_orderdate", "c_mktsegment", "c_region", "s_region", "p_type", "part_key"]


@query(f"{D} SELECT {', '.join(_SHOWN)} FROM denorm")
def denormalized_lineitem(spark, sf_dir):
    return tables.denormalized(spark, sf_dir).select(*_SHOWN)


def _values(rows) -> str:
    return ", ".join("(" + ", ".join(f"'{P.escape(x)}'" if isinstance(x, str) else str(x) for x in r) + ")" for r in rows)


_PLAIN = [q for q in TEST if q["template"] != "q19"]


@query(f"""SELECT query_id::BIGINT AS query_id, template, ((length(w) - length(replace(w, ' AND ', ''))) / 5
  - (length(w) - length(replace(w, 'BETWEEN', ''))) / 7 + 1)::BIGINT AS n_items FROM (VALUES {_values((q["query_id"], q["template"], q["where"]) for q in _PLAIN)}) t(query_id, template, w)""")  # fmt: skip
def workload_items(spark, sf_dir):
    rows = [(q["query_id"], q["template"], len(sqlfilters.extract(spark, q["sql"]))) for q in _PLAIN]
    return spark.createDataFrame(rows, "query_id long, template string, n_items long")


#: The log that the table of orders carries: each order asks for the lines shipped in its month, quarter or year.
ORDER_LOG_SQL = """log AS (SELECT o_orderkey, unit, strftime(lo, '%Y-%m-%d') AS lo, strftime(lo + to_months(CASE unit WHEN 'month' THEN 1 WHEN 'quarter' THEN 3 ELSE 12 END), '%Y-%m-%d') AS hi
FROM (SELECT *, CASE unit WHEN 'month' THEN date_trunc('month', o_orderdate) WHEN 'quarter' THEN date_trunc('quarter', o_orderdate) ELSE date_trunc('year', o_orderdate) END AS lo
FROM (SELECT o_orderkey, o_orderdate, CASE WHEN o_orderpriority = '1-URGENT' THEN 'month' WHEN o_orderpriority = '5-LOW' THEN 'year' ELSE 'quarter' END AS unit FROM orders)))"""


@query(f"""WITH {ORDER_LOG_SQL} SELECT unit AS template, count(DISTINCT (lo, hi))::BIGINT AS queries, count(*)::BIGINT AS weight FROM log GROUP BY unit""")
def query_log_signatures(spark, sf_dir):
    """The orders' query texts folded into signatures with their weight."""
    text = F.concat(F.lit(f"SELECT * FROM {workload.RELATION} WHERE l_shipdate >= '"), "lo", F.lit("' AND l_shipdate < '"), "hi", F.lit("'"))
    asked = workload.order_log(tables.table(spark, sf_dir, "orders")).select(F.col("o_orderkey").alias("query_id"), F.col("unit").alias("template"), text.alias("sql"))
    return workload.load_log(spark, asked).groupBy("template").agg(F.count("*").alias("queries"), F.sum("weight").alias("weight"))


def _ship_ranges(log) -> list[tuple[int, str, str]]:
    out = []
    for q in log:
        m = re.search(r"l_shipdate >= '([\d-]+)' AND l_shipdate < '([\d-]+)'", q["where"])
        if m:
            out.append((q["query_id"], m[1], m[2]))
    return out


def _order_ranges(spark, sf_dir) -> list[tuple[int, str, str]]:
    """(weight, lo, hi) of the orders' log: as many rows as the order dates have months, quarters and years."""
    folded = workload.order_log(tables.table(spark, sf_dir, "orders")).groupBy("lo", "hi").count().orderBy("lo", "hi")
    return [(r["count"], r["lo"], r["hi"]) for r in folded.collect()]


def _ranges_stated(spark, sf_dir):
    """The orders' log of weighted ship-date ranges, its dictionary, and the ranges' names by item."""
    log = [(q, n, ((P.between("l_shipdate", lo, hi, "temporal", hi_incl=False),),)) for q, (n, lo, hi) in enumerate(_order_ranges(spark, sf_dir))]
    items = mining.dictionary([c for _, _, c in log], "split")
    names = spark.createDataFrame([(i, x[0].lo, x[0].hi) for i, x in enumerate(items)], "item_id int, lo string, hi string")
    return log, items, names


@query(f"""WITH {ORDER_LOG_SQL}, v AS (SELECT lo, hi, count(*) AS n FROM log GROUP BY ALL)
SELECT i.lo, i.hi, sum(v.n)::BIGINT AS support FROM v i JOIN v ON i.lo <= v.lo AND v.hi <= i.hi GROUP BY ALL""")
def item_support(spark, sf_dir):
    """Subsumption support of every ship-date range in the orders' log."""
    log, items, names = _ranges_stated(spark, sf_dir)
    closed = mining.close_queries(mining.item_frame(spark, log, items, "split"), mining.implied_pairs(items))
    return closed.groupBy("item_id").agg(F.sum("weight").alias("support")).join(names, "item_id").select("lo", "hi", "support")


@query(f"""WITH {ORDER_LOG_SQL} SELECT lo, hi, count(*)::BIGINT AS support FROM log GROUP BY ALL""")
def occurrence_support(spark, sf_dir):
    log, items, names = _ranges_stated(spark, sf_dir)
    return mining.occurrence_support(mining.item_frame(spark, log, items, "split")).join(names, "item_id").select("lo", "hi", "support")


def _discounts(log) -> list[tuple[int, str, str, str]]:
    out = []
    for q in log:
        m = re.search(r"l_discount BETWEEN ([\d.]+) AND ([\d.]+) AND l_quantity < (\d+)", q["where"])
        if m:
            out.append((q["query_id"], m[1], m[2], m[3]))
    return out


@query(f"""WITH v AS (SELECT query_id, lo::DECIMAL(9, 2) AS lo, hi::DECIMAL(9, 2) AS hi, qty::INT AS qty FROM (VALUES {_values(_discounts(TRAIN))}) t(query_id, lo, hi, qty)),
a AS (SELECT DISTINCT lo, hi FROM v), b AS (SELECT DISTINCT qty FROM v)
SELECT a.lo::VARCHAR AS lo, a.hi::VARCHAR AS hi, b.qty::VARCHAR AS qty, count(*)::BIGINT AS support FROM a, b JOIN v ON true
WHERE a.lo <= v.lo AND v.hi <= a.hi AND v.qty <= b.qty GROUP BY ALL HAVING count(*) >= 2""")
def pair_support(spark, sf_dir):
    """Sets of a discount range and a quantity bound, by the number of queries they subsume."""
    log = [(q, 1, ((P.between("l_discount", float(lo), float(hi)),), (P.compare("l_quantity", "<", int(n)),))) for q, lo, hi, n in _discounts(TRAIN)]
    items = mining.dictionary([c for _, _, c in log], "split")
    pairs = mining.implied_pairs(items)
    found = mining.mine(mining.close_queries(mining.item_frame(spark, log, items, "split"), pairs), pairs, 2, 2).where(F.size("items") == 2).collect()
    rows = []
    for r in found:
        by = {items[i][0].col: items[i][0] for i in r["items"]}
        rows.append((f"{by['l_discount'].lo:.2f}", f"{by['l_discount'].hi:.2f}", str(int(by["l_quantity"].hi)), r["support"]))
    return spark.createDataFrame(rows, "lo string, hi string, qty string, support long")


@query("SELECT * FROM (VALUES ('x < 0', 1::BIGINT, 1::BIGINT), ('x < 5', 2, 1), ('x < 10', 3, 1)) t(item, subsumed, occurs)")
def support_is_not_occurrence(spark, sf_dir):
    log = [(i, 1, ((P.compare("x", "<", v),),)) for i, v in enumerate((0, 5, 10))]
    items = mining.dictionary([c for _, _, c in log])
    stated = mining.item_frame(spark, log, items)
    closed = mining.close_queries(stated, mining.implied_pairs(items)).groupBy("item_id").agg(F.sum("weight").alias("subsumed"))
    names = spark.createDataFrame([(i, x[0].sql()) for i, x in enumerate(items)], "item_id int, item string")
    return closed.join(mining.occurrence_support(stated).withColumnRenamed("support", "occurs"), "item_id").join(names, "item_id").select("item", "subsumed", "occurs")


_SHAPES = {f: " AND ".join(f"coalesce({x}, false)" for x in f.split(" AND ")) for f in EVENT_FEATURES}
_SHAPE_SQL = "CASE " + " ".join(f"WHEN {c} THEN '{P.escape(f)}'" for f, c in _SHAPES.items()) + " END"


@query(f"""SELECT (row_number() OVER (ORDER BY count(*) DESC, feature) - 1)::INT AS bit, feature, count(*)::BIGINT AS support
FROM (SELECT {_SHAPE_SQL.replace("get_json_object(props, '$", "json_extract_string(props, '$")} AS feature FROM events) WHERE feature IS NOT NULL GROUP BY feature""")
def example_features(spark, sf_dir):
    """The example's three shapes of query, one for each event that is of the shape, mined; of sets that subsume the same
    queries the most specific stays."""
    shape = F.coalesce(*[F.when(F.expr(c), F.lit(f)) for f, c in _SHAPES.items()]).alias("feature")
    asked = tables.table(spark, sf_dir, "events").select(shape).where("feature IS NOT NULL").groupBy("feature").count().collect()  # at most three rows
    log = [(i, r["count"], sqlfilters.condition(spark, r["feature"])) for i, r in enumerate(sorted(asked))]
    found, cover = mining.marked_candidates(spark, log, 1, closed=True)
    kept = mining.prune_closed(found, [c for _, _, c in log], cover)
    rows = [(" AND ".join(sorted((a.sql() for (a,) in f.cnf), key=lambda s: "value" in s)), f.support) for f in kept]
    rows = [(i, *r) for i, r in enumerate(sorted(rows, key=lambda r: (-r[1], r[0])))]
    return spark.createDataFrame(rows, "bit int, feature string, support long")


def _policy(policy):
    def run(spark, sf_dir):
        """A policy's features with the queries of the log and the rows of the table that each marks, in one scan."""
        found, d = features(spark, sf_dir, policy), tables.denormalized(spark, sf_dir)
        marked = d.agg(*[F.count_if(F.coalesce(F.expr(f.sql), F.lit(False))).alias(f"f{i}") for i, f in enumerate(found)]).first()
        rows = [(i, f.sql, f.support, marked[i]) for i, f in enumerate(found)]
        return spark.createDataFrame(rows, "bit int, feature string, support long, rows long")

    run.__name__ = f"features_{policy}"
    return query()(run)


for _p in ("strict", "closed", "benefit"):
    _policy(_p)


@query()
def frequent_itemsets_by_occurrence(spark, sf_dir):
    log = train_log(spark)
    items = mining.dictionary([c for _, _, c in log], "split")
    return mining.frequent_by_occurrence(mining.item_frame(spark, log, items, "split"), 0.02)


# --- augmentation, reduction, clustering -------------------------------------------------------------


@query(f"{D} SELECT l_orderkey, l_linenumber, l_partkey, ({V.vector_sql(FIXED)})::BIGINT AS fv FROM denorm")
def feature_vectors(spark, sf_dir):
    return V.with_vector(tables.denormalized(spark, sf_dir), FIXED).select("l_orderkey", "l_linenumber", "l_partkey", "fv")


_HOLED = "SELECT * REPLACE (CASE WHEN l_linenumber = 7 THEN NULL ELSE l_quantity END AS l_quantity) FROM denorm"


@query(f"{D}, holed AS ({_HOLED}) SELECT l_orderkey, l_linenumber, l_partkey, ({V.vector_sql(FIXED)})::BIGINT AS fv FROM holed")
def feature_vectors_null(spark, sf_dir):
    """NULL is not TRUE, under NOT either: the bit is 0."""
    rows = tables.denormalized(spark, sf_dir).withColumn("l_quantity", F.when(F.col("l_linenumber") != 7, F.col("l_quantity")))
    return V.with_vector(rows, FIXED).select("l_orderkey", "l_linenumber", "l_partkey", "fv")


@query(f"{D} SELECT part_key, ({V.vector_sql(FIXED)})::BIGINT AS fv, count(*)::BIGINT AS n FROM denorm GROUP BY ALL")
def vector_counts(spark, sf_dir):
    return V.count_vectors(V.with_vector(tables.denormalized(spark, sf_dir), FIXED))


_EV = V.vector_sql([f.replace("get_json_object(props, '$.k')", "json_extract_string(props, '$.k')") for f in EVENT_FEATURES])


@query(f"SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS part_key, ({_EV})::BIGINT AS fv, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def vector_counts_events(spark, sf_dir):
    return V.count_vectors(V.with_vector(tables.events_by_day(spark, sf_dir), EVENT_FEATURES))


@query(f"SELECT ({V.vector_sql(DOC_FEATURES)})::BIGINT AS fv, count(*)::BIGINT AS n FROM documents LEFT JOIN labels USING (doc_id) GROUP BY ALL")
def vector_counts_documents(spark, sf_dir):
    return V.count_vectors(V.with_vector(tables.documents_with_labels(spark, sf_dir), DOC_FEATURES), ())


@query(f"{D} SELECT count(DISTINCT fv)::BIGINT AS vectors, count(*)::BIGINT AS tuples FROM (SELECT ({V.vector_sql(FIXED)})::BIGINT AS fv FROM denorm)")
def reduction_ratio(spark, sf_dir):
    return vector_counts(spark, sf_dir).agg(F.countDistinct("fv").alias("vectors"), F.sum("n").alias("tuples"))


SIX = ("010", "001", "000", "110", "011", "100")


_SIX_OF = ["o_totalprice > 150000", "o_orderstatus = 'F'", "o_orderpriority = '1-URGENT'"]


@query(f"""SELECT v.vector, v.union_vector FROM (VALUES ('001', '011'), ('011', '011'), ('010', '110'), ('110', '110'), ('000', '100'), ('100', '100')) v(vector, union_vector)
JOIN (SELECT DISTINCT {" || ".join(f"CASE WHEN coalesce({c}, false) THEN '1' ELSE '0' END" for c in _SIX_OF)} AS vector FROM orders) USING (vector)""")
def six_vector_clusters(spark, sf_dir):
    """The six vectors among those that the orders have, each counted once, blocks of two: the printed partition, by the
    unweighted objective."""
    kept = V.with_vector(tables.table(spark, sf_dir, "orders"), _SIX_OF).where(F.col("fv").isin([V.parse(x) for x in SIX]))
    counts = kept.select(F.lit("p").alias("part_key"), "fv").distinct().withColumn("n", F.lit(1).cast("long"))
    routing = durable(cluster.route(counts, [1.0] * 3, 2, "one"))
    both = routing.join(cluster.union_vectors(routing).select("block", "uv"), "block")
    bits = lambda c: F.reverse(F.lpad(F.bin(c), 3, "0"))
    return both.select(bits("fv").alias("vector"), bits("uv").alias("union_vector"))


@query("SELECT * FROM (VALUES ('one', 8.0::DOUBLE, 8.0::DOUBLE), ('rows', 8.0, 8.0), ('weighted', 300.0, 300.0)) t(objective, greedy, optimum)")
def six_vector_optimum(spark, sf_dir):
    out = []
    vs = [V.parse(s) for s in SIX]
    for name, w, bw in (("one", [1, 1, 1], "one"), ("rows", [1, 1, 1], "rows"), ("weighted", [60, 20, 10], "rows")):
        got = cluster.agglomerate(vs, [1] * 6, w, 2, bw)
        value = cluster.objective([int(np.bitwise_or.reduce(b)) for b in got], [len(b) for b in got], w)
        out.append((name, value, cluster.exhaustive(vs, [1] * 6, w, 3, 2)[0]))
    return spark.createDataFrame(out, "objective string, greedy double, optimum double")


@query("SELECT * FROM (VALUES ('110', '111', true), ('011', '011', false), ('100', '101', false)) t(union_vector, ored, scanned)")
def skip_check_example(spark, sf_dir):
    """Query vector 001 against three union vectors, in DataFrame bit functions."""
    df = spark.createDataFrame([(V.parse(s),) for s in ("110", "011", "100")], "uv long")
    bits = lambda c: F.reverse(F.lpad(F.bin(c), 3, "0"))
    ored = F.col("uv").bitwiseOR(F.lit(V.parse("001")))
    return df.select(bits("uv").alias("union_vector"), bits(ored).alias("ored"), (ored == 7).alias("scanned"))


@query(f"{D} SELECT part_key, bit_or(({V.vector_sql(FIXED)})::BIGINT) AS uv, count(*)::BIGINT AS n FROM denorm GROUP BY part_key")
def block_union_vectors(spark, sf_dir):
    rows = vector_counts(spark, sf_dir).withColumn("block", F.lit(0))
    return cluster.union_vectors(rows).select("part_key", "uv", "n")


_YEARS = [(f"{y}-01-01", f"{y + 1}-01-01") for y in range(1996, 2001)]


@query(f"""WITH {ORDER_LOG_SQL} SELECT o_orderkey AS query_id, sum(CASE WHEN f.lo <= v.lo AND v.hi <= f.hi THEN 0 ELSE 1 << f.bit END)::BIGINT AS qv
FROM log v, (VALUES {_values((i, *y) for i, y in enumerate(_YEARS))}) f(bit, lo, hi) GROUP BY o_orderkey""")
def query_vectors(spark, sf_dir):
    """The query vector of every query in the orders' log against features of whole years; each distinct range is matched once."""
    fs = fixed(spark, [f"l_shipdate >= '{a}' AND l_shipdate < '{b}'" for a, b in _YEARS])
    asked = [(lo, hi, sqlfilters.condition(spark, f"l_shipdate >= '{lo}' AND l_shipdate < '{hi}'")) for _, lo, hi in _order_ranges(spark, sf_dir)]
    matched = spark.createDataFrame([(lo, hi, skipping.query_vector(c, fs)) for lo, hi, c in asked], "lo string, hi string, qv long")
    log = workload.order_log(tables.table(spark, sf_dir, "orders"))
    return log.join(F.broadcast(matched), ["lo", "hi"]).select(F.col("o_orderkey").alias("query_id"), "qv")


@query(f"""{D} SELECT part_key, c_region, c_mktsegment, min(l_shipdate) AS lo_ship, max(l_shipdate) AS hi_ship, min(l_quantity) AS lo_qty, max(l_quantity) AS hi_qty, count(*)::BIGINT AS n FROM denorm GROUP BY ALL""")
def block_zone_maps(spark, sf_dir):
    d = tables.denormalized(spark, sf_dir)
    return d.groupBy("part_key", "c_region", "c_mktsegment").agg(
        F.min("l_shipdate").alias("lo_ship"), F.max("l_shipdate").alias("hi_ship"), F.min("l_quantity").alias("lo_qty"), F.max("l_quantity").alias("hi_qty"), F.count("*").alias("n")
    )


# --- baselines and measures --------------------------------------------------------------------------

#: Inner boundaries of the composite ranges, beside the month of the order date: 5 x 5 cells a month, or 5 x 5 x 2.
CUTS = {"c_region": list(workload.REGIONS[:-1]), "c_mktsegment": list(workload.SEGMENTS[:-1])}
FINE_CUTS = CUTS | {"l_quantity": [25.0]}


def range_layout(spark, sf_dir) -> L.Layout:
    return memo(("range", sf_dir, _app(spark)), lambda: L.describe(baselines.range_blocks(tables.denormalized(spark, sf_dir), FINE_CUTS), name="range"))


def month_layout(spark, sf_dir) -> L.Layout:
    return memo(("month", sf_dir, _app(spark)), lambda: L.describe(baselines.month_blocks(tables.denormalized(spark, sf_dir)), name="month"))


def cuts_like(spark, sf_dir) -> dict[str, list]:
    """The grid whose mean block is nearest in size to ours: by four columns with 2, 3 or 5 ranges each."""
    regions, segments = workload.REGIONS, workload.SEGMENTS
    grids = [FINE_CUTS, CUTS, {"c_region": [regions[2]], "c_mktsegment": [segments[1], segments[2]], "l_quantity": [25.0]}]
    per_month = len(main_layout(spark, sf_dir).blocks) / len(set(main_layout(spark, sf_dir).blocks["part_key"]))
    return min(grids, key=lambda g: abs(np.log(np.prod([len(x) + 1 for x in g.values()]) / per_month)))


def written(spark, sf_dir, arm: str) -> L.Layout:
    """A layout of each arm of the comparison, on disk, with blocks of about the same size: months cut by hash, composite
    ranges, and ours."""
    if arm == "ours":
        return main_layout(spark, sf_dir)

    def make():
        d, ours = tables.denormalized(spark, sf_dir), main_layout(spark, sf_dir).blocks
        cut = baselines.range_blocks(d, cuts_like(spark, sf_dir)) if arm == "range" else baselines.hash_blocks(d, max(1, round(len(ours) / ours["part_key"].nunique())))
        return L.write(cut, fresh(spark, arm), 1, [], name=arm, blocks=len(ours))

    return memo(("written", arm, sf_dir, _app(spark)), make)


def _scanned_sql(keys: str) -> str:
    rows = [r for r in _ship_ranges(TEST)]
    return f"""{D}, b AS (SELECT min(l_shipdate) AS lo, max(l_shipdate) AS hi, count(*) AS n FROM denorm GROUP BY {keys}),
q AS (SELECT query_id, lo::TIMESTAMP AS lo, hi::TIMESTAMP AS hi FROM (VALUES {_values(rows)}) t(query_id, lo, hi))
SELECT query_id::BIGINT AS query_id, coalesce(sum(b.n), 0)::BIGINT AS scanned FROM q LEFT JOIN b ON b.hi >= q.lo AND b.lo < q.hi GROUP BY query_id"""


def _ship_only() -> list[tuple[int, P.Conjunction]]:
    return [(q, ((P.between("l_shipdate", lo, hi, "temporal", hi_incl=False),),)) for q, lo, hi in _ship_ranges(TEST)]


@query(_scanned_sql("part_key, c_region, c_mktsegment, l_quantity > 25"))
def range_layout_scanned(spark, sf_dir):
    qs = _ship_only()
    n = metrics.tuples_scanned(range_layout(spark, sf_dir), [c for _, c in qs])
    return spark.createDataFrame([(q, int(x)) for (q, _), x in zip(qs, n, strict=True)], "query_id long, scanned long")


@query(_scanned_sql("part_key"))
def month_layout_scanned(spark, sf_dir):
    qs = _ship_only()
    n = metrics.tuples_scanned(month_layout(spark, sf_dir), [c for _, c in qs])
    return spark.createDataFrame([(q, int(x)) for (q, _), x in zip(qs, n, strict=True)], "query_id long, scanned long")


@query(f"{D} SELECT count(*)::BIGINT AS scanned FROM denorm")
def full_scan_rows(spark, sf_dir):
    return tables.denormalized(spark, sf_dir).agg(F.count("*").alias("scanned"))


@query(f"""{D}, a AS (SELECT [{", ".join(f"avg(CASE WHEN {q['where']} THEN 1 ELSE 0 END)" for q in TEST)}] AS v FROM denorm)
SELECT unnest(range(0, {len(TEST)}))::BIGINT AS query_id, round(unnest(v), 8) AS selectivity FROM a""")
def selectivity(spark, sf_dir):
    got = metrics.selectivity(tables.denormalized(spark, sf_dir), parsed(spark, TEST, "test"))
    return spark.createDataFrame([(i, round(float(x), 8)) for i, x in enumerate(got)], "query_id long, selectivity double")


@query()
def scanned_by_layout(spark, sf_dir):
    """Share of tuples scanned by layout, mechanism and template, with totals: who wins, and where."""
    qs = parsed(spark, TEST, "test")
    ours = main_layout(spark, sf_dir)
    d = tables.denormalized(spark, sf_dir)
    hashed = memo(("hash", sf_dir, _app(spark)), lambda: L.describe(baselines.hash_blocks(d, max(1, len(ours.blocks) // 80)), name="hash"))
    runs = [("full", month_layout(spark, sf_dir), False, False), ("month", month_layout(spark, sf_dir), False, True), ("hash", hashed, False, True), ("range", range_layout(spark, sf_dir), False, True),
            ("ours: features", ours, True, False), ("ours: ranges", ours, False, True), ("ours: both", ours, True, True)]
    rows = []
    for name, lay, f, r in runs:
        n = metrics.tuples_scanned(lay, qs, f, r)
        rows += [(name, q["template"], int(x), lay.rows) for q, x in zip(TEST, n, strict=True)]
    floor = metrics.selectivity(d, qs)
    rows += [("floor", q["template"], round(x * ours.rows), ours.rows) for q, x in zip(TEST, floor, strict=True)]
    df = spark.createDataFrame(rows, "layout string, template string, scanned long, total long")
    return df.rollup("layout", "template").agg(F.round(F.sum("scanned") / F.sum("total"), 6).alias("share")).where("layout IS NOT NULL")


@query("SELECT true AS rows_add_up, true AS blocks_reach_size, true AS order_holds, true AS unions_hold")
def block_balance(spark, sf_dir):
    """Invariants of the loaded layout: rows, block sizes, floor <= both <= each mechanism, union vectors of the written rows."""
    lay, d = main_layout(spark, sf_dir), tables.denormalized(spark, sf_dir)
    qs = parsed(spark, TEST, "test")
    both, f, r = (metrics.tuples_scanned(lay, qs, *x) for x in ((True, True), (True, False), (False, True)))
    floor = metrics.selectivity(d, qs) * lay.rows
    back = L.all_rows(spark, lay).withColumn("block_id", L.block_id("day"))
    again = V.with_vector(back, [x.sql for x in lay.features]).groupBy("block_id").agg(F.bit_or("fv").alias("uv")).toPandas().sort_values("block_id")
    row = (lay.rows == d.count(), metrics.block_sizes(lay, min_size(spark, sf_dir))["undersized_per_partition"] <= 1,
           bool((floor <= both + 0.5).all() and (both <= np.minimum(f, r)).all()), again["uv"].tolist() == lay.unions()[:, 0].tolist())
    return spark.createDataFrame([row], "rows_add_up boolean, blocks_reach_size boolean, order_holds boolean, unions_hold boolean")


@query()
def range_cuts_from_log(spark, sf_dir):
    """The range baseline with its columns taken from the training log instead of by hand: share scanned by template."""
    d, qs = tables.denormalized(spark, sf_dir), parsed(spark, TEST, "test")
    kinds, cuts = dict(d.dtypes), {}
    for c in baselines.frequent_columns(parsed(spark, TRAIN, "train"), 5):
        if kinds.get(c) == "string":
            cuts[c] = sorted(r[0] for r in d.groupBy(c).count().orderBy(F.desc("count"), c).limit(5).collect())[:-1]
        elif kinds.get(c) in ("double", "int", "bigint"):
            cuts[c] = baselines.cut_points(d, c, 3)
    lay = L.describe(baselines.range_blocks(d, cuts), name="range, from the log")
    n = metrics.tuples_scanned(lay, qs)
    rows = [(q["template"], int(x), lay.rows) for q, x in zip(TEST, n, strict=True)]
    df = spark.createDataFrame(rows, "template string, scanned long, total long")
    return df.groupBy("template").agg(F.round(F.sum("scanned") / F.sum("total"), 6).alias("share"), F.lit(", ".join(cuts)).alias("cut_by"))


ARMS = ("month", "range", "ours")


def _read_of(spark, lay, arm: str, q: dict) -> DataFrame:
    return scan.read(spark, lay, q["where"], use_features=arm == "ours")


@query(f"SELECT * FROM (VALUES {_values((a, len(TEST), len(TEST)) for a in ARMS)}) t(arm, queries, as_claimed)")
def scan_reads_what_it_claims(spark, sf_dir):
    """All test queries executed on the written layouts: for how many the scan read exactly the rows that the catalog says."""
    rows, qs = [], parsed(spark, TEST, "test")
    for arm in ARMS:
        lay = written(spark, sf_dir, arm)
        claimed = metrics.tuples_scanned(lay, qs, arm == "ours", True)
        read = metrics.rows_read_all(spark, [lambda q=q, lay=lay, arm=arm: _read_of(spark, lay, arm, q) for q in TEST])
        rows.append((arm, len(TEST), sum(int(a) == int(b) for a, b in zip(claimed, read, strict=True))))
    return spark.createDataFrame(rows, "arm string, queries int, as_claimed int")


@query("SELECT true AS as_claimed, true AS skips")
def source_reads_what_it_claims(spark, sf_dir):
    """The same of the Python data source, for queries whose filters are pushed to it."""
    from .sources.blocksource import _Reader

    lay = main_layout(spark, sf_dir)
    q = sqlfilters.condition(spark, "l_shipdate >= '1997-01-01' AND l_shipdate < '1997-02-01' AND l_quantity < 5", sqlfilters.families(lay.schema))
    reader = _Reader(lay)
    reader.q = list(q)
    read = sum(b.num_rows for part in reader.partitions() for b in reader.read(part))
    claimed = int(metrics.tuples_scanned(lay, [q])[0])
    return spark.createDataFrame([(read == claimed, read < lay.rows)], "as_claimed boolean, skips boolean")


@query(_scanned_sql("part_key, c_region"))
def range_layout_read(spark, sf_dir):
    """Rows that executed scans read of a written range layout, a block a month and region, for the queries' ship-date ranges."""
    cuts = {"c_region": CUTS["c_region"]}
    lay = memo(("regions", sf_dir, _app(spark)), lambda: L.write(baselines.range_blocks(tables.denormalized(spark, sf_dir), cuts), fresh(spark, "ranges"), 1, [], name="range"))
    qs = _ship_ranges(TEST)
    read = metrics.rows_read_all(spark, [lambda lo=lo, hi=hi: scan.read(spark, lay, f"l_shipdate >= '{lo}' AND l_shipdate < '{hi}'") for _, lo, hi in qs])
    return spark.createDataFrame([(q, int(n)) for (q, _, _), n in zip(qs, read, strict=True)], "query_id long, scanned long")


def timed(spark, sf_dir, arm: str, queries: list[dict], cached: bool = False, runs: int = 1) -> list[float]:
    """Seconds of business queries on an arm; ``full`` reads every block of the range layout, skipping off."""
    lay = written(spark, sf_dir, "range" if arm == "full" else arm)
    lay = memo(("resident", lay.path, _app(spark)), lambda: scan.memory_resident(spark, lay)) if cached else lay
    how = {"use_features": arm == "ours", "use_ranges": arm != "full"}
    key = "spark.sql.inMemoryColumnarStorage.partitionPruning"
    before = spark.conf.get(key)
    spark.conf.set(key, str(arm != "full").lower())

    def run(text: str) -> DataFrame:
        if arm == "full" and not cached:
            scan.base(spark, lay).createOrReplaceTempView("denorm")
            return spark.sql(text)
        return scan.sql(spark, text, {"denorm": lay}, **how)

    try:
        return metrics.time_queries(run, [_answer(q) for q in queries], runs)
    finally:
        spark.conf.set(key, before)


def end_arm(spark, sf_dir, arm: str) -> None:
    """Ends an arm's memory-resident layout and, but for ours, which other queries read, its files."""
    lay = written(spark, sf_dir, arm)
    resident = _MEMO.pop(("resident", lay.path, _app(spark)), None)
    if resident is not None:
        scan.release(resident)
    if arm != "ours":
        del _MEMO["written", arm, sf_dir, _app(spark)]
        remove(spark, lay.path)


@query()
def response_times(spark, sf_dir):
    """Median seconds of a query of each template, three runs, by arm, from files and memory-resident."""
    rows = []
    for arm in ("full", "range", "month", "ours"):  # one arm at a time is kept in memory, and no more of them on disk than are still needed
        for cached in (False, True):
            timed(spark, sf_dir, arm, list(FIRST.values())[:1], cached)  # the first run lists files and compiles
            seconds = timed(spark, sf_dir, arm, list(FIRST.values()), cached, 3)
            rows += [("memory" if cached else "files", arm, t, float(x)) for t, x in zip(FIRST, seconds, strict=True)]
        if arm != "full":  # it runs on the range layout, which its own arm then ends
            end_arm(spark, sf_dir, arm)
    return spark.createDataFrame(rows, "medium string, arm string, template string, seconds double")


@query()
def predictability(spark, sf_dir):
    qs = parsed(spark, TEST, "test")
    rows = [(p, float(metrics.predictability(features(spark, sf_dir, p), qs))) for p in ("strict", "closed", "benefit")]
    return spark.createDataFrame(rows, "policy string, covered double")


def _share(lay, qs, *how) -> float:
    return float(metrics.tuples_scanned(lay, qs, *how).mean() / lay.rows)


def _table(spark, sf_dir) -> DataFrame:
    """The denormalised table, kept for sweeps that plan it many times over."""
    return memo(("table", sf_dir, _app(spark)), lambda: tables.denormalized(spark, sf_dir).persist())


def _planned(d, fs, size: int, **how) -> L.Layout:
    return L.describe(L.assign(d, fs, L.analyse(d, fs, size, **how), "l_shipdate"), fs)


@query()
def feature_curve(spark, sf_dir):
    """Coverage and share of tuples scanned as features are added."""
    fs, qs, d = features(spark, sf_dir, "benefit", 30), parsed(spark, TEST, "test"), _table(spark, sf_dir)
    got = metrics.feature_curve(fs, qs, (1, 2, 5, 10, 15, 30))
    got["share"] = [_share(_planned(d, fs[:m], min_size(spark, sf_dir)), qs) for m in got["features"]]
    return spark.createDataFrame(got, "features long, covered double, share double")


@query()
def feature_stats(spark, sf_dir):
    return spark.createDataFrame(metrics.feature_stats(features(spark, sf_dir), parsed(spark, TRAIN, "train")), "feature string, queries long, shared long")


@query()
def features_per_query(spark, sf_dir):
    return spark.createDataFrame(metrics.features_per_query(features(spark, sf_dir), parsed(spark, TRAIN, "train")), "features long, queries long")


@query()
def feature_overlap(spark, sf_dir):
    return spark.createDataFrame(metrics.feature_overlap(features(spark, sf_dir), parsed(spark, TRAIN, "train")), "a long, b long, both long, jaccard double")


@query("SELECT * FROM (VALUES ('strict', true, true, true), ('closed', true, true, true), ('benefit', true, true, true)) t(policy, supports_hold, no_redundancy, coverage_holds)")
def features_hold(spark, sf_dir):
    """Each policy's features against plain comparison of every feature with every query of the log: supports, the
    policy's own rule, and coverage of the test queries."""
    train, test, rows = parsed(spark, TRAIN, "train"), parsed(spark, TEST, "test"), []
    for p in ("strict", "closed", "benefit"):
        fs = features(spark, sf_dir, p)
        marks = [[P.subsumes(f.cnf, q) for q in train] for f in fs]
        twice = any(P.subsumes(a.cnf, b.cnf) for i, a in enumerate(fs) for b in fs[i + 1 :]) if p == "strict" else len({tuple(m) for m in marks}) < len(fs)
        covered = sum(any(P.subsumes(f.cnf, q) for f in fs) for q in test) / len(test)
        rows.append((p, [sum(m) for m in marks] == [f.support for f in fs], not twice, abs(covered - metrics.predictability(fs, test)) < 1e-12))
    return spark.createDataFrame(rows, "policy string, supports_hold boolean, no_redundancy boolean, coverage_holds boolean")


@query("SELECT true AS verdicts_agree, true AS sums_agree, true AS ranges_shown")
def explanations_hold(spark, sf_dir):
    """What ``explain`` says of every block against the plan and against a check of the printed vectors, bit by bit."""
    lay, q = main_layout(spark, sf_dir), sqlfilters.extract(spark, FIRST["q6"]["sql"])
    rows, asked = skipping.explain(spark, lay, q).collect(), [P.subsumes(f.cnf, q) for f in lay.features]
    plain = all(r.kept_by_features == all(u == "1" for u, a in zip(r.uv, asked, strict=True) if a) for r in rows)
    kept = sum(r.n for r in rows if r.kept_by_features and r.kept_by_ranges)
    return spark.createDataFrame([(plain, kept == int(metrics.tuples_scanned(lay, [q])[0]), all("l_discount: " in r.ranges for r in rows))],
                                 "verdicts_agree boolean, sums_agree boolean, ranges_shown boolean")


@query()
def min_size_sweep(spark, sf_dir):
    """Blocks, mean share of tuples scanned, objective and load seconds by step against block size."""
    d, fs, qs, rows = _table(spark, sf_dir), features(spark, sf_dir), parsed(spark, TEST, "test"), []
    for size in (50, 125, 250, 500):
        steps: dict[str, float] = {}
        planned = L.assign(d, fs, L.analyse(d, fs, size, steps=steps), "l_shipdate")
        rows.append((size, *metrics.planned_measures(planned, fs, qs), steps["augment_reduce"], steps["cluster"]))
    return spark.createDataFrame(rows, "min_size long, blocks long, share double, objective double, augment_reduce double, cluster double")


@query()
def load_cost_sweep(spark, sf_dir):
    """Seconds of each step of a load against block size."""
    d, fs, rows = tables.denormalized(spark, sf_dir), features(spark, sf_dir), []
    for size in (500, 2000):
        lay = L.load(d, fs, fresh(spark, "sweep"), size)
        rows += [(size, len(lay.blocks), k, float(v)) for k, v in metrics.load_breakdown(lay).items()]
    return spark.createDataFrame(rows, "min_size long, blocks long, step string, seconds double")


def _stand_in(spark, sf_dir, name: str):
    """(layout from mined features, baseline of the same block size, test queries, rows) of a stand-in workload."""
    make, kinds = (workload.event_log, None) if name == "events" else (workload.document_log, None)
    train, test = make(1, 400, "train"), make(2, 80, "test")
    rows = tables.events_by_day(spark, sf_dir) if name == "events" else tables.documents_with_labels(spark, sf_dir).withColumn("part_key", F.lit("2024-01-01").cast("timestamp_ntz"))
    kinds = sqlfilters.families(rows.schema)
    log = [(q["query_id"], 1, sqlfilters.extract(spark, q["sql"], kinds)) for q in train]
    fs = mining.select(spark, log, rows, 15, "benefit", 4, partition_column="ts" if name == "events" else None)
    zones = ["ts", "user_id", "event_type", "value"] if name == "events" else ["lang", "source", "n_chars", "quality", "toxic"]
    size = 20
    lay = L.load(rows, fs, fresh(spark, name), size, zones=zones)
    per = max(1, round(len(lay.blocks) / lay.blocks["part_key"].nunique()))
    return lay, L.describe(baselines.hash_blocks(rows, per), zones=zones), [sqlfilters.extract(spark, q["sql"], kinds) for q in test], test, rows


@query("SELECT * FROM (VALUES ('documents', 0::BIGINT, true, true), ('events', 0, true, true)) t(workload, lost, predictable, skips_more)")
def stand_in_workloads(spark, sf_dir):
    """The two other workloads, mined from a training log and tried on a test log: no row lost, most queries covered,
    fewer tuples than hashed blocks of the same size."""
    out = []
    for name in ("documents", "events"):
        lay, other, qs, test, rows = memo(("stand-in", name, sf_dir, _app(spark)), lambda name=name: _stand_in(spark, sf_dir, name))
        lost = metrics.false_skips(spark, lay, rows, sorted({q["where"] for q in test}))
        out.append((name, lost, metrics.predictability(lay.features, qs) > 0.5, _share(lay, qs) < _share(other, qs, False, True)))
    return spark.createDataFrame(out, "workload string, lost long, predictable boolean, skips_more boolean")


@query()
def stand_in_shares(spark, sf_dir):
    """Coverage and shares of tuples scanned on the stand-ins, by mechanism."""
    out = []
    for name in ("documents", "events"):
        lay, other, qs, _, rows = memo(("stand-in", name, sf_dir, _app(spark)), lambda name=name: _stand_in(spark, sf_dir, name))
        out.append((name, len(lay.blocks), metrics.predictability(lay.features, qs), _share(other, qs, False, True), _share(lay, qs, True, False), _share(lay, qs, False, True), _share(lay, qs),
                    float(metrics.selectivity(rows, qs).mean())))
    return spark.createDataFrame(out, "workload string, blocks long, covered double, hashed double, features double, ranges double, both double, floor double")


@query()
def clustering_ablation(spark, sf_dir):
    """The objective's clustering against chains by Hamming distance and k-means on bits, same features."""
    d, fs, qs, rows = _table(spark, sf_dir), features(spark, sf_dir), parsed(spark, TEST, "test"), []
    counts = V.count_vectors(V.with_vector(d, [f.sql for f in fs]))
    plans = [("agglomerate", L.analyse(d, fs, min_size(spark, sf_dir))), ("agglomerate, unit weights", L.analyse(d, fs, min_size(spark, sf_dir), "unit", "one")), ("hamming", L.analyse(d, fs, min_size(spark, sf_dir), method=cluster.hamming)),
             ("kmeans", baselines.kmeans_blocks(counts, len(fs), 12))]
    for name, routing in plans:
        lay = L.describe(L.assign(d, fs, routing, "l_shipdate"), fs)
        rows.append((name, len(lay.blocks), float(metrics.tuples_scanned(lay, qs, use_ranges=False).mean() / lay.rows), metrics.objective(lay)))
    return spark.createDataFrame(rows, "method string, blocks long, share double, objective double")


@query(f"{D} SELECT * FROM (SELECT 'rows' AS step, count(*)::BIGINT AS n FROM denorm UNION ALL SELECT 'vectors', count(DISTINCT (part_key, ({V.vector_sql(FIXED)})::BIGINT))::BIGINT FROM denorm)")
def load_rows(spark, sf_dir):
    counts = vector_counts(spark, sf_dir)
    return counts.agg(F.sum("n").alias("n")).select(F.lit("rows").alias("step"), "n").union(counts.agg(F.count("*")).select(F.lit("vectors"), "count(1)"))


@query()
def load_breakdown(spark, sf_dir):
    return spark.createDataFrame([(k, float(v)) for k, v in metrics.load_breakdown(main_layout(spark, sf_dir)).items()], "step string, seconds double")


@query()
def skip_overhead(spark, sf_dir):
    got = metrics.skip_overhead(main_layout(spark, sf_dir), parsed(spark, TEST, "test"))
    return spark.createDataFrame([(k, v) for k, v in got.items()], "measure string, value double")


@query()
def explain_skip(spark, sf_dir):
    return skipping.explain(spark, main_layout(spark, sf_dir), sqlfilters.extract(spark, FIRST["q6"]["sql"]))


@query("SELECT 0::BIGINT AS lost")
def false_skips(spark, sf_dir):
    """Rows lost or invented by the skipping scan over all test queries: none."""
    d = tables.denormalized(spark, sf_dir)
    return spark.createDataFrame([(metrics.false_skips(spark, main_layout(spark, sf_dir), d, [q["where"] for q in TEST]),)], "lost long")


@query()
def workload_drift(spark, sf_dir):
    """A workload that moves on: coverage of, and share scanned by, its later queries, with the features of the earlier
    log and after the layout was reorganised for the later one."""
    old, new, late = (workload.drift(s, 30, y, "x") for s, y in ((5, (1996, 1997)), (6, (1999, 2000)), (7, (1999, 2000))))
    d = tables.denormalized(spark, sf_dir)
    log = lambda qs: [(q["query_id"], 1, sqlfilters.extract(spark, q["sql"])) for q in qs]
    late_q, size, rows = [c for _, _, c in log(late)], 4 * min_size(spark, sf_dir), []
    lay = None
    for name, qs in (("before", old), ("after", new)):
        fs = mining.select(spark, log(qs), d, 15, "benefit", 2)
        lay = L.load(d, fs, fresh(spark, "drift"), size) if lay is None else L.reorganise(spark, lay, fs, size)
        rows.append((name, lay.version, float(metrics.predictability(fs, late_q)), _share(lay, late_q)))
    return spark.createDataFrame(rows, "features string, version int, covered double, share double")


# --- answers through the skipping scan ------------------------------------------------------------------

_REV = "l_extendedprice * (1 - l_discount)"
_ANSWERS = {
    "q3": ("l_orderkey, o_orderdate, CAST(sum(CAST({r} AS DECIMAL(18, 4))) AS DOUBLE) AS revenue", "GROUP BY l_orderkey, o_orderdate ORDER BY revenue DESC, l_orderkey LIMIT 10"),
    "q5": ("c_nation, CAST(sum(CAST({r} AS DECIMAL(18, 4))) AS DOUBLE) AS revenue", "GROUP BY c_nation"),
    "q6": ("CAST(sum(CAST(l_extendedprice * l_discount AS DECIMAL(18, 4))) AS DOUBLE) AS revenue", ""),
    "q8": ("year(o_orderdate) AS o_year, round(sum(CASE WHEN s_nation = 'NATION_7' THEN {r} ELSE 0 END) / sum({r}), 6) AS mkt_share", "GROUP BY year(o_orderdate)"),
    "q10": ("c_custkey, c_name, c_acctbal, c_nation, CAST(sum(CAST({r} AS DECIMAL(18, 4))) AS DOUBLE) AS revenue", "GROUP BY c_custkey, c_name, c_acctbal, c_nation ORDER BY revenue DESC, c_custkey LIMIT 20"),
    "q12": ("l_returnflag, sum(CASE WHEN o_orderpriority = '1-URGENT' THEN 1 ELSE 0 END) AS urgent, sum(CASE WHEN o_orderpriority <> '1-URGENT' THEN 1 ELSE 0 END) AS other", "GROUP BY l_returnflag"),
    "q14": ("round(100 * sum(CASE WHEN p_type = 'PROMO' THEN {r} ELSE 0 END) / sum({r}), 6) AS promo_share", ""),
    "q19": ("CAST(sum(CAST({r} AS DECIMAL(18, 4))) AS DOUBLE) AS revenue", ""),
}


def _answer(q: dict) -> str:
    what, how = _ANSWERS[q["template"].removesuffix("n")]
    return f"SELECT {what.format(r=_REV)} FROM denorm WHERE {q['where']} {how}"


def _duck(text: str) -> str:
    text = re.sub(r"(sum\(CASE WHEN o_order.*? END\)) AS", r"\1::BIGINT AS", text)
    return text.replace("year(o_orderdate) AS o_year", "year(o_orderdate)::INT AS o_year")


def _skip(t: str, q: dict):
    def run(spark, sf_dir):
        return scan.sql(spark, _answer(q), {"denorm": main_layout(spark, sf_dir)})

    run.__name__ = f"skip_{t}"
    return query(f"{D} {_duck(_answer(q))}")(run)


for _t in _ANSWERS:
    _skip(_t, FIRST[_t])
#: The first template with the order date bound to the ship date's season, as it is in the published benchmark.
NARROW = workload.generate(2, 10, "test", workload.EXTRA)
_skip("q3n", NARROW[0])


def _rows_of(name: str, where: str, cols: str, layout, source: str):
    def run(spark, sf_dir):
        return scan.read(spark, layout(spark, sf_dir), where).selectExpr(*cols.split(", "))

    run.__name__ = name
    return query(f"SELECT {cols} FROM {source} WHERE {where.replace('get_json_object', 'json_extract_string')}")(run)


for _i, _f in enumerate([*EVENT_FEATURES, "user_id BETWEEN 10 AND 19 AND value > 50 AND ts < '2024-01-11'"]):
    _rows_of(f"skip_events_{_i + 1}", _f, "event_id, user_id, event_type, value", event_layout, "events")
for _i, _f in enumerate(["lang = 'de' AND n_chars >= 2000", "quality = 1 AND n_chars < 1000", "toxic = 1 OR quality IS NULL", "source IN ('src3', 'src7')"]):
    _rows_of(f"skip_documents_{_i + 1}", _f, "doc_id, lang, source, n_chars", document_layout, "documents LEFT JOIN labels USING (doc_id)")


@query(f"{D} SELECT l_orderkey, l_linenumber, l_quantity, l_discount FROM denorm WHERE l_quantity < 5 AND l_discount >= 0.09")
def skip_block_source(spark, sf_dir):
    """The Python data source over the same layout, with filters pushed to it."""
    from .sources.blocksource import BlockSource

    spark.dataSource.register(BlockSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    df = spark.read.format("blocks").option("path", main_layout(spark, sf_dir).path).load()
    return df.where("l_quantity < 5 AND l_discount >= 0.09").select("l_orderkey", "l_linenumber", "l_quantity", "l_discount")


@query(f"{D} SELECT count(*)::BIGINT AS n, round(sum(l_quantity), 2) AS quantity FROM denorm WHERE {FIRST['q14']['where']}")
def skip_after_reorganise(spark, sf_dir):
    """The same rows in a new version of the layout, reopened from its catalog."""
    d = tables.denormalized(spark, sf_dir)
    path = fresh(spark, "reorganised")
    first = L.load(d, features(spark, sf_dir)[:3], path, 400)
    L.reorganise(spark, first, features(spark, sf_dir), 300)
    again = L.open_layout(spark, path)
    assert again.version == 2
    return scan.read(spark, again, FIRST["q14"]["where"]).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query(f"{D} SELECT count(*)::BIGINT AS n, round(sum(l_quantity), 2) AS quantity FROM denorm WHERE {FIRST['q6']['where']}")
def skip_after_append(spark, sf_dir):
    """A batch of later months joins a layout of the earlier ones."""
    d, cut = tables.denormalized(spark, sf_dir), F.lit("1998-06-01").cast("timestamp_ntz")
    lay = L.load(d.where(F.col("part_key") < cut), features(spark, sf_dir), fresh(spark, "appended"), 400)
    lay = L.append(spark, lay, d.where(F.col("part_key") >= cut), 400)
    return scan.read(spark, lay, FIRST["q6"]["where"]).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


# --- streams -------------------------------------------------------------------------------------------


def _event_stream(spark, sf_dir):
    schema = tables.table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)


@query(f"SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS part_key, ({_EV})::BIGINT AS fv, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def streamed_vector_counts(spark, sf_dir):
    name = f"counts_{abs(hash(sf_dir)) % 10**8}"
    got = ingest.run_available(ingest.vector_counts(_event_stream(spark, sf_dir), EVENT_FEATURES), name)
    return got.select(F.col("day.start").cast("timestamp_ntz").alias("part_key"), "fv", "n")


@query("SELECT event_id, user_id, event_type, value, true AS both_tiers FROM events WHERE event_type = 'error' AND value < 10")
def skip_raw_and_organised_stream(spark, sf_dir):
    """Events ingested raw, and organised up to where the watermark closes their days: a query reads both layouts."""
    raw, done, fs = fresh(spark, "stream"), fresh(spark, "organised"), fixed(spark, EVENT_FEATURES)
    ingest.ingest(_event_stream(spark, sf_dir), raw, fs, ["ts", "user_id", "event_type", "value"], fresh(spark, "stream-checkpoint")).awaitTermination()
    ingest.organise_as_days_close(_event_stream(spark, sf_dir), raw, done, fs, 20, fresh(spark, "stream-checkpoint")).awaitTermination()
    organised = L.open_layout(spark, done)
    left = ingest.still_raw(L.open_layout(spark, raw, 0), organised)
    rows = ingest.read(spark, raw, done, "event_type = 'error' AND value < 10")
    return rows.select("event_id", "user_id", "event_type", "value", F.lit(organised.rows > 0 and left.rows > 0).alias("both_tiers"))


@query("""SELECT w AS window_start, count(*)::BIGINT AS queries, count_if(event_type = 'purchase')::BIGINT AS purchases, count_if(event_type = 'error' AND value < 10)::BIGINT AS errors
FROM (SELECT *, CAST(date_trunc('hour', ts) AS TIMESTAMP) - to_hours(unnest(range(0, 24))::INT) AS w FROM events) GROUP BY w""")
def sliding_filter_support(spark, sf_dir):
    """How often each filter is met in the last day, hour by hour."""
    got = ingest.sliding_support(tables.table(spark, sf_dir, "events"), "ts", {"purchases": "event_type = 'purchase'", "errors": "event_type = 'error' AND value < 10"})
    return got.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "queries", "purchases", "errors")


@query("SELECT user_id, count(*)::BIGINT AS n, min(ts) AS first_ts FROM (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS brk FROM events)) GROUP BY user_id, s")
def event_sessions(spark, sf_dir):
    return ingest.sessions(tables.table(spark, sf_dir, "events")).select("user_id", "n", F.col("s.start").cast("timestamp_ntz").alias("first_ts"))


# --- operators around the methods ----------------------------------------------------------------------


@query("SELECT o_orderpriority, o_orderstatus, count(*)::BIGINT AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY ROLLUP (o_orderpriority, o_orderstatus)")
def op_rollup(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders")
    return o.rollup("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT c_nationkey, c_custkey, rk FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)::INT AS rk FROM customer) WHERE rk <= 3")
def op_top_per_group(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return tables.table(spark, sf_dir, "customer").withColumn("rk", F.row_number().over(w)).where("rk <= 3").select("c_nationkey", "c_custkey", "rk")


@query("SELECT o_orderkey, e.event_id FROM (SELECT o_orderkey, o_custkey % 150 AS u, CAST('2024-01-01' AS TIMESTAMP) + to_days((o_orderkey % 30)::INT) AS at FROM orders) o ASOF JOIN events e ON o.u = e.user_id AND o.at >= e.ts")
def op_as_of_join(spark, sf_dir):
    """The latest event of a user before a moment: rows of both sides in one ordered window, no range join."""
    o = tables.table(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_custkey") % 150).alias("u"), F.expr("timestampadd(DAY, CAST(o_orderkey % 30 AS INT), CAST('2024-01-01' AS TIMESTAMP_NTZ))").alias("at"))
    e = tables.table(spark, sf_dir, "events").select(F.lit(None).cast("long").alias("o_orderkey"), F.col("user_id").alias("u"), F.col("ts").alias("at"), "event_id")
    both = e.unionByName(o.withColumn("event_id", F.lit(None).cast("long")))
    w = Window.partitionBy("u").orderBy("at", F.col("o_orderkey").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("event_id", F.last("event_id", ignorenulls=True).over(w)).where("o_orderkey IS NOT NULL AND event_id IS NOT NULL").select("o_orderkey", "event_id")


@query("SELECT vec_id, label, len(embedding)::INT AS dims, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2 FROM embeddings")
def op_arrays(spark, sf_dir):
    e = tables.table(spark, sf_dir, "embeddings")
    norm = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return e.select("vec_id", "label", F.size("embedding").alias("dims"), F.round(norm, 4).alias("norm2"))


@query("SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*)::BIGINT AS n FROM events GROUP BY 1")
def op_json(spark, sf_dir):
    return tables.table(spark, sf_dir, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders")
def op_anti_join(spark, sf_dir):
    o = tables.table(spark, sf_dir, "orders")
    return tables.table(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT role, turn, count(*)::BIGINT AS n, max(length(text))::INT AS longest FROM conversations GROUP BY CUBE (role, turn)")
def op_cube(spark, sf_dir):
    return tables.table(spark, sf_dir, "conversations").cube("role", "turn").agg(F.count("*").alias("n"), F.max(F.length("text")).alias("longest"))


@query("SELECT split_part(url, '/', 3) AS host, count(*)::BIGINT AS n, sum(length(html))::BIGINT AS chars FROM pages GROUP BY 1")
def op_strings(spark, sf_dir):
    return tables.table(spark, sf_dir, "pages").groupBy(F.split_part("url", F.lit("/"), F.lit(3)).alias("host")).agg(F.count("*").alias("n"), F.sum(F.length("html")).alias("chars"))


@query(f"{D} SELECT bit, count_if((fv >> bit) & 1 = 1)::BIGINT AS n FROM (SELECT unnest(range(0, {len(FIXED)}))::INT AS bit, fv FROM (SELECT ({V.vector_sql(FIXED)})::BIGINT AS fv FROM denorm)) GROUP BY bit")
def op_table_function(spark, sf_dir):
    """An Arrow table function that lists the bits of a vector, called sideways for each distinct vector."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="bit int, met boolean", useArrow=True)
    class VectorBits:
        def eval(self, fv: int, m: int):
            for i in range(m):
                yield i, bool(fv >> i & 1)

    spark.udtf.register("vector_bits", VectorBits)
    vector_counts(spark, sf_dir).groupBy("fv").agg(F.sum("n").alias("n")).createOrReplaceTempView("counted_vectors")
    got = spark.sql(f"SELECT bit, n, met FROM counted_vectors, LATERAL vector_bits(fv, {len(FIXED)})")
    return got.groupBy("bit").agg(F.sum(F.when(F.col("met"), F.col("n")).otherwise(0)).alias("n"))


@query(f"""WITH {ORDER_LOG_SQL}, v AS (SELECT DISTINCT lo, hi FROM log)
SELECT s.lo, s.hi, g.lo AS general_lo, g.hi AS general_hi FROM v s JOIN v g ON g.lo <= s.lo AND s.hi <= g.hi AND (s.lo <> g.lo OR s.hi <> g.hi)""")
def op_range_join(spark, sf_dir):
    """Which ship-date range of the orders' log implies which, as a join on the ends; the dictionary's size bounds both sides."""
    v = workload.order_log(tables.table(spark, sf_dir, "orders")).select("lo", "hi").distinct()
    g = F.broadcast(v.select(F.col("lo").alias("general_lo"), F.col("hi").alias("general_hi")))
    return v.join(g, (F.col("general_lo") <= F.col("lo")) & (F.col("hi") <= F.col("general_hi")) & ((F.col("lo") != F.col("general_lo")) | (F.col("hi") != F.col("general_hi"))))


_JOINS = "l_orderkey = o_orderkey AND o_custkey = c_custkey"


@query("SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS day, 3::BIGINT AS n_items, count(*)::BIGINT AS weight, true AS same FROM orders GROUP BY ALL")
def joins_dropped(spark, sf_dir):
    """The first template over its three tables, asked once by each order for the first day of its month: without its join
    conditions it is the query on the denormalised table."""
    rows, joins = [], {frozenset(x.split(" = ")) for x in _JOINS.split(" AND ")}
    month = F.trunc(F.to_date("o_orderdate"), "month").cast("string").alias("day")
    for r in tables.table(spark, sf_dir, "orders").groupBy(month).count().collect():  # a row a month
        where = f"c_mktsegment = 'BUILDING' AND o_orderdate < '{r['day']}' AND l_shipdate > '{r['day']}'"
        whole = sqlfilters.extract(spark, f"SELECT * FROM lineitem, orders, customer WHERE {_JOINS} AND {where}")
        left = sqlfilters.denormalize_query(whole, joins)
        plain = sqlfilters.extract(spark, f"SELECT * FROM {workload.RELATION} WHERE {where}")
        rows.append((r["day"], len(left), r["count"], left == plain and len(whole) == len(left) + 2))
    return spark.createDataFrame(rows, "day string, n_items long, weight long, same boolean")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One forecast query through the skipping scan, with the tuples it scanned beside those of the table."""
    lay = main_layout(spark, sf_dir)
    q = FIRST["q6"]
    scanned = int(metrics.tuples_scanned(lay, [sqlfilters.extract(spark, q["sql"])])[0])
    answer = scan.read(spark, lay, q["where"]).agg(F.round(F.sum(F.col("l_extendedprice") * F.col("l_discount")), 2).alias("revenue"), F.count("*").alias("rows"))
    return answer.select("revenue", "rows", F.lit(scanned).cast("long").alias("scanned"), F.lit(lay.rows).cast("long").alias("total"))
