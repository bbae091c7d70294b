"""Query workloads: eight reporting templates on the denormalised table, two stand-ins for analytical logs.

Generators are pure Python and depend on their seed alone.  A query is a dict of query_id, template, split,
sql (over a relation) and weight; its filter is read back from the SQL text by ``plans.sqlfilters``.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from datetime import date, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Fixed values of the given tables.
REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
EVENTS = ("view", "click", "purchase", "signup", "error")
RELATION = "denorm"


def _year(col: str, y: int) -> str:
    return f"{col} >= '{y}-01-01' AND {col} < '{y + 1}-01-01'"


def _next(d: date, months: int) -> date:
    m = d.month - 1 + months
    return date(d.year + m // 12, m % 12 + 1, 1)


def _q3(r):
    d = date(1998, 3, 1) + timedelta(days=r.randrange(31))
    return f"c_mktsegment = '{r.choice(SEGMENTS)}' AND o_orderdate < '{d}' AND l_shipdate > '{d}'"


def _q3_narrow(r):
    d = date(1998, 3, 1) + timedelta(days=r.randrange(31))
    return f"c_mktsegment = '{r.choice(SEGMENTS)}' AND o_orderdate < '{d}' AND o_orderdate >= '{d - timedelta(days=121)}' AND l_shipdate > '{d}'"


def _q5(r, regions=REGIONS):
    x = r.choice(regions)
    return f"c_region = '{x}' AND s_region = '{x}' AND c_nationkey = s_nationkey AND {_year('o_orderdate', r.randrange(1996, 2001))}"


def _q6(r):
    x = r.randrange(2, 10)
    return f"{_year('l_shipdate', r.randrange(1996, 2001))} AND l_discount BETWEEN 0.{x - 1:02d} AND {'0.10' if x == 9 else f'0.{x + 1:02d}'} AND l_quantity < {r.choice((24, 25))}"


def _q8(r, regions=REGIONS):
    return f"c_region = '{r.choice(regions)}' AND o_orderdate >= '1998-01-01' AND o_orderdate < '2000-01-01' AND p_type = '{r.choice(TYPES)}'"


def _q10(r):
    d = _next(date(1996, 1, 1), r.randrange(24))
    return f"l_returnflag = 'R' AND o_orderdate >= '{d}' AND o_orderdate < '{_next(d, 3)}'"


def _q12(r, priorities):
    a, b = sorted(r.sample(priorities, 2))
    return f"o_orderpriority IN ('{a}', '{b}') AND {_year('l_shipdate', r.randrange(1996, 2001))} AND l_linestatus = 'F' AND o_orderdate < l_shipdate"


def _q14(r):
    d = _next(date(1996, 1, 1), r.randrange(60))
    return f"l_shipdate >= '{d}' AND l_shipdate < '{_next(d, 1)}'"


def _q19(r):
    parts = []
    for size, low in ((5, r.randrange(1, 11)), (10, r.randrange(10, 21)), (15, r.randrange(20, 31))):
        parts.append(f"(p_brand = 'Brand#{r.randrange(1, 26)}' AND l_quantity BETWEEN {low} AND {low + 10} AND p_size BETWEEN 1 AND {size})")
    return f"({' OR '.join(parts)}) AND l_linestatus = 'O'"


PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
TEMPLATES = {"q3": _q3, "q5": _q5, "q6": _q6, "q8": _q8, "q10": _q10, "q12": lambda r: _q12(r, PRIORITIES), "q14": _q14, "q19": _q19}
EXTRA = {"q3n": _q3_narrow}


def generate(seed: int, per_template: int, split: str, templates=None, relation: str = RELATION) -> list[dict]:
    """``per_template`` queries of each template with their own random constants."""
    out = []
    for k, (name, make) in enumerate((templates or TEMPLATES).items()):
        r = random.Random(f"{seed}:{name}")
        for i in range(per_template):
            where = make(r)
            out.append({"query_id": k * per_template + i, "template": name, "split": split, "where": where, "sql": f"SELECT * FROM {relation} WHERE {where}", "weight": 1})
    return out


def drift(seed: int, per_template: int, years: tuple[int, int], split: str) -> list[dict]:
    """The year-bound templates with constants from some years only: a workload that moves on."""

    def q5(r):
        x = r.choice(REGIONS)
        return f"c_region = '{x}' AND s_region = '{x}' AND {_year('o_orderdate', r.randrange(years[0], years[1] + 1))}"

    def q6(r):
        x = r.randrange(2, 9)
        return f"{_year('l_shipdate', r.randrange(years[0], years[1] + 1))} AND l_discount BETWEEN 0.{x - 1:02d} AND 0.{x + 1:02d} AND l_quantity < 24"

    def q14(r):
        d = _next(date(years[0], 1, 1), r.randrange(12 * (years[1] - years[0] + 1)))
        return f"l_shipdate >= '{d}' AND l_shipdate < '{_next(d, 1)}'"

    return generate(seed, per_template, split, {"q5": q5, "q6": q6, "q14": q14})


def _zipf(r: random.Random, xs):
    return r.choices(xs, [1 / (i + 1) for i in range(len(xs))])[0]


def event_log(seed: int, n: int, split: str) -> list[dict]:
    """Skewed analytical queries on events: the three example shapes, and user, value and time ranges."""
    r, out = random.Random(f"{seed}:events"), []
    for i in range(n):
        day = date(2024, 1, 1) + timedelta(days=r.randrange(28))
        kind = _zipf(r, ("type", "props", "error", "user", "window"))
        where = {
            "type": lambda: f"event_type = '{_zipf(r, ('purchase', 'click', 'view'))}'",
            "props": lambda: "get_json_object(props, '$.k') = '69'",
            "error": lambda: f"event_type = 'error' AND value < {r.choice((10, 5, 8))}",
            "user": lambda: f"user_id BETWEEN {(u := 10 * _zipf(r, range(10)))} AND {u + 9} AND value > {r.choice((50, 80))}",
            "window": lambda: f"ts >= '{day}' AND ts < '{day + timedelta(days=2)}' AND event_type = '{_zipf(r, EVENTS)}'",
        }[kind]()
        out.append({"query_id": i, "template": f"event-{kind}", "split": split, "where": where, "sql": f"SELECT * FROM events WHERE {where}", "weight": 1})
    return out


def document_log(seed: int, n: int, split: str) -> list[dict]:
    r, out = random.Random(f"{seed}:documents"), []
    for i in range(n):
        kind = _zipf(r, ("lang", "quality", "source", "toxic"))
        where = {
            "lang": lambda: f"lang = '{_zipf(r, ('de', 'fr', 'es', 'en'))}' AND n_chars >= {r.choice((1000, 2000))}",
            "quality": lambda: f"quality = 1 AND n_chars < {r.choice((2000, 1000))}",
            "source": lambda: f"source IN ('src{r.randrange(20)}', 'src{r.randrange(20)}')",
            "toxic": lambda: "toxic = 1",
        }[kind]()
        out.append({"query_id": i, "template": f"doc-{kind}", "split": split, "where": where, "sql": f"SELECT * FROM docs WHERE {where}", "weight": 1})
    return out


def order_log(orders: DataFrame) -> DataFrame:
    """(o_orderkey, unit, lo, hi): the log that the table of orders carries.  Each order asks for the lines shipped in the
    month (urgent ones), year (low ones) or quarter (others) of its date."""
    day, priority = F.to_date("o_orderdate"), F.col("o_orderpriority")
    unit = F.when(priority == "1-URGENT", "month").when(priority == "5-LOW", "year").otherwise("quarter")
    spans = {"month": 1, "quarter": 3, "year": 12}
    lo = F.coalesce(*[F.when(F.col("unit") == u, F.trunc(day, u)) for u in spans])
    hi = F.coalesce(*[F.when(F.col("unit") == u, F.add_months("__lo", n)) for u, n in spans.items()])
    out = orders.withColumn("unit", unit).withColumn("__lo", lo).withColumn("hi", hi.cast("string"))
    return out.select("o_orderkey", "unit", F.col("__lo").cast("string").alias("lo"), "hi")


LOG_SCHEMA = "query_id long, template string, split string, sql string, weight long"


def log_frame(spark: SparkSession, log: list[dict]) -> DataFrame:
    return spark.createDataFrame([(q["query_id"], q["template"], q["split"], q["sql"], q["weight"]) for q in log], LOG_SCHEMA)


def load_log(spark: SparkSession, source: str | DataFrame, fmt: str = "parquet") -> DataFrame:
    """A query log from a table or files (parquet, json, csv), alike texts folded into one row with their weight.

    The signature is the text with white space folded; the work is one aggregation before anything is parsed."""
    df = source if isinstance(source, DataFrame) else spark.read.format(fmt).options(header="true").load(source)
    df = df.withColumn("sql", F.trim(F.regexp_replace("sql", r"\s+", " ")))
    first = [F.min(c).alias(c) for c in ("query_id", "template", "split") if c in df.columns]
    weight = F.sum(F.col("weight").cast("long")) if "weight" in df.columns else F.count("*")
    return df.groupBy("sql").agg(*first, weight.alias("weight"))


def clauses(log: list[dict], spark: SparkSession) -> Iterator[tuple[dict, tuple]]:
    from ..plans.sqlfilters import extract

    for q in log:
        yield q, extract(spark, q["sql"])
