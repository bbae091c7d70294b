"""Measures: tuples scanned, selectivity, response time, objective, balance, coverage, load cost."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import predicates as P
from ..functions import vectors as V
from ..plans import scan, skipping
from . import cluster
from .layout import Layout, block_table, layout_zones, plain, weights_of
from .mining import Feature, covers


def tuples_scanned(layout: Layout, queries: list[P.Conjunction], use_features: bool = True, use_ranges: bool = True) -> np.ndarray:
    """Rows of the blocks each query keeps; no data is read."""
    n = layout.blocks["n"].to_numpy()
    return np.array([int(n[skipping.plan(layout, q, use_features, use_ranges)].sum()) for q in queries], np.int64)


def planned_measures(rows: DataFrame, features: list[Feature], queries: list[P.Conjunction]) -> tuple[int, float, float]:
    """Blocks, mean share of tuples scanned and objective of a planned layout, of rows that carry part_key and block.

    The executors judge the block table some blocks at a time: a layout of a block for every fifty rows has a catalog that
    no driver need hold."""
    use = layout_zones(rows.schema)
    schema, m = rows.schema, len(queries)
    table = block_table(rows, list(use), [F.bit_or(w) for w in V.word_columns([f.sql for f in features])])

    def judge(batches):
        for pdf in batches:
            if len(pdf):
                part = Layout(features, plain(pdf, use), use, schema)
                yield pd.DataFrame({"blocks": [len(pdf)], "n": [part.rows], "scanned": [tuples_scanned(part, queries).tolist()], "objective": [objective(part)]})

    got = table.mapInPandas(judge, "blocks long, n long, scanned array<long>, objective double")
    row = got.agg(F.sum("blocks"), F.sum("n"), F.sum("objective"), *[F.sum(F.col("scanned")[i]) for i in range(m)]).first()
    return int(row[0] or 0), float(np.mean(row[3:])) / max(1, row[1] or 0) if row[0] and m else 0.0, float(row[2] or 0.0)


def selectivity(df: DataFrame, queries: list[P.Conjunction]) -> np.ndarray:
    """Share of rows that pass each query, all in one scan: the fewest tuples any layout could read."""
    cols = [f"avg(CAST(coalesce({P.to_sql(q)}, false) AS INT)) AS q{i}" for i, q in enumerate(queries)]
    row = df.selectExpr(*cols).first()
    return np.array([row[i] or 0.0 for i in range(len(queries))])


def time_queries(run: Callable[[str], DataFrame], texts: list[str], runs: int = 1) -> list[float]:
    """Wall seconds of each query to a sink that discards rows, skip check included; the median of ``runs``."""
    out = []
    for t in texts:
        seen = []
        for _ in range(runs):
            began = time.time()
            run(t).write.format("noop").mode("overwrite").save()
            seen.append(time.time() - began)
        out.append(statistics.median(seen))
    return out


def compare(a: list[float], b: list[float]) -> dict[str, float]:
    """How many times faster b is: of means, and the mean of ratios."""
    return {"of_means": sum(a) / max(sum(b), 1e-9), "mean_ratio": float(np.mean(np.array(a) / np.maximum(b, 1e-9)))}


def skip_overhead(layout: Layout, queries: list[P.Conjunction]) -> dict[str, float]:
    """Seconds of the skip check alone, and what the catalog takes in the driver's memory: union vectors, value ranges
    and the rest of the block table, and features."""
    layout.unions()
    began = time.time()
    for q in queries:
        skipping.plan(layout, q)
    seconds = (time.time() - began) / max(1, len(queries))
    ranges = [c for c in layout.blocks.columns if c.startswith(("lo_", "hi_", "nulls_"))]
    size = layout.blocks.drop(columns=["uv"]).memory_usage(deep=True)
    return {"seconds_per_query": seconds, "union_vector_bytes": float(layout.unions().nbytes), "value_range_bytes": float(size[ranges].sum()),
            "other_block_bytes": float(size.drop(ranges).sum()), "feature_bytes": float(sum(len(f.sql) for f in layout.features))}


def objective(layout: Layout, weights: str = "support", block_weight: str = "rows") -> float:
    return cluster.objective(layout.unions(), layout.blocks["n"], weights_of(layout.features, weights), block_weight)


def block_sizes(layout: Layout, min_size: int) -> dict[str, float]:
    """Rows per block.  A cluster reaches ``min_size``, but for one per date partition; the pieces of a vector that is cut
    hold it on average, so a block counts as undersized below half of it."""
    n = layout.blocks["n"]
    under = layout.blocks[2 * n < min_size].groupby("part_key").size()
    return {"blocks": len(n), "least": int(n.min()), "mean": float(n.mean()), "most": int(n.max()), "undersized_per_partition": int(under.max()) if len(under) else 0}


def reduction(counts: DataFrame) -> DataFrame:
    """Distinct vectors over tuples, per date partition."""
    return counts.groupBy("part_key").agg(F.count("*").alias("vectors"), F.sum("n").alias("tuples")).withColumn("ratio", F.col("vectors") / F.col("tuples"))


def predictability(features: list[Feature], queries: list[P.Conjunction]) -> float:
    """Share of queries that at least one feature subsumes."""
    return float(covers(features, queries).any(axis=0).mean()) if queries and features else 0.0


def feature_curve(features: list[Feature], queries: list[P.Conjunction], steps=(1, 2, 5, 10, 15, 20, 30)) -> pd.DataFrame:
    """Coverage as features are added in order."""
    c = covers(features, queries)
    return pd.DataFrame([(m, float(c[:m].any(axis=0).mean())) for m in steps if m <= len(features)], columns=["features", "covered"])


def feature_stats(features: list[Feature], queries: list[P.Conjunction]) -> pd.DataFrame:
    """Queries per feature, and how many of them another feature has too."""
    c = covers(features, queries)
    return pd.DataFrame({"feature": [f.sql for f in features], "queries": c.sum(axis=1), "shared": (c & (c.sum(axis=0) > 1)).sum(axis=1)})


def features_per_query(features: list[Feature], queries: list[P.Conjunction]) -> pd.DataFrame:
    """How many queries have how many features."""
    n = pd.Series(covers(features, queries).sum(axis=0)).value_counts().sort_index()
    return pd.DataFrame({"features": n.index.astype(int), "queries": n.to_numpy().astype(int)})


def feature_overlap(features: list[Feature], queries: list[P.Conjunction]) -> pd.DataFrame:
    """Pairs of features by the queries that both subsume, over those that either does."""
    c = covers(features, queries).astype(np.int64)
    both, n = c @ c.T, c.sum(axis=1)
    rows = [(i, j, int(both[i, j]), float(both[i, j] / max(1, n[i] + n[j] - both[i, j]))) for i in range(len(c)) for j in range(i + 1, len(c))]
    return pd.DataFrame(rows, columns=["a", "b", "both", "jaccard"])


def load_breakdown(layout: Layout) -> dict[str, float]:
    return dict(layout.steps)


def scan_metrics(df: DataFrame) -> dict[str, int]:
    """Files, rows and bytes that the executed plan's scans really read; runs the query."""
    df.collect()
    out = {"numFiles": 0, "numOutputRows": 0, "filesSize": 0}

    def walk(node):
        name = node.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            return walk(node.executedPlan())
        if "QueryStage" in name:
            return walk(node.plan())
        if name.startswith(("Scan", "BatchScan", "InMemoryTableScan")):
            for k in out:
                m = node.metrics().get(k)
                if m.isDefined():
                    out[k] += m.get().value()
        it = node.children().iterator()
        while it.hasNext():
            walk(it.next())
        return None

    walk(df._jdf.queryExecution().executedPlan())
    return out


def rows_read(df: DataFrame) -> int:
    """Rows that the scan reads of the blocks it was given: Parquet's own filters, which leave out more inside a file,
    are off for the run."""
    return rows_read_all(df.sparkSession, [lambda: df])[0]


def rows_read_all(spark: SparkSession, made: list[Callable[[], DataFrame]], at_once: int = 4) -> list[int]:
    """The same of several queries, some at a time."""
    key = "spark.sql.parquet.filterPushdown"
    before = spark.conf.get(key)
    spark.conf.set(key, "false")
    try:
        with ThreadPoolExecutor(at_once) as pool:
            return list(pool.map(lambda make: scan_metrics(make().agg(F.count("*")))["numOutputRows"], made))
    finally:
        spark.conf.set(key, before)


def false_skips(spark: SparkSession, layout: Layout, df: DataFrame, conditions: list[str], **how) -> int:
    """Rows that the skipping scan loses or invents against the full table, as multisets; must be 0.

    Each side folds its rows of each query into a count and two sums of row hashes, which differ if the multisets do
    (but for chance of about 2 to the -100); the full side takes one pass for all queries."""
    names = sorted(df.columns)
    prints = [F.xxhash64(F.lit(s), *names).cast("decimal(38,0)").alias(f"__h{s}") for s in (1, 2)]
    fold = [F.count("*"), F.sum("__h1"), F.sum("__h2")]
    marks = [x for i, c in enumerate(conditions) for x in (F.sum(F.when(F.expr(c), F.lit(1)).otherwise(0)).alias(f"n{i}"), *[F.sum(F.when(F.expr(c), F.col(f"__h{s}"))).alias(f"h{s}{i}") for s in (1, 2)])]
    whole = []
    for k in range(0, len(conditions), 20):  # a projection of them all would be too large to compile
        row = df.select("*", *prints).agg(*marks[3 * k : 3 * (k + 20)]).first()
        whole += [tuple(row[3 * i : 3 * i + 3]) for i in range(len(row) // 3)]

    def differs(i: int) -> bool:
        got = tuple(scan.read(spark, layout, conditions[i], **how).select(*names).select("*", *prints).agg(*fold).first())
        return got != (whole[i][0] or 0, *whole[i][1:])

    with ThreadPoolExecutor(4) as pool:
        bad = [i for i, b in enumerate(pool.map(differs, range(len(conditions)))) if b]
    lost = 0
    for i in bad:
        want, got = df.where(conditions[i]).select(*names), scan.read(spark, layout, conditions[i], **how).select(*names)
        lost += max(1, want.exceptAll(got).count() + got.exceptAll(want).count())
    return lost
