"""Other ways to cut a table into blocks: by month only, by a grid of column ranges, by hash, and the bounds."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import predicates as P


def month_blocks(df: DataFrame) -> DataFrame:
    """One block per date partition."""
    return df.withColumn("block", F.lit(0).cast("long"))


def cut_points(df: DataFrame, column: str, parts: int) -> list[float]:
    """Inner boundaries of equally filled ranges, by one approximate aggregation."""
    if parts <= 1:
        return []
    return df.agg(F.percentile_approx(column, [i / parts for i in range(1, parts)], 10000)).first()[0]


def _cell(column: str, cuts) -> tuple[Column, int]:
    """Number of the range or value a row falls in; nulls have a cell of their own."""
    out = F.lit(0)
    for c in cuts:
        out = out + F.when(F.col(column) > c, 1).otherwise(0)
    return F.when(F.col(column).isNull(), F.lit(len(cuts) + 1)).otherwise(out), len(cuts) + 2


def range_blocks(df: DataFrame, cuts: dict[str, list]) -> DataFrame:
    """Composite range partitioning inside each date partition: one block per cell of the grid.

    ``cuts`` maps a column to the inner boundaries of its ranges: the last value of each range but the last."""
    block: Column = F.lit(0).cast("long")
    for column, at in cuts.items():
        cell, n = _cell(column, at)
        block = block * n + cell.cast("long")
    return df.withColumn("block", block)


def frequent_columns(queries: list[P.Conjunction], top: int = 4) -> list[str]:
    """Columns that the log filters most: the automatic stand-in for choosing by hand."""
    seen = Counter(c for q in queries for c in P.columns_of(q) if c.isidentifier())
    return [c for c, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:top]]


def hash_blocks(df: DataFrame, per_partition: int, seed: int = 0) -> DataFrame:
    """Rows dealt by a hash: the floor of what any layout should beat."""
    keys = [c for c in df.columns if c != "part_key"]
    return df.withColumn("block", F.pmod(F.xxhash64(F.lit(seed), *keys), F.lit(per_partition)))


def kmeans_blocks(counts: DataFrame, m: int, blocks: int, seed: int = 1) -> DataFrame:
    """Ablation: clusters of vectors by Euclidean distance of their bits, over all partitions."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    bits = F.array(*[F.getbit("fv", F.lit(i)).cast("double") for i in range(m)])
    rows = counts.withColumn("features", array_to_vector(bits))
    model = KMeans(k=blocks, seed=seed, weightCol="n").fit(rows)
    return model.transform(rows).select("part_key", "fv", F.col("prediction").cast("long").alias("block"), "n", F.lit(1).cast("long").alias("pieces"))
