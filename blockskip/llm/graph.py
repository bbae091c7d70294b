"""Connected components of an edge table.

Partitions shrink their edges to stars first.  Up to ``WHOLE`` star edges (tens of megabytes, checked) one task
joins them; beyond, stars shrink in rounds of joins in which no node's edges meet in one task."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


WHOLE = 2_000_000


def union_find(a: list, b: list) -> dict:
    """Node to smallest node of its component, over the edges given."""
    up: dict = {}

    def root(x):
        top = x
        while (y := up.get(top, top)) != top:
            top = y
        while (y := up.get(x, x)) != top:
            up[x], x = top, y
        return top

    for x, y in zip(a, b, strict=True):
        x, y = root(x), root(y)
        if x != y:
            up[max(x, y)] = min(x, y)
    return {x: root(x) for x in list(up)}


def local_forest(edges: DataFrame) -> DataFrame:
    """Each partition's edges as stars around the smallest node; same components, at most as many rows as nodes.

    Edges are taken in bounded batches, and each batch shrinks to stars by itself."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            stars = union_find(batch.column("a").to_pylist(), batch.column("b").to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(list(stars), pa.int64()), pa.array(list(stars.values()), pa.int64())], ["a", "b"])

    return edges.select("a", "b").mapInArrow(run, "a long, b long")


def _join_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    a, b = [], []
    for batch in batches:
        a += batch.column("a").to_pylist()
        b += batch.column("b").to_pylist()
    found = union_find(a, b)
    roots = set(found.values()) - set(found)
    nodes, tops = [*found, *roots], [*found.values(), *roots]
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(tops, pa.int64())], ["node", "root"])


def components(edges: DataFrame, rounds: int = 64, whole: int = WHOLE) -> DataFrame:
    """(node, root) for every node of an edge (a, b) with a <> b; root is the smallest node of the component, a root's own row included."""
    now = durable(local_forest(edges).distinct())
    if now.count() <= whole:
        return now.coalesce(1).mapInArrow(_join_all, "node long, root long")
    state = None
    for _ in range(rounds):
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        smallest = large.groupBy("a").agg(F.min("b").alias("m"))
        linked = large.join(smallest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = durable(smallest.select("a", F.col("m").alias("b")).union(linked).distinct())
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if seen == state:
            break
        state = seen
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select("b", "b").distinct())
