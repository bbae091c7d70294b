"""Mixing sources to target weights by weighted fair queueing.

Each document of a source waits in a queue in a hashed order, once per epoch.  It is served in packets of at most a
``GRAIN``-th of its source's target, and a packet's virtual finish time is the words of its queue up to its end divided
by the source's target.  All packets of all queues are range-sorted by that time; the merged order is cut when the
total budget is reached, and the packet that straddles the cut gives the words up to it.  So each source's share at
the cut is within one packet of its target.

Both running sums, along the queues and along the merged order, are taken the same way: a global range sort, one sum
per task (collected: a number per task and source), and a pass in which each task starts from what the tasks before it
hold.  No window holds a source, and no task holds more than its range.

Edge cases: a null source is a source of its own and sorts last; null or empty text has size 0 and takes nothing;
repeated rows are documents of their own, next to each other in the queue (rows alike in id and text are
interchangeable, so reruns agree); rows without doc_id are ordered by their text; an empty table gives an empty
result; other columns of the input, of whatever name, are ignored by ``plan`` and carried along by ``mix``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import WORD, durable, parts_for, word_count

_WORD = re.compile(WORD)
#: Weights by rank of the source, repeating.
WEIGHTS = (5.0, 2.0, 1.0)
BUDGET, EPOCHS, SEED = 1.5, 2, "mix"
#: A packet holds at most this part of its source's target, and one word at least.
GRAIN = 512
#: Rows of a task's range.
RANGE = 200_000
#: Sources are configuration: more than this many is an error, not a plan.
MAX_SOURCES = 100_000


def water_fill(sizes: list[int], weights: list[float], budget: float, epochs: int) -> list[float]:
    """Shares of ``budget`` by weight, none above ``epochs`` times its size; the excess is shared again.

    Sources are closed in order of the level at which they fill up, so one pass settles all."""
    order = sorted(range(len(sizes)), key=lambda i: (epochs * sizes[i] / weights[i], i))
    left, weight, out = float(budget), float(sum(weights)), [0.0] * len(sizes)
    for n, i in enumerate(order):
        level = left / weight
        if level * weights[i] <= epochs * sizes[i]:
            for j in order[n:]:
                out[j] = level * weights[j]
            break
        out[i] = float(epochs * sizes[i])
        left -= out[i]
        weight -= weights[i]
    return out


def _queue(docs: DataFrame, row) -> DataFrame:
    """(row, doc_id, source, size, place, tie): ``place`` is the hashed order inside the source."""
    key = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null:"), F.coalesce(F.md5(F.coalesce("text", F.lit(""))), F.lit(""))))
    return docs.select(
        row.alias("row"), "doc_id", "source", word_count(F.col("text")).alias("size"),
        F.md5(F.concat(F.lit(f"{SEED}:"), key)).alias("place"), F.xxhash64("text").alias("tie"),
    )


def running(rows: DataFrame, order: list[str], value: str, within: str | None, n: int) -> DataFrame:
    """The rows with ``before``: the sum of ``value`` over the rows ahead of each in the global order, or in the order of
    its own ``within``, an integer column that ``order`` begins with."""
    placed = rows.repartitionByRange(parts_for(n, RANGE), *order).sortWithinPartitions(*order).withColumn("part", F.spark_partition_id())
    placed = durable(placed)
    group = F.col(within) if within else F.lit(0)
    sums = placed.groupBy("part", group.alias("g")).agg(F.sum(value).alias("s")).collect()  # a row per task and source
    ahead: dict[tuple[int, int], int] = {}
    total: dict[int, int] = {}
    for r in sorted(sums, key=lambda r: (r.part, r.g)):
        ahead[r.part, r.g] = total.get(r.g, 0)
        total[r.g] = ahead[r.part, r.g] + r.s
    names = [c for c in placed.columns if c != "part"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, 0
        for batch in batches:
            if not batch.num_rows:
                continue
            v = batch.column(value).to_numpy()
            g = batch.column(within).to_numpy() if within else np.zeros(len(v), np.int64)
            part = batch.column("part")[0].as_py()
            upto = np.cumsum(v)
            cut = np.flatnonzero(np.r_[True, g[1:] != g[:-1]])
            base = np.array([held if i == 0 and g[0] == last else ahead[part, int(g[i])] for i in cut], np.int64)
            shift = base - (upto[cut] - v[cut])
            before = upto - v + np.repeat(shift, np.diff(np.r_[cut, len(v)]))
            last, held = int(g[-1]), int(before[-1] + v[-1])
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], pa.array(before)], [*names, "before"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in placed.schema.fields if f.name != "part")
    return placed.mapInArrow(run, f"{schema}, before long")


def _served(queue: DataFrame, weights: tuple[float, ...], budget: float, epochs: int) -> DataFrame:
    """(row, doc_id, source, size, source_size, target, begin, turns) of a durable queue: words taken by epoch."""
    spark = queue.sparkSession
    totals = queue.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(totals) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    totals.sort(key=lambda r: (r.source is None, (r.source or "").encode("utf-32-be")))
    n, sizes = sum(r.n for r in totals), [r.source_size for r in totals]
    targets = water_fill(sizes, [weights[i % len(weights)] for i in range(len(sizes))], budget * sum(sizes), epochs)
    known = spark.createDataFrame([(r.source, i, s, t) for i, (r, s, t) in enumerate(zip(totals, sizes, targets, strict=True))],
                                  "k_source string, rank long, source_size long, target double")
    placed = queue.join(F.broadcast(known), F.col("source").eqNullSafe(F.col("k_source"))).drop("k_source")
    placed = durable(running(placed, ["rank", "place", "tie", "row"], "size", "rank", n)).withColumnRenamed("before", "begin")
    grain = F.greatest(F.lit(1), F.floor(F.col("target") / GRAIN)).cast("long")
    turns = placed.where("size > 0 AND target > 0").select("row", "rank", "size", "begin", "source_size", "target", grain.alias("grain"), F.explode(F.array(*map(F.lit, range(epochs)))).alias("epoch"))
    packets = turns.select("*", F.explode(F.sequence(F.lit(0), F.floor((F.col("size") - 1) / F.col("grain")).cast("long"))).alias("k"))
    upto = F.least(F.col("size"), (F.col("k") + 1) * F.col("grain"))
    packets = packets.select(
        "row", "rank", "epoch", (F.col("epoch") * F.col("source_size") + F.col("begin") + upto).alias("end"), (upto - F.col("k") * F.col("grain")).alias("words"),
        ((F.col("epoch") * F.col("source_size") + F.col("begin") + upto).cast("double") / F.col("target")).alias("finish"),
    )
    total = int(budget * sum(sizes))
    merged = running(packets, ["finish", "rank", "end"], "words", None, epochs * n)
    taken = merged.withColumn("words", F.greatest(F.lit(0), F.least(F.col("words"), F.lit(total) - F.col("before")))).where("words > 0")
    turn = [F.coalesce(F.sum(F.when(F.col("epoch") == e, F.col("words"))), F.lit(0)) for e in range(epochs)]
    taken = taken.groupBy("row").agg(F.array(*turn).alias("turns"))
    return placed.join(taken, "row", "left").withColumn("turns", F.coalesce("turns", F.array(*[F.lit(0).cast("long")] * epochs)))


def plan(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, epochs: int = EPOCHS) -> DataFrame:
    """One row per document: its source's size and target, the words taken, and when its first service begins and ends.

    ``budget`` is a multiple of all words.  In fluid service the cut lies at time 1.0."""
    served = _served(durable(_queue(docs, F.monotonically_increasing_id())), weights, budget, epochs)
    time = lambda x: F.when(F.col("target") > 0, x / F.col("target"))
    return served.select(
        "doc_id", "source", F.col("size").cast("long").alias("size"), "source_size", "target", F.aggregate("turns", F.lit(0).cast("long"), lambda a, x: a + x).alias("taken"),
        "begin", time(F.col("begin")).alias("virtual_start"), time(F.col("begin") + F.col("size")).alias("virtual_finish"),
    )


@F.pandas_udf(T.StringType())
def cut_text(text: pd.Series, words: pd.Series) -> pd.Series:
    """The text up to its last taken word, white space as it is."""
    out = []
    for t, n in zip(text, words, strict=True):
        end = 0
        for k, m in enumerate(_WORD.finditer(t), 1):
            end = m.end()
            if k == n:
                break
        out.append(t[:end])
    return pd.Series(out)


def mix(docs: DataFrame, ordered: bool = False, weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, epochs: int = EPOCHS) -> DataFrame:
    """The mixed rows themselves: each row once per epoch in which it is served, its text cut after the words taken.
    ``ordered`` range-sorts the result by virtual finish time over all sources.  Every row has a key of its own, so the
    words of the result are the words that ``plan`` takes, whatever repeats."""
    keyed = durable(docs.withColumn("__row", F.monotonically_increasing_id()))
    served = _served(durable(_queue(keyed, F.col("__row"))), weights, budget, epochs)
    turns = served.select(
        F.col("row").alias("__row"), F.col("size").alias("__size"), F.col("source").alias("__queue"),
        F.posexplode("turns").alias("__epoch", "__words"), "begin", "source_size", "target",
    ).where("__words > 0")
    turns = turns.withColumn("__finish", (F.col("__epoch") * F.col("source_size") + F.col("begin") + F.col("__words")) / F.col("target"))
    rows = keyed.join(turns.select("__row", "__size", "__words", "__finish", "__queue"), "__row")
    rows = rows.withColumn("text", F.when(F.col("__words") == F.col("__size"), F.col("text")).otherwise(cut_text(F.col("text"), F.col("__words"))))
    if ordered:
        rows = rows.orderBy("__finish", "__queue", "__row")
    return rows.select(*docs.columns)
