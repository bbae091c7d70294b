"""Rows are queryable as they arrive and organised once their day is closed.

Two queries run over a stream.  ``ingest`` appends each micro-batch to a raw layout: blocks with union vectors of all
ones, so features never skip them, and value ranges, which may.  ``organise_as_days_close`` counts vectors by day under
a watermark; the state lets go of a day's counts when the watermark has passed it, and then the day's raw rows are
organised into blocks.  The commit that adds them also names the day and the raw batch up to which it took them over,
so a reader of both layouts sees each row once, whichever of the two queries is ahead.  Late rows of a closed day stay
raw, and are read there, until ``fold_late`` appends them.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions import vectors as V
from ..operators import layout as L
from ..operators.layout import Layout
from ..operators.mining import Feature
from ..plans import scan


def with_day(df: DataFrame, ts: str = "ts") -> DataFrame:
    return df.withColumn("part_key", F.date_trunc("day", ts).cast("timestamp_ntz"))


def ingest(stream: DataFrame, path: str, features: list[Feature], zones: list[str], checkpoint: str, ts: str = "ts") -> StreamingQuery:
    """Appends each micro-batch as raw blocks of version 0, a block a day; a batch that is replayed replaces itself."""
    L.save_features(stream.sparkSession, features, path, 0)

    def put(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            rows = with_day(batch, ts).withColumn("block", F.lit(number).cast("long"))
            L.write(rows, path, 0, features, zones, name="raw", organised=False, batch=number)

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _organised(spark: SparkSession, path: str) -> Layout | None:
    """The organised layout; None before its first commit."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/layouts")
    there = folder.getFileSystem(spark._jsc.hadoopConfiguration()).exists(folder)
    return L.open_layout(spark, path) if there else None


def still_raw(raw: Layout, organised: Layout | None) -> Layout:
    """The raw blocks that no commit took over."""
    closed = organised.closed if organised else {}
    left = raw.blocks["batch"] > raw.blocks["part_key"].map(closed).fillna(-1)
    return replace(raw, blocks=raw.blocks[left].reset_index(drop=True), partial=True)


def _take_over(spark: SparkSession, raw_path: str, path: str, features: list[Feature], days: list[str], min_size: int) -> None:
    """Raw rows of some days, as far as they are committed, become organised blocks in one commit."""
    raw, done = L.open_layout(spark, raw_path, 0), _organised(spark, path)
    left = still_raw(raw, done)
    left.blocks = left.blocks[left.blocks["part_key"].isin(days)].reset_index(drop=True)
    if not len(left.blocks):
        return
    rows = scan.relation(spark, left, ())
    upto = {d: raw.batch for d in set(left.blocks["part_key"])}
    if done is None:
        L.load(rows, features, path, min_size, zones=list(raw.zones), name="organised", closed=upto)
    else:
        L.append(spark, done, rows, min_size, closed=upto)


def organise_as_days_close(stream: DataFrame, raw_path: str, path: str, features: list[Feature], min_size: int, checkpoint: str, ts: str = "ts",
                           late: str = "1 hour") -> StreamingQuery:
    """Organises each day when the watermark has passed it.  A replayed micro-batch finds its days taken over."""
    spark = stream.sparkSession

    def close(batch: DataFrame, number: int) -> None:
        days = [r[0] for r in batch.select(F.date_format("day.start", "yyyy-MM-dd")).distinct().collect()]  # days of one micro-batch
        fresh = set(days) - set((found := _organised(spark, path)) and found.closed or {})
        if fresh:
            _take_over(spark, raw_path, path, features, sorted(fresh), min_size)

    counts = vector_counts(stream, [f.sql for f in features], ts, late)
    return counts.writeStream.outputMode("append").foreachBatch(close).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def fold_late(spark: SparkSession, raw_path: str, path: str, features: list[Feature], min_size: int) -> None:
    """Late rows of closed days join the organised layout."""
    done = _organised(spark, path)
    if done is not None:
        _take_over(spark, raw_path, path, features, sorted(done.closed), min_size)


def read(spark: SparkSession, raw_path: str, path: str, condition: str) -> DataFrame:
    """Rows that pass a condition, from organised and raw blocks, each once."""
    done = _organised(spark, path)
    rows = scan.read(spark, still_raw(L.open_layout(spark, raw_path, 0), done), condition)
    return rows if done is None else scan.read(spark, done, condition).unionByName(rows)


def vector_counts(stream: DataFrame, features: list[str], ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Running (day, vector) counts under a watermark: the reduction of rows still arriving."""
    rows = V.with_vector(stream, features).withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return rows.groupBy(F.window(ts, "1 day").alias("day"), "fv").agg(F.count("*").alias("n"))


def run_available(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs a streaming aggregation over what is there now and returns its table."""
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def sliding_support(log: DataFrame, ts: str, filters: dict[str, str], width: str = "1 day", slide: str = "1 hour") -> DataFrame:
    """How many recent queries each filter's flag column marks, window by window: the signal that a workload drifts."""
    marks = [F.sum(F.expr(f"CASE WHEN {c} THEN 1 ELSE 0 END")).alias(n) for n, c in filters.items()]
    return log.groupBy(F.window(ts, width, slide).alias("w")).agg(F.count("*").alias("queries"), *marks)


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
