"""Shared plumbing of the text operators: reading, durable cuts of lineage, Arrow helpers."""

from __future__ import annotations

import os
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than the six ASCII white-space characters.
WORD = r"[^ \t-\r]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names; on one machine a temporary one where it is unset."""
    sc = spark.sparkContext
    current = sc._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get()
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if folder is None:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = os.path.join(tempfile.gettempdir(), f"blockskip-checkpoints-{uuid.uuid4().hex}")
    sc.setCheckpointDir(folder)
    return folder


def durable(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder and read on from there; survives lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def word_count(text: Column) -> Column:
    """Number of words; null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def text_bytes(docs: DataFrame) -> int:
    """Bytes of text in all rows, to size the number of groups and buckets by."""
    return docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0


def parts_for(total: int, each: int, least: int = 1) -> int:
    return max(least, -(-total // each))


def column(batch: pa.RecordBatch | pa.Table, name: str) -> pa.Array:
    got = batch.column(name)
    return got.combine_chunks() if isinstance(got, pa.ChunkedArray) else got


def row_key(docs: DataFrame) -> Column:
    """A well-spread hash of a row: by doc_id, and by text where doc_id is null."""
    return F.xxhash64("doc_id", F.when(F.col("doc_id").isNull(), F.col("text")))
