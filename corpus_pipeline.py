"""The corpus pipeline: quality classifier, near-duplicates, substring dedup, mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the one before kept.  All but the last return
the columns that ``documents`` has."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockskip.llm import forest, mixing, packing, quality, recompression
from blockskip.llm.common import documents, durable
from blockskip.llm.entries import tokenizer_path

#: Words of a repeated passage that substring dedup takes out.
PASSAGE = 50


def _measured(docs: DataFrame, columns: list[str]) -> DataFrame:
    """With n_chars brought up to date where the table has it."""
    if "n_chars" in columns:
        docs = docs.withColumn("n_chars", F.length("text").cast("long"))
    return docs.select(*columns)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weak-label classifier rejects go."""
    return quality.keep_good(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near-duplicates stays: the one with the smallest doc_id, a null one last."""
    return forest.survivors(docs, 5, 80)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of PASSAGE words or more that repeat stay where they occur first, by doc_id and position, and are
    taken out elsewhere; documents that keep no word go."""
    done = recompression.without_repeats(docs, window=PASSAGE, first=True)
    return _measured(done.where("n_removed < n_words or n_removed = 0"), docs.columns)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at their target weights; a document served twice is there twice."""
    return _measured(mixing.mix(docs), docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in their training sequences."""
    return packing.pack(docs, tokenizer_path())


STAGES = [
    ("quality_classifier", quality_stage),
    ("minhash_near_dedup", near_duplicate_stage),
    ("substring_dedup", substring_stage),
    ("mixing", mixing_stage),
    ("packing", packing_stage),
]

#: Trained models, hashed signatures and tokenizers have no SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for _, stage in STAGES[:-1]:
        docs = durable(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
