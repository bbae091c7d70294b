"""The registered queries of the text operators: thin digests of what each operator returns, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import audio, forest, language, licenses, lines, mixing, packing, quality, recompression, suffixes
from .common import documents


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from blockskip import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_fair_queue_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op2_mpeg_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    media = audio.media_column(documents(spark, sf_dir))
    return audio.probed(media).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = suffixes.removed_bytes(documents(spark, sf_dir))
    return done.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op4_weak_label_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return quality.scored(docs, quality.train(docs)).drop("text")


def op5_recompression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return recompression.without_repeats(documents(spark, sf_dir), digest=True)


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scanned(documents(spark, sf_dir))


def op8_language_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identified(documents(spark, sf_dir))


def op9_lsh_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.near_duplicates(documents(spark, sf_dir), width=4)


def op6_line_first_cleaning(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.cleaned(documents(spark, sf_dir), texts=False).drop("stays_share")


def op10_first_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), tokenizer_path())


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (
        op1_fair_queue_mix, op2_mpeg_audio, op3_suffix_dedup, op4_weak_label_quality, op5_recompression, op6_line_first_cleaning,
        op7_license_scan, op8_language_filters, op9_lsh_forest, op10_first_fit_packing,
    )
}

_WORDS = r"regexp_extract_all(text, '[^\x20\x09-\x0D]+')"

SQL: dict[str, str] = {
    "op7_license_scan": licenses.sql(),
    "op1_fair_queue_mix": rf"""
WITH d AS (
  SELECT doc_id, source, coalesce(len({_WORDS}), 0)::BIGINT AS size, md5('mix:' || coalesce(doc_id::VARCHAR, 'null')) AS place FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source
), w AS (
  SELECT *, CASE (row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END::DOUBLE AS weight,
    row_number() OVER (ORDER BY source IS NULL, encode(source)) AS rank FROM s
), o AS (
  SELECT *, row_number() OVER (ORDER BY 2.0 * source_size / weight, rank) AS n FROM w
), c AS (
  SELECT *, (1.5::DOUBLE * (SELECT sum(source_size) FROM s)::DOUBLE
      - coalesce(sum(2 * source_size) OVER (ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
    / ((SELECT sum(weight) FROM w) - coalesce(sum(weight) OVER (ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level FROM o
), f AS (
  SELECT min(n) AS first_open FROM c WHERE level * weight <= 2 * source_size
), t AS (
  SELECT source, source_size, rank, CASE WHEN n < coalesce(first_open, n + 1) THEN 2.0 * source_size
    ELSE (SELECT level FROM c AS x WHERE x.n = first_open) * weight END::DOUBLE AS target FROM c, f
), q AS (
  SELECT row_number() OVER () AS row, d.doc_id, d.size, t.source_size, t.target, t.rank,
    coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS head,
    greatest(1, floor(t.target / {mixing.GRAIN}))::BIGINT AS grain
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), e AS (
  SELECT *, unnest([0, 1]) AS epoch FROM q WHERE size > 0 AND target > 0
), k AS (
  SELECT *, unnest(range(0, (size - 1) // grain + 1)) AS k FROM e
), p AS (
  SELECT row, rank, epoch * source_size + head + least(size, (k + 1) * grain) AS upto, least(size, (k + 1) * grain) - k * grain AS words, target FROM k
), m AS (
  SELECT row, words, coalesce(sum(words) OVER (ORDER BY upto::DOUBLE / target, rank, upto ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS ahead FROM p
), b AS (
  SELECT floor(1.5::DOUBLE * sum(source_size)::DOUBLE)::BIGINT AS budget FROM s
), x AS (
  SELECT row, sum(greatest(0, least(words, budget - ahead)))::BIGINT AS taken FROM m, b GROUP BY row
)
SELECT doc_id, size, source_size, target, coalesce(taken, 0)::BIGINT AS taken FROM q LEFT JOIN x USING (row)
""",
    "op6_line_first_cleaning": rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, coalesce({_WORDS}, []) AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(w[i + 1 : i + 8], ' ') AS run FROM (SELECT doc_id, w, unnest(range(0, len(w) - 7)) AS i FROM d WHERE len(w) >= 8)),
rep AS (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, run) AS n FROM win) WHERE n >= 2),
cov AS (SELECT doc_id, count(DISTINCT p)::BIGINT AS n FROM (SELECT doc_id, unnest(range(i, i + 8)) AS p FROM rep) GROUP BY doc_id),
l AS (
  SELECT doc_id, line, nth, regexp_extract_all(line, '[^\x20\x09-\x0D]+') AS lw FROM (
    SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS nth FROM d)
), m AS (
  SELECT *, row_number() OVER (PARTITION BY doc_id, line ORDER BY nth) > 1 AS again, length(array_to_string(lw, '')) AS chars FROM l WHERE len(lw) > 0
), f AS (
  SELECT doc_id, chars, again,
    (NOT regexp_matches(line, '[.!?:;][\x22'')]*([\x20\x09-\x0D]|$)|[{lines.STOPS}]')
     OR length(line) - length(regexp_replace(line, '[#*$%&!|<>?]', '', 'g')) > len(lw)
     OR (len(list_filter(lw, lambda x: x IN ({", ".join(f"'{x}'" for x in lines.SEPARATORS)}))) >= 2
         AND 5 * len(list_filter(lw, lambda x: x IN ({", ".join(f"'{x}'" for x in lines.SEPARATORS)}))) >= len(lw))
     OR again OR regexp_matches(lower(line), '{"|".join(lines.PHRASES)}')) AS fails
  FROM m
), g AS (
  SELECT doc_id, sum(chars)::BIGINT AS total, sum(CASE WHEN fails THEN 0 ELSE chars END)::BIGINT AS stays, sum(again::INT)::BIGINT AS dup FROM f GROUP BY doc_id
), r AS (
  SELECT d.doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
    (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
    coalesce(g.dup, 0)::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words, coalesce(g.total, 0) AS total, coalesce(g.stays, 0) AS stays
  FROM d LEFT JOIN g USING (doc_id) LEFT JOIN cov USING (doc_id)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  (NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND 100 * stays >= 50 * total) AS kept
FROM r
""",
}
