"""Language identification by bit-sliced Bloom filters over byte n-grams.

One table of 64-bit cells serves all languages: bit l of a cell is language l's filter.  An n-gram's mask is
the AND of its cells, so one look-up returns all languages whose filter holds it.  A text's count of
n-grams per language, corrected by what each filter would pass by chance, decides.

The filters hold the most frequent n-grams of a bounded sample of labelled texts of each language
(``SAMPLE`` texts, chosen by a hash of the row, ``GRAMS`` n-grams): that is the only bound, and it is on training.

Edge cases: a null text, and one without a letter, is ``und`` with score 0; a text with letters but no known
n-gram gets the language with most labelled rows and score 0; ties go to the language with more labelled
rows, then by name; without labelled rows all is ``und``; repeated rows, null ids, an empty table and
further columns do no harm.  At most 64 languages.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import row_key

SAMPLE, GRAMS, CELLS, HASHES, WIDTHS = 400, 4000, 1 << 17, 4, (3, 4)
U = np.uint64
_LETTER = np.full(256, 32, np.uint8)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[65:91] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)


def held_out(doc_id: Column) -> Column:
    """Rows that training never sees: a check sum of the id leaves remainder 2 by 4."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def grams(part: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each width: starts and values of n-grams of letters and single blanks; texts are parted by a blank."""
    v = tk.eights(part)
    blank = part == 32
    twice = blank & np.r_[blank[1:], True]
    for w in WIDTHS:
        n = len(part) - w + 1
        if n <= 0:
            continue
        bad = twice[:n].copy()
        for k in range(1, w - 1):
            bad |= twice[k : k + n]
        at = np.flatnonzero(~bad)
        yield at, (v[at] & U((1 << 8 * w) - 1)) * U(2) + U(w == 4)


def folded(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of texts in lower case, non-letters as blanks, one blank before and after each text."""
    low = pa.array([f" {t.lower()} " if t else " " for t in text.to_pylist()], pa.large_string())
    buf, offs = tk.raw(low)
    return _LETTER[buf], offs


def cells(g: np.ndarray) -> Iterator[np.ndarray]:
    h = tk.mix(g * U(0x9E3779B97F4A7C15))
    bits = CELLS.bit_length() - 1
    for k in range(HASHES):
        yield ((h >> U(k * (64 // HASHES))) ^ (h >> U(7 + k))) & U((1 << bits) - 1)


def train(docs: DataFrame, sample: int = SAMPLE) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Languages (most rows first), the table, and each filter's chance of passing an unknown n-gram."""
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    counts = {r.lang: r["count"] for r in known.groupBy("lang").count().collect()}
    langs = sorted(counts, key=lambda x: (-counts[x], x))
    if len(langs) > 64:
        raise ValueError("more than 64 languages")
    table = np.zeros(CELLS, U)
    if not langs:
        return langs, table, np.zeros(0)
    # a little over the share that gives the sample; the limit by hash order makes it exact
    order = F.xxhash64(F.lit("language"), row_key(docs))
    share = F.coalesce(*[F.when(F.col("lang") == x, F.lit(min(1.0, 1.5 * sample / counts[x] + 20 / counts[x]))) for x in langs])
    picked = known.withColumn("__order", order).where(F.pmod("__order", F.lit(1 << 30)) < share * float(1 << 30)).select("lang", "text", "__order")

    def count(key: tuple, rows: pa.Table) -> pa.Table:
        rows = rows.sort_by("__order").slice(0, sample)
        values = []
        for at in range(0, rows.num_rows, 64):
            part, _ = folded(rows.column("text").slice(at, 64).combine_chunks())
            values += [g for _, g in grams(part)]
        value, n = np.unique(np.concatenate(values) if values else np.zeros(0, U), return_counts=True)
        best = value[np.lexsort((value, -n))[:GRAMS]]
        return pa.table({"lang": pa.array([key[0].as_py()] * len(best), pa.string()), "gram": pa.array(best.astype(np.int64))})

    for r in picked.groupBy("lang").applyInArrow(count, "lang string, gram long").groupBy("lang").agg(F.collect_list("gram").alias("grams")).collect():
        bit = U(1) << U(langs.index(r.lang))
        for c in cells(np.array(r.grams, np.int64).astype(U)):
            table[c] |= bit
    fill = np.array([np.count_nonzero(table >> U(i) & U(1)) / CELLS for i in range(len(langs))])
    return langs, table, fill**HASHES


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray, np.ndarray]) -> DataFrame:
    """(doc_id, lang_pred, score): score is the winner's share of all corrected counts."""
    langs, table, chance = model
    shared = docs.sparkSession.sparkContext.broadcast(table)  # 1 MiB, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        masks = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                rows = batch.slice(at, 256)
                text = rows.column("text")
                buf, offs = folded(text)
                hits, total = np.zeros((len(text), max(1, len(langs)))), np.zeros(len(text))
                for i, j in tk.slices(offs):
                    part, o = buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
                    for where, g in grams(part):
                        row = np.searchsorted(o, where, side="right") - 1 + i
                        mask = np.full(len(g), ~U(0))
                        for c in cells(g):
                            mask &= masks[c]
                        total += np.bincount(row, minlength=len(text))
                        for k in range(len(langs)):
                            hits[:, k] += np.bincount(row, weights=(mask >> U(k) & U(1)).astype(float), minlength=len(text))
                names, scores = [], []
                letters = (buf != 32).astype(np.int64)
                some = np.add.reduceat(letters, offs[:-1]) > 0 if len(buf) else np.zeros(len(text), bool)
                right = np.maximum(0.0, (hits - chance * total[:, None]) / (1 - chance)) if langs else hits
                best, whole = right.argmax(axis=1), right.sum(axis=1)
                for k, t in enumerate(text.to_pylist()):
                    if not langs or not t or not some[k] or (not hits[k].any() and not any(map(str.isalpha, t))):
                        names.append("und")
                        scores.append(0.0)
                    else:
                        names.append(langs[best[k]])
                        scores.append(float(right[k, best[k]] / whole[k]) if whole[k] else 0.0)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def identified(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for every row."""
    return predict(docs, train(docs)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
