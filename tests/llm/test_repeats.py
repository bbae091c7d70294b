"""Suffix sorting, byte-string removal and recompression against brute force."""

import hashlib
from collections import Counter

import numpy as np
import pytest

from blockskip.llm import exchange, recompression, suffixes
from blockskip.llm import textkernel as tk

PASSAGE = "one two three four five six seven eight nine ten " * 6
ROWS = [
    (5, "start " + PASSAGE + "end"),
    (9, "other " + PASSAGE + "tail of it"),
    (2, None),
    (3, ""),
    (4, "short"),
    (11, "a " * 300),
    (12, "x" * 500),
    (13, "b " + "x" * 400 + " c"),
    (14, "ü" * 60 + " " + "ü" * 60),
    (15, "zz " + "ü" * 40),
    (16, " ".join(f"w{i}" for i in range(35))),
    (17, " ".join(f"w{i}" for i in range(36))),
    (9, "other " + PASSAGE + "tail of it"),
    (None, "other " + PASSAGE + "tail of it"),
]


def brute_bytes(rows, k=50):
    least = {}
    for doc, text in rows:
        b = (text or "").encode()
        for i in range(len(b) - k + 1):
            w, d = b[i : i + k], float("inf") if doc is None else doc
            least[w] = min(least.get(w, d), d)
    out = []
    for doc, text in rows:
        b = (text or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - k + 1):
            if least[b[i : i + k]] < (float("inf") if doc is None else doc):
                gone[i : i + k] = b"\1" * k
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((doc, len(b), sum(gone), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def brute_words(rows, k=35):
    texts = [(doc, (text or "").encode().split()) for doc, text in rows]
    seen = Counter(tuple(w[i : i + k]) for _, w in texts for i in range(len(w) - k + 1))
    out = []
    for doc, w in texts:
        gone = [False] * len(w)
        for i in range(len(w) - k + 1):
            if seen[tuple(w[i : i + k])] > 1:
                gone[i : i + k] = [True] * k
        kept = b" ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((doc, len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def small(spark):
    return spark.createDataFrame(ROWS, "doc_id long, text string").selectExpr("doc_id", "text", "'a' AS bucket", "1 AS n_words")


@pytest.fixture(params=[None, 4096])
def cut(request, monkeypatch):
    """Also with many groups and buckets."""
    if request.param:
        monkeypatch.setattr(exchange, "GROUP", request.param * 16)
        monkeypatch.setattr(exchange, "BUCKET", request.param * 64)
        monkeypatch.setattr(suffixes, "BATCH", request.param)


def digest(df):
    from pyspark.sql import functions as F

    return df.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256))


def test_bytes(spark, sf_tiny, cut):
    assert sorted(map(tuple, digest(suffixes.removed_bytes(small(spark))).collect()), key=str) == brute_bytes(ROWS)
    docs = spark.read.parquet(f"{sf_tiny}/documents.parquet")
    want = brute_bytes([tuple(r) for r in docs.select("doc_id", "text").collect()])
    assert sorted(map(tuple, digest(suffixes.removed_bytes(docs)).collect()), key=str) == want
    assert suffixes.removed_bytes(docs.limit(0)).count() == 0


def test_words(spark, sf_small, cut):
    got = recompression.without_repeats(small(spark), digest=True)
    assert sorted(map(tuple, got.collect()), key=str) == brute_words(ROWS)
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    want = brute_words([tuple(r) for r in docs.select("doc_id", "text").collect()])
    assert sorted(map(tuple, recompression.without_repeats(docs, digest=True).collect()), key=str) == want
    assert recompression.without_repeats(docs.limit(0)).count() == 0


def test_rows_keep_their_columns(spark):
    got = recompression.without_repeats(small(spark))
    assert got.columns == ["doc_id", "text", "bucket", "n_words", "n_removed"]
    by = {r.doc_id: r for r in got.collect()}
    assert by[2].text is None and by[3].text == "" and by[4].text == "short"
    assert by[5].text == "start end" and by[17].text == "w35"


def test_suffix_array():
    rng = np.random.default_rng(3)
    for n, letters in ((1, 2), (60, 1), (500, 2), (3000, 4)):
        t = rng.integers(0, letters, n).astype(np.uint8)
        b = t.tobytes()
        assert suffixes.suffix_array(t).tolist() == sorted(range(n), key=lambda i: b[i:])


def test_equal_windows_are_filed_alike():
    rng = np.random.default_rng(4)
    texts = [rng.integers(0, 30, 300) for _ in range(20)]
    for i in range(1, 20):
        texts[i][40:140] = texts[0][100:200]
    flat = np.concatenate(texts)
    at, key, _ = recompression.filed(tk.mix(flat.astype(np.uint64)), np.arange(21) * 300)
    seen = {}
    for a, k in zip(at, key, strict=True):
        assert seen.setdefault(flat[a : a + 35].tobytes(), k) == k


def test_windows_of_one_hash_and_different_words(monkeypatch):
    """The check tells apart what the 64-bit hash does not, in a group and between groups."""
    import pyarrow as pa

    real = tk.window_hashes
    calls = []

    def colliding(h, k):
        calls.append(k)
        return np.zeros_like(real(h, k)) if len(calls) % 2 else real(h, k)

    monkeypatch.setattr(tk, "window_hashes", colliding)
    one, other = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    g = recompression._Group(pa.table({"text": pa.array([one, other, one])}), 35)
    at, values, checks, twice, inverse = g.windows(np.unique(g.key))
    assert len(at) == 18 and len(set(values.tolist())) == 1 and len(values) == len(set(checks.tolist())) == 12
    assert twice.sum() == 6 and (inverse[:6] == inverse[12:]).all() and not set(inverse[:6]) & set(inverse[6:12])


def test_pairs_in_order():
    rng = np.random.default_rng(6)
    for spread in (2, 5, 1000):
        v, c, r = rng.integers(0, 9, 200).astype(np.uint64), rng.integers(0, spread, 200).astype(np.uint32), rng.integers(0, 50, 200)
        for checks in (None, c, np.zeros_like(c)):
            order, same = exchange.pairs_in_order(v, checks, r)
            key = [(int(v[i]), 0 if checks is None else int(checks[i]), int(r[i])) for i in order]
            assert key == sorted(key)
            assert same.tolist() == [a[:2] == b[:2] for a, b in zip(key[:-1], key[1:], strict=True)]
