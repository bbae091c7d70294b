"""Quality classifier from weak labels.

Overlapping heuristic labellers vote good, bad or abstain on every document.  Expectation-maximisation over
the counts of all vote patterns (at most 3 to the number of labellers) estimates how often each labeller is
right; the posterior of each pattern is a soft label.  A linear scorer over hashed features (words, word
shapes, and shapes of repeated words) is trained on the soft labels of ``SAMPLE`` documents, chosen by a hash
of the row; that is its only bound.  Every document is scored whole, and kept if its score reaches ``KEEP``.

Edge cases: a document without words (null or empty text) scores 0 and is rejected; votes abstain rather than
guess on short texts; repeated rows score alike; null ids are carried; an empty table gives an empty result;
other columns pass through ``keep_good`` untouched.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textkernel as tk
from .common import row_key
from .lines import repeated_words

LABELLERS = ("case", "symbols", "separators", "repeats", "endings", "sentences", "variety", "prose")
BAD, GOOD, ABSTAIN = 0, 1, 2
SAMPLE, FEATURES, KEEP = 4096, 4096, 0.5
U = np.uint64
_UPPER, _LOWERS, _SYMBOL, _SEPARATOR, _END, _STOP = (np.zeros(256, bool) for _ in range(6))
_UPPER[65:91] = True
_LOWERS[97:123] = True
_SYMBOL[list(b"#*$%&|<>")] = True
_SEPARATOR[list(b"|>")] = True
_END[list(b".!?:;")] = True
_STOP[list(b".,!?:;")] = True
_SHAPE = np.arange(256, dtype=np.uint8)
_SHAPE[65:91], _SHAPE[97:123], _SHAPE[128:], _SHAPE[48:58] = 88, 120, 120, 48


def _vote(good: np.ndarray, bad: np.ndarray) -> np.ndarray:
    return np.where(bad, BAD, np.where(good, GOOD, ABSTAIN))


def _sums(flag: np.ndarray, offs: np.ndarray) -> np.ndarray:
    c = np.r_[0, np.cumsum(flag)]
    return c[offs[1:]] - c[offs[:-1]]


def examine(text: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray, list[np.ndarray], list[np.ndarray]]]:
    """Slice by slice: words of each row, vote pattern, feature numbers, feature weights."""
    buf, offs = tk.raw(text)
    for i, j in tk.slices(offs):
        part, o = buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        s, e, first = tk.words(part, o)
        n = np.diff(first)
        h = tk.word_hashes(part, s, e)
        many = np.maximum(n, 1)
        upper, lower = _sums(_UPPER[part], o), _sums(_LOWERS[part], o)
        letters = np.maximum(upper + lower, 1)
        symbols = _sums(_SYMBOL[part], o) / many
        single = (e - s) == 1
        separators = _sums(_SEPARATOR[part[s]] & single, first) / many
        repeats = repeated_words(h, first) / many
        two = e - s >= 2
        mark = lambda x: _SYMBOL[x] | (x == 33) | (x == 63)
        laden = _sums(two & mark(part[e - 1]) & mark(part[np.maximum(e - 2, 0)]), first) / many
        ends = _sums(_END[part[e - 1]], first) / many
        again = np.r_[False, h[1:] == h[:-1]] if len(h) else np.zeros(0, bool)
        again[first[:-1][n > 0]] = False
        doubled = _sums(again, first) / many
        odd = np.r_[0, np.cumsum(~tk.SPACE[part] & ~_UPPER[part] & ~_LOWERS[part] & (part < 128))]
        plain = _sums(odd[e] - odd[s] - _STOP[part[e - 1]] == 0, first) / many
        enough = n >= 5
        # those that look for one kind of junk abstain where they see none
        never = np.zeros(len(n), bool)
        votes = [
            _vote(never, (upper / letters > 0.6) & enough),
            _vote(never, symbols > 0.25),
            _vote(never, (separators > 0.15) & enough),
            _vote((repeats < 0.05) & (n >= 40), (repeats > 0.3) & (n >= 16)),
            _vote(never, (laden > 0.3) & enough),
            _vote((ends > 0.02) & (ends < 0.6), (ends > 0.8) & enough),
            _vote(never, (doubled > 0.2) & enough),
            _vote((plain > 0.85) & (doubled < 0.1), (plain < 0.6) & enough),
        ]
        pattern = sum(v.astype(np.int64) * 3**k for k, v in enumerate(votes))
        pattern[n == 0] = -1
        # shapes: classes of characters, runs of one class as one
        shape = _SHAPE[part]
        fresh = np.r_[True, shape[1:] != shape[:-1]] if len(shape) else np.zeros(0, bool)
        fresh[s] = True
        tight = shape[fresh]
        where = np.cumsum(fresh) - 1
        ts = where[s]
        te = where[e - 1] + 1
        sh = tk.word_hashes(tight, ts, te)
        row = np.repeat(np.arange(len(n)), n)
        feature = np.concatenate([h % U(FEATURES // 2), sh % U(FEATURES // 4) + U(FEATURES // 2), sh[again] % U(FEATURES // 4) + U(3 * FEATURES // 4)])
        rows3 = np.concatenate([row, row, row[again]])
        code, count = np.unique(rows3 * FEATURES + feature.astype(np.int64), return_counts=True)
        r, f = code // FEATURES, code % FEATURES
        weight = np.where(f < FEATURES // 2, 0.5, 1.0) * count / many[r]
        cut = np.searchsorted(r, np.arange(1, len(n)))
        yield n, pattern, np.split(f, cut), np.split(weight, cut)


def votes_of(docs: DataFrame) -> DataFrame:
    """(pattern): the votes of each row as one number in base 3; -1 without words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, pattern, _, _ in examine(batch.column("text")):
                for p, n in Counter(pattern.tolist()).items():
                    yield pa.RecordBatch.from_arrays([pa.array([p]), pa.array([n])], ["pattern", "n"])

    return docs.select("text").mapInArrow(run, "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n"))


def estimate(counts: dict[int, int], rounds: int = 100) -> tuple[dict[int, float], np.ndarray, float]:
    """Posterior of good for each pattern, accuracy of each labeller's votes, and the share of good documents."""
    patterns = sorted(p for p in counts if p >= 0)
    if not patterns:
        return {}, np.zeros(len(LABELLERS)), 0.5
    n = np.array([counts[p] for p in patterns], float)
    votes = np.array([[p // 3**k % 3 for k in range(len(LABELLERS))] for p in patterns])
    good = ((votes == GOOD).sum(1) + 1) / ((votes != ABSTAIN).sum(1) + 2)
    for _ in range(rounds):
        prior = float((n * good).sum() / n.sum())
        prior = min(max(prior, 0.02), 0.98)
        log = np.zeros((len(patterns), 2))
        table = np.zeros((len(LABELLERS), 2, 3))
        for y, share in enumerate((1 - good, good)):
            for v in range(3):
                table[:, y, v] = ((votes == v) * (n * share)[:, None]).sum(0)
            # before any data, a labeller is taken to be right rather more often than wrong
            table[:, y, y] += 4
            table[:, y, 1 - y] += 1
            table[:, y, ABSTAIN] += 2
            table[:, y] /= table[:, y].sum(1, keepdims=True)
            log[:, y] = np.log(table[np.arange(len(LABELLERS)), y, votes]).sum(1)
        new = 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1] + np.log((1 - prior) / prior), -500, 500)))
        if np.abs(new - good).max() < 1e-9:
            break
        good = new
    right = (table[:, 0, BAD] * (1 - prior) + table[:, 1, GOOD] * prior) / ((table[:, 0, :2].sum(1)) * (1 - prior) + table[:, 1, :2].sum(1) * prior)
    return dict(zip(patterns, good.tolist(), strict=True)), right, prior


def _sample(docs: DataFrame, total: int, sample: int) -> DataFrame:
    order = F.xxhash64(F.lit("quality"), row_key(docs))
    share = min(1.0, (1.2 * sample + 100) / max(1, total))
    return docs.select("text", order.alias("order")).where(F.pmod("order", F.lit(1 << 30)) < int(share * (1 << 30)))


def train(docs: DataFrame, sample: int = SAMPLE, steps: int = 300) -> dict:
    """Weights and bias of the scorer, and what the labellers are worth."""
    counts = {r.pattern: r.n for r in votes_of(docs).collect()}  # at most 3 ** labellers rows
    posterior, right, prior = estimate(counts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            for n, pattern, f, w in examine(batch.column("text")):
                cols = [batch.column("order").slice(at, len(n)), pa.array(pattern), pa.array(f, pa.list_(pa.int64())), pa.array(w, pa.list_(pa.float64()))]
                yield pa.RecordBatch.from_arrays(cols, ["order", "pattern", "f", "w"])
                at += len(n)

    rows = _sample(docs, sum(counts.values()), sample).mapInArrow(run, "order long, pattern long, f array<long>, w array<double>")
    rows = rows.where("pattern >= 0").orderBy("order", "pattern").limit(sample).collect()
    rows.sort(key=lambda r: (r.order, r.pattern, r.f, r.w))
    x, y = np.zeros((len(rows), FEATURES), np.float32), np.array([posterior[r.pattern] for r in rows], np.float32)
    for i, r in enumerate(rows):
        x[i, r.f] = np.sqrt(r.w)
    weights, bias = np.zeros(FEATURES, np.float32), np.float32(0)
    # both classes weigh alike, whatever their shares
    m = max(float(y.mean()), 1e-6) if len(y) else 0.5
    weigh = (y / m + (1 - y) / max(1 - m, 1e-6)).astype(np.float32) / max(1, len(rows)) / 2
    momentum, push = np.zeros_like(weights), np.float32(0)
    for _ in range(steps if len(rows) else 0):
        p = 1 / (1 + np.exp(-np.clip(x @ weights + bias, -30, 30)))
        g = (p - y) * weigh
        momentum = 0.9 * momentum + x.T @ g + 1e-5 * weights
        push = 0.9 * push + g.sum()
        weights = weights - 4.0 * momentum
        bias = bias - 4.0 * push
    return {"weights": weights.astype(float), "bias": float(bias), "posterior": posterior, "accuracy": dict(zip(LABELLERS, right.tolist(), strict=True)), "prior": prior}


def scored(docs: DataFrame, model: dict, keep: float = KEEP) -> DataFrame:
    """docs with (n_words, posterior, score, kept)."""
    shared = docs.sparkSession.sparkContext.broadcast((model["weights"], model["bias"], model["posterior"]))  # of fixed size
    names = ("n_words", "posterior", "score", "kept")
    docs = docs.drop(*names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias, posterior = shared.value
        for batch in batches:
            at = 0
            for n, pattern, f, w in examine(batch.column("text")):
                score = np.array([1 / (1 + np.exp(-np.clip(np.sqrt(v) @ weights[k] + bias, -30, 30))) for k, v in zip(f, w, strict=True)])
                score[n == 0] = 0
                soft = np.array([posterior.get(p, 0.0) for p in pattern.tolist()])
                cols = [*batch.slice(at, len(n)).columns, pa.array(n), pa.array(soft), pa.array(score), pa.array(score >= keep)]
                yield pa.RecordBatch.from_arrays(cols, [*batch.schema.names, *names])
                at += len(n)

    kinds = (T.LongType(), T.DoubleType(), T.DoubleType(), T.BooleanType())
    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, k) for c, k in zip(names, kinds, strict=True))])
    return docs.mapInArrow(run, schema)


def keep_good(docs: DataFrame) -> DataFrame:
    """The rows that the scorer keeps, with the columns they had."""
    whole = docs.select("text", F.struct(*[F.col(c) for c in docs.columns]).alias("row"))
    return scored(whole, train(docs)).where("kept").select("row.*")
