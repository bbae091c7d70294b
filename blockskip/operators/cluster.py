"""Clustering weighted feature vectors into balanced blocks.

A cluster is a union vector and a number of rows.  Its gain is the weight of the zero bits of its union,
times its rows if blocks weigh by rows.  Bottom-up: merge the two clusters that lose least gain; a cluster
that reaches ``min_size`` is a block and merges no more.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import vectors as V

#: Vectors of a date partition whose pairs are held in memory at once (2,000 squared doubles: 32 MB).  Lighter ones
#: beyond it are merged first; all of them are placed.
MAX_VECTORS = 2000


def word_rows(vectors, m: int) -> np.ndarray:
    """Vectors as rows of words."""
    return np.array([V.split(int(v), m) for v in vectors], np.int64).reshape(len(vectors), V.n_words(m))


def zeros(u: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Weight of the zero bits of each row of words."""
    out = np.zeros(len(u))
    for i, w in enumerate(weights):
        out += w * ((u[:, i // V.WORD_BITS] >> np.int64(i % V.WORD_BITS)) & 1 == 0)
    return out


def objective(unions, rows, weights, block_weight: str = "rows") -> float:
    z = zeros(word_rows([V.join(u) for u in unions], len(weights)), np.asarray(weights, float))
    return float((z * np.asarray(rows)).sum() if block_weight == "rows" else z.sum())


def _order(u: int, m: int) -> int:
    """Ties go by the vector's bits in feature order."""
    return int(format(u, f"0{max(m, 1)}b")[::-1], 2)


def agglomerate(vectors, counts, weights, min_size: int, block_weight: str = "rows", leftover: str = "keep", max_vectors: int = MAX_VECTORS) -> list[list[int]]:
    """Blocks as lists of vectors (each given vector in exactly one)."""
    m = len(weights)
    weights = np.asarray(weights, float)
    todo = sorted(zip((int(v) for v in vectors), (int(c) for c in counts), strict=True), key=lambda x: _order(x[0], m))
    members = [[v] for v, _ in todo]
    u = word_rows([v for v, _ in todo], m)
    size = np.array([c for _, c in todo], np.int64)
    done = [ms for ms, c in zip(members, size, strict=True) if c >= min_size]
    live = np.flatnonzero(size < min_size)
    members, u, size = [members[i] for i in live], u[live], size[live]
    if len(u) > max_vectors:  # light vectors join the heavier neighbour that loses least, so that pairs fit in memory
        heavy = np.sort(np.argsort(-size, kind="stable")[:max_vectors])
        rest = np.setdiff1d(np.arange(len(u)), heavy)
        hu, hs, hm = u[heavy].copy(), size[heavy].copy(), [list(members[i]) for i in heavy]
        for i in rest:
            both = hu | u[i]
            if block_weight == "rows":
                loss = hs * zeros(hu, weights) + size[i] * zeros(u[i : i + 1], weights) - (hs + size[i]) * zeros(both, weights)
            else:
                loss = zeros(hu, weights) - zeros(both, weights)
            k = int(loss.argmin())
            hu[k], hs[k] = both[k], hs[k] + size[i]
            hm[k] += members[i]
        members, u, size = hm, hu, hs
        done += [ms for ms, c in zip(members, size, strict=True) if c >= min_size]
        live = np.flatnonzero(size < min_size)
        members, u, size = [members[i] for i in live], u[live], size[live]
    n = len(u)
    if n > 1:
        def gain(v, c):
            z = zeros(v, weights)
            return z * c if block_weight == "rows" else z

        own = gain(u, size)
        def losses(i: int) -> np.ndarray:
            return own + own[i] - gain(u | u[i], size + size[i])

        loss = np.full((n, n), np.inf)
        for i in range(n - 1):
            loss[i, i + 1 :] = losses(i)[i + 1 :]
        alive = np.ones(n, bool)
        low, arg = loss.min(axis=1), loss.argmin(axis=1)
        while True:
            i = int(low.argmin())
            if not np.isfinite(low[i]):
                break
            j = int(arg[i])
            members[i] += members[j]
            u[i] |= u[j]
            size[i] += size[j]
            gone = [j]
            if size[i] >= min_size:
                done.append(members[i])
                gone.append(i)
            for k in gone:
                alive[k] = False
                loss[k, :] = np.inf
                loss[:, k] = np.inf
                low[k] = np.inf
            if alive[i]:
                own[i] = gain(u[i : i + 1], size[i : i + 1])[0]
                new = np.where(alive, losses(i), np.inf)
                new[i] = np.inf
                loss[:i, i] = new[:i]
                loss[i, i + 1 :] = new[i + 1 :]
                low[i], arg[i] = loss[i].min(), loss[i].argmin()
                better = np.flatnonzero(alive[:i] & (loss[:i, i] < low[:i]))
                low[better], arg[better] = loss[better, i], i
            stale = np.flatnonzero(alive & np.isin(arg, [i, j]) & (np.arange(n) != i))
            if len(stale):
                arg[stale] = loss[stale].argmin(axis=1)
                low[stale] = loss[stale, arg[stale]]
        last = [members[k] for k in range(n) if alive[k]]
    else:
        last = members
    if last and leftover == "absorb" and done:
        v = np.bitwise_or.reduce(word_rows([x for ms in last for x in ms], m))
        unions = np.array([np.bitwise_or.reduce(word_rows(ms, m)) for ms in done])
        done[int((zeros(unions, weights) - zeros(unions | v, weights)).argmin())] += [x for ms in last for x in ms]
        last = []
    return done + last


def exhaustive(vectors, counts, weights, blocks: int | None = None, min_size: int = 1, block_weight: str = "rows") -> tuple[float, list[list[int]]]:
    """The best partition of at most nine vectors, by trying all; blocks must reach min_size (but for one)."""
    vectors, counts = [int(v) for v in vectors], [int(c) for c in counts]

    def partitions(i: int, parts: list[list[int]]) -> Iterator[list[list[int]]]:
        if i == len(vectors):
            yield parts
            return
        for k in range(len(parts)):
            yield from partitions(i + 1, [*parts[:k], [*parts[k], i], *parts[k + 1 :]])
        yield from partitions(i + 1, [*parts, [i]])

    best = (-1.0, [])
    for p in partitions(0, []):
        sizes = [sum(counts[i] for i in x) for x in p]
        if (blocks is not None and len(p) != blocks) or sum(s < min_size for s in sizes) > 1:
            continue
        got = objective([int(np.bitwise_or.reduce([vectors[i] for i in x])) for x in p], sizes, weights, block_weight)
        if got > best[0]:
            best = (got, [[vectors[i] for i in x] for x in p])
    return best


def hamming(vectors, counts, weights, min_size: int, block_weight: str = "rows", **_) -> list[list[int]]:
    """Ablation: vectors in order of their bits' Gray-like nearest chain, cut whenever min_size is reached."""
    left = sorted(zip(vectors, counts, strict=True))
    out, now, size, last = [], [], 0, 0
    while left:
        k = min(range(len(left)), key=lambda i: (bin(int(left[i][0]) ^ last).count("1"), int(left[i][0])))
        v, c = left.pop(k)
        now.append(int(v))
        size += int(c)
        last = int(v)
        if size >= min_size:
            out.append(now)
            now, size = [], 0
    return out + ([now] if now else [])


def route(counts: DataFrame, weights: list[float], min_size: int, block_weight: str = "rows", leftover: str = "keep", method=agglomerate,
          split_oversize: bool = True) -> DataFrame:
    """(part_key, fv, block, n, pieces): blocks of each date partition, one task per partition.

    A vector too heavy for one block gets ``pieces`` blocks of its own, numbered from ``block`` on."""
    fixed = [float(w) for w in weights]
    wide = V.n_words(len(fixed)) > 1

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows, number = [], 0
        by = {V.join(v): n for v, n in zip(pdf["fv"], pdf["n"].tolist(), strict=True)}
        for ms in method(list(by), list(by.values()), fixed, min_size, block_weight=block_weight, leftover=leftover):
            alone = len(ms) == 1 and split_oversize
            pieces = max(1, by[ms[0]] // min_size) if alone else 1
            rows += [(V.split(v, len(fixed)) if wide else v, number, by[v], pieces) for v in ms]
            number += pieces
        out = pd.DataFrame(rows, columns=["fv", "block", "n", "pieces"])
        out.insert(0, "part_key", pdf["part_key"].iloc[0])
        return out

    kind = counts.schema["part_key"].dataType.simpleString()
    return counts.groupBy("part_key").applyInPandas(run, f"part_key {kind}, fv {'array<long>' if wide else 'long'}, block long, n long, pieces long")


def bit_or_words(column: str, words: int | None):
    """The OR of a vector column over a group: of an integer, or word by word of an array."""
    return F.bit_or(column) if words is None else F.array(*[F.bit_or(F.col(column)[i]) for i in range(words)])


def union_vectors(routing: DataFrame, m: int = 1) -> DataFrame:
    """The OR of each block's vectors, and its rows."""
    wide = V.n_words(m) if V.n_words(m) > 1 else None
    return routing.groupBy("part_key", "block").agg(bit_or_words("fv", wide).alias("uv"), F.sum("n").alias("n"))
