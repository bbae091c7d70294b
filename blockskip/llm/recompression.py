"""Long word repeats by recompression: runs and pairs of symbols are renamed round by round.

The symbols of round 0 are the words.  A round first names each maximal run of one symbol, then each pair
of neighbours whose first symbol falls in the left half of the alphabet and whose second in the right
half.  Names are hashes of what they stand for and halves are bits of names, so all tasks name alike
without asking each other, and equal texts get equal symbols except near their ends.

Each symbol carries the stretch of words that forces it to arise: whoever holds that stretch has the
symbol.  A window of words is filed under its highest symbol whose forcing stretch lies inside the window
(the leftmost of them); equal windows are filed alike, because the window alone decides.  A first exchange
over all texts reveals which symbols file windows in two places; a second one verifies the windows of those
symbols themselves, by 96 bits of two hashes of all its words: among 10^13 windows, 100 TB of text, about one pair in
10^3 such tables would agree by chance.  A window found in two places takes all its words with it, or, with ``first``, in all
places but the first by doc_id and position; groups then send the smallest doc_id that holds each window.

Edge cases: null, empty and short texts lose nothing; the ends of a text force symbols only together with
what lies beyond, so windows there fall back to lower symbols; long runs of one word, very long texts,
repeated rows and rows without doc_id are texts like others; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textkernel as tk
from .exchange import CHECKED, GROUP_COLUMN, RANKED, answered, answers, checked, dealt, first_pass, next_pass, outranked, pairs_in_order, ranked

WINDOW = 35
FAR = np.int64(1) << 40
#: Sets the check of a window apart from its hash.
CHECK = np.uint64(0x5851F42D4C957F2D)
#: Rank of a row without doc_id, and the column that carries ranks.
LAST, RANK_COLUMN = np.iinfo(np.int64).max, "__rank"
U = np.uint64


def rounds(h: np.ndarray, row: np.ndarray, window: int):
    """Yields, lowest first, the symbols that arise in each round and are forced inside ``window`` words:
    number of the renaming, name, first and end word of the forcing stretch."""
    n = len(h)
    name, left, right, text = h.copy(), np.arange(n), np.arange(1, n + 1), row
    yield 0, name, left, right
    level = 0
    while len(name) > 1:
        level += 1
        # runs: a run is forced by itself and by the different symbol on either side
        joined = (name[1:] == name[:-1]) & (text[1:] == text[:-1])
        head = np.flatnonzero(np.r_[True, ~joined])
        size = np.diff(np.r_[head, len(name)])
        tail = head + size - 1
        opens, closes = np.r_[True, text[1:] != text[:-1]][head], np.r_[text[1:] != text[:-1], True][tail]
        new_left = np.where(opens, -FAR, left[np.maximum(head - 1, 0)])
        new_right = np.where(closes, FAR, right[np.minimum(tail + 1, len(name) - 1)])
        run = size > 1
        named = name[head]
        named[run] = tk.mix(named[run] * U(0x9E3779B97F4A7C15) + size[run].astype(U) + U(level))
        name, left, right, text = named, new_left, new_right, text[head]
        born = run & (right - left <= window)
        if born.any():
            yield 2 * level, name[born], left[born], right[born]
        # pairs: a symbol of the left half joins one of the right half; others are forced by their would-be partner too
        goes = (tk.mix(name + U(level)) >> U(63)).astype(bool)
        same = text[1:] == text[:-1]
        pair = same & ~goes[:-1] & goes[1:]
        first = np.flatnonzero(pair)
        partner_right = np.r_[np.where(same, right[1:], FAR), FAR]
        partner_left = np.r_[-FAR, np.where(same, left[:-1], -FAR)]
        new_left = np.where(goes, np.minimum(left, partner_left), left)
        new_right = np.where(goes, right, np.maximum(right, partner_right))
        new_left[first], new_right[first] = np.minimum(left[first], left[first + 1]), np.maximum(right[first], right[first + 1])
        named = name.copy()
        named[first] = tk.mix(name[first] * U(0xA24BAED4963EE407) + name[first + 1] * U(0x9FB21C651E98DF25) + U(level))
        stays = np.ones(len(name), bool)
        stays[first + 1] = False
        fresh = np.zeros(len(name), bool)
        fresh[first] = True
        name, left, right, text, fresh = named[stays], new_left[stays], new_right[stays], text[stays], fresh[stays]
        born = fresh & (right - left <= window)
        if born.any():
            yield 2 * level + 1, name[born], left[born], right[born]
        elif not (right - left <= window).any():
            return


def filed(h: np.ndarray, first: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For texts whose words start at ``first``: each window's start, its file, and which symbol (a number) files it."""
    n = len(h)
    if n < window:
        return np.zeros(0, np.int64), np.zeros(0, U), np.zeros(0, np.int64)
    row = np.repeat(np.arange(len(first) - 1), np.diff(first))
    at = np.flatnonzero(row[: n - window + 1] == row[window - 1 :])
    key, which = np.zeros(len(at), U), np.full(len(at), -1)
    todo, base = np.arange(len(at)), 0
    for level, name, left, right in reversed(list(rounds(h, row, window))):
        if not len(todo):
            break
        # the first symbol whose stretch does not begin before the window
        count = np.cumsum(np.bincount(left, minlength=n + 1))
        start = at[todo]
        j = np.where(start > 0, count[np.maximum(start - 1, 0)], 0)
        ok = j < len(name)
        ok[ok] = right[j[ok]] <= start[ok] + window
        done = todo[ok]
        key[done] = tk.mix(name[j[ok]] + U(level))
        which[done] = j[ok] + base
        base += len(name)
        todo = todo[~ok]
    return at, key, which


class _Group:
    """A group's words and, slice by slice, its windows."""

    def __init__(self, table: pa.Table, window: int):
        self.buf, self.offs = tk.raw(table.column("text"))
        self.window = window
        at, key, which, start, end, hashes = [], [], [], [], [], []
        words = symbols = 0
        self.first = np.zeros(len(self.offs), np.int64)
        for i, j in tk.slices(self.offs):
            base = self.offs[i]
            part, o = self.buf[base : self.offs[j]], self.offs[i : j + 1] - base
            s, e, f = tk.words(part, o)
            h = tk.word_hashes(part, s, e)
            a, k, w = filed(h, f, window)
            self.first[i : j + 1] = f + words
            at.append(a + words)
            key.append(k)
            which.append(w + symbols)
            start.append(s + base)
            end.append(e + base)
            hashes.append(h)
            words += len(s)
            symbols += int(w.max()) + 1 if len(w) else 0
        cat = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
        self.at, self.key, self.which, self.start, self.end, self.hash = (
            cat(x, k) for x, k in zip((at, key, which, start, end, hashes), (np.int64, U, np.int64, np.int64, np.int64, U), strict=True)
        )

    def symbols(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct files, and whether two places of the group use them."""
        new = np.r_[True, self.which[1:] != self.which[:-1]] if len(self.which) else np.zeros(0, bool)
        files, count = np.unique(self.key[new], return_counts=True)
        # a symbol may file windows in two stretches of one place; counting it twice only costs work
        return files, count > 1

    def windows(self, shared_files: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Of the windows in shared files: starts, distinct hashes and their checks, whether the group has them twice,
        and the inverse."""
        pick = np.isin(self.key, shared_files) if len(shared_files) else np.zeros(len(self.key), bool)
        at = self.at[pick]
        if not len(at):
            return at, np.zeros(0, U), np.zeros(0, np.uint32), np.zeros(0, bool), np.zeros(0, np.int64)
        whole = tk.window_hashes(self.hash, self.window)[at]
        check = (tk.window_hashes(tk.mix(self.hash ^ CHECK), self.window)[at] >> U(32)).astype(np.uint32)
        order, same = pairs_in_order(whole, check)
        new = np.r_[True, ~same]
        inverse = np.empty(len(at), np.int64)
        inverse[order] = np.cumsum(new) - 1
        lead = order[new]
        return at, whole[lead], check[lead], np.bincount(inverse) > 1, inverse


def _sorted(rows: pa.Table) -> pa.Table:
    """By rank, then text, so that every pass has a group's rows in one order."""
    return rows.take(pc.sort_indices(rows, sort_keys=[(RANK_COLUMN, "ascending"), ("text", "ascending")]))


def _firsts(inverse: np.ndarray, n: int) -> np.ndarray:
    """Place of the first occurrence of each of n values."""
    out = np.zeros(n, np.int64)
    out[inverse[::-1]] = np.arange(len(inverse))[::-1]  # the last one written is the first one there
    return out


def _later(g: _Group, at: np.ndarray, inverse: np.ndarray, elsewhere: np.ndarray) -> np.ndarray:
    """Words of the windows ``at`` that are not the first of their value; ``elsewhere``: the first is in another group.

    A window that overlaps the first one of its value loses only what lies beyond it."""
    n = len(g.start)
    first = at[_firsts(inverse, len(elsewhere))][inverse]
    away = elsewhere[inverse]
    gone = away | (at > first)
    row = np.searchsorted(g.first, at, side="right")
    same = ~away & (row == np.searchsorted(g.first, first, side="right"))
    begin = np.where(same, np.maximum(at, first + g.window), at)[gone]
    step = np.bincount(begin, minlength=n + 1) - np.bincount(at[gone] + g.window, minlength=n + 1)
    return np.cumsum(step[:n]) > 0


def without_repeats(docs: DataFrame, window: int = WINDOW, digest: bool = False, first: bool = False) -> DataFrame:
    """The rows of docs with repeated passages taken out of ``text`` (with the white space after each word), and
    n_words, n_removed.  With ``digest``, instead (doc_id, n_words, n_removed, kept_sha256): the kept words joined by one blank.
    With ``first``, the first occurrence of each repeated window stays: in the smallest doc_id (null last), then at the
    smallest position."""
    if digest:
        docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    texts, buckets = dealt(docs)
    if first:
        texts = texts.withColumn(RANK_COLUMN, F.coalesce(F.col("doc_id").cast("long"), F.lit(int(LAST))))

    def files(table: pa.Table) -> np.ndarray:
        return _Group(table.select(["text"]), window).symbols()[0]

    only = texts.select("text", GROUP_COLUMN, *[RANK_COLUMN] * first) if digest else texts
    told = answers(first_pass(only, files, buckets, 6), 6)

    def verify(group: int, rows: pa.Table, answer: pa.Table) -> pa.Table:
        if not rows.num_rows:
            none = np.zeros(0, U)
            return ranked(none, none, none, group, buckets) if first else checked(none, none, group, buckets)
        rows = _sorted(rows) if first else rows
        g = _Group(rows.select(["text"]), window)
        names, twice = g.symbols()
        shared = twice | answered(names, answer, buckets)
        at, values, checks, _, inverse = g.windows(names[shared])
        if not first:
            return checked(values, checks, group, buckets)
        row = np.searchsorted(g.first, at[_firsts(inverse, len(values))], side="right") - 1
        return ranked(values, checks, rows.column(RANK_COLUMN).to_numpy()[row], group, buckets)

    found = outranked(next_pass(only, told, verify, RANKED)) if first else answers(next_pass(only, told, verify, CHECKED), 8)
    both = told.withColumn("stage", F.lit(1)).union(found.withColumn("stage", F.lit(2)))

    def remove(group: int, rows: pa.Table, answer: pa.Table) -> pa.Table:
        rows = _sorted(rows) if first else rows
        g = _Group(rows.select(["text"]), window)
        stage = answer.column("stage").to_numpy()
        names, twice = g.symbols()
        shared = twice | answered(names, answer.filter(pa.array(stage == 1)), buckets)
        at, values, _, local, inverse = g.windows(names[shared])
        elsewhere = answered(values, answer.filter(pa.array(stage == 2)), buckets)
        if not len(at):
            gone = np.zeros(len(g.start), bool)
        elif first:
            gone = _later(g, at, inverse, elsewhere)
        else:
            gone = tk.covered(at[(local | elsewhere)[inverse]], window, len(g.start))
        count = np.r_[0, np.cumsum(gone)]
        n_words, n_removed = np.diff(g.first), count[g.first[1:]] - count[g.first[:-1]]
        if digest:
            return pa.table({"doc_id": rows.column("doc_id"), "n_words": pa.array(n_words), "n_removed": pa.array(n_removed),
                             "kept_sha256": pa.array(_digests(g, ~gone), pa.string())})
        drop = np.zeros(len(g.buf) + 1, np.int8)
        until = np.r_[g.start[1:], len(g.buf)]
        until = np.minimum(until, g.offs[np.searchsorted(g.offs, g.start, side="right")])
        drop[g.start[gone]] += 1
        np.subtract.at(drop, until[gone], 1)
        keep = np.cumsum(drop[:-1]) == 0
        kept = np.r_[0, np.cumsum(keep)][g.offs]
        whole = g.buf[keep].tobytes()
        text = pa.array([whole[a:b].decode() for a, b in zip(kept[:-1].tolist(), kept[1:].tolist(), strict=True)], pa.string())
        text = pc.if_else(rows.column("text").combine_chunks().is_valid(), text, pa.scalar(None, pa.string()))
        columns = [text if c == "text" else rows.column(c) for c in rows.column_names if c not in (GROUP_COLUMN, RANK_COLUMN)]
        names_out = [c for c in rows.column_names if c not in (GROUP_COLUMN, RANK_COLUMN)]
        return pa.table([*columns, pa.array(n_words), pa.array(n_removed)], names=[*names_out, "n_words", "n_removed"])

    if digest:
        return next_pass(texts, both, remove, "doc_id long, n_words long, n_removed long, kept_sha256 string")
    taken = [f for f in docs.schema.fields if f.name not in ("n_words", "n_removed")]
    schema = T.StructType([*taken, T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType())])
    return next_pass(texts.drop("n_words", "n_removed"), both, remove, schema)


def _digests(g: _Group, keep: np.ndarray) -> list[str]:
    """SHA-256 of each text's kept words, joined by one blank."""
    s, e = g.start[keep], g.end[keep]
    size = e - s
    row = np.r_[0, np.cumsum(keep)][g.first]
    out = np.full(int(size.sum()) + len(size), 32, np.uint8)
    begin = np.cumsum(size + 1) - (size + 1)
    within = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
    out[np.repeat(begin, size) + within] = g.buf[np.repeat(s, size) + within]
    whole = out.tobytes()
    edge = np.r_[begin, len(out)]
    return [hashlib.sha256(whole[edge[a] : max(edge[a], edge[b] - 1)]).hexdigest() for a, b in zip(row[:-1].tolist(), row[1:].tolist(), strict=True)]
