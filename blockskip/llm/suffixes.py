"""Suffix arrays by two-stage sorting, and removal of byte strings that an earlier document holds.

Two-stage sorting: only suffixes that are smaller than their successor are sorted directly; scanning the
buckets of first bytes in order then puts every other suffix in its place.  Common prefixes of neighbours
follow from comparing eight bytes a step.  Orders are exact to a given depth, which is all that strings
of a fixed width need.

Over many texts, equal strings must meet.  Every string of ``WIDTH`` bytes is filed under the smallest hash
among its short substrings, so equal strings share a file wherever they stand.  A first exchange tells
which files more than one document uses; only their stretches of text travel, distinct ones once per
group of texts, to be suffix-sorted together.

Edge cases: null is empty and loses nothing; texts shorter than the width lose nothing; rows that repeat
a doc_id, and rows without one, are never "smaller" than each other, and a null doc_id is larger than all;
very long and periodic texts are cut into bounded stretches that overlap; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .exchange import GROUP_COLUMN, answered, answers, dealt, edges_of, first_pass, next_pass

WIDTH, GRAM = 50, 20
#: Windows of a stretch at most, and bytes of stretches that are sorted together.
STRETCH, BATCH = 1024, 1 << 19
NEVER = np.iinfo(np.int64).max
U = np.uint64


def smaller_than_next(t: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the suffix after it; the last one is not."""
    n = len(t)
    step = np.flatnonzero(t[1:] != t[:-1])
    if not len(step):
        return np.zeros(n, bool)
    rises = t[step + 1] > t[step]
    nxt = np.searchsorted(step, np.arange(n))
    return np.r_[rises, False][nxt]


def _direct(at: np.ndarray, eight: np.ndarray, depth: int) -> np.ndarray:
    """Suffix starts sorted by their first ``depth`` bytes; ties beyond are left as they come."""
    key = eight[at]
    order = np.argsort(key)
    at, key = at[order], key[order]
    new = np.r_[True, key[1:] != key[:-1]]
    for d in range(8, depth, 8):
        tied = ~(new & np.r_[new[1:], True])
        if not tied.any():
            break
        sub = np.flatnonzero(tied)
        group = np.cumsum(new[sub])
        place = at[sub] + d
        key = np.where(place < len(eight), eight[np.minimum(place, len(eight) - 1)], U(0))
        order = np.lexsort((key, group))
        at[sub], key = at[sub][order], key[order]
        group = group[order]
        new[sub[1:]] = (group[1:] != group[:-1]) | (key[1:] != key[:-1])
    return at


def suffix_array(t: np.ndarray, depth: int | None = None) -> np.ndarray:
    """Starts of all suffixes of the bytes ``t`` in ascending order (of their first ``depth`` bytes, if given)."""
    n = len(t)
    if not n:
        return np.zeros(0, np.int64)
    direct = smaller_than_next(t)
    count = np.bincount(t, minlength=256)
    start = np.r_[0, np.cumsum(count)]
    own = np.bincount(t[direct], minlength=256)
    tail = start[1:] - own  # in each bucket the induced ones come first
    out = np.zeros(n, np.int64)
    at = np.flatnonzero(direct)
    if len(at):
        at = _direct(at, tk.eights(t).byteswap(), n if depth is None else depth)
        first = t[at]
        out[tail[first] + np.arange(len(at)) - np.r_[0, np.cumsum(own)][first]] = at
    fill = start[:-1].copy()

    def induce(some: np.ndarray) -> None:
        before = some[some > 0] - 1
        before = before[~direct[before]]
        if not len(before):
            return
        first = t[before]
        order = np.argsort(first, kind="stable")
        before, first = before[order], first[order]
        many = np.bincount(first, minlength=256)
        out[fill[first] + np.arange(len(first)) - np.r_[0, np.cumsum(many)][first]] = before
        fill[:] += many

    out[fill[t[-1]]] = n - 1
    fill[t[-1]] += 1
    for c in np.flatnonzero(count).tolist():
        done = start[c]
        while done < fill[c]:
            some = out[done : fill[c]].copy()
            done = fill[c]
            induce(some)
        induce(out[tail[c] : start[c + 1]])
    return out


def adjacent_common(t: np.ndarray, sa: np.ndarray, depth: int) -> np.ndarray:
    """Length, up to ``depth``, of the common prefix of each suffix and the one before it in order; 0 for the first."""
    n, out = len(t), np.zeros(len(sa), np.int64)
    eight = np.r_[tk.eights(t).byteswap(), np.zeros(1, U)]
    at = np.arange(1, len(sa))
    for d in range(0, depth, 8):
        a, b = sa[at] + d, sa[at - 1] + d
        room = np.minimum(8, n - np.maximum(a, b))
        x = eight[np.minimum(a, n)] ^ eight[np.minimum(b, n)]
        same = np.full(len(at), 8)
        odd = x != 0
        y = x[odd]
        same[odd] = sum((y < U(1 << 8 * k)).astype(np.int64) for k in range(1, 8))
        same = np.clip(same, 0, np.maximum(room, 0))
        out[at] += same
        at = at[same == 8]
        if not len(at):
            break
    return np.minimum(out, depth)


def stretches(buf: np.ndarray, offs: np.ndarray, width: int = WIDTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First window, end of windows, and file of each maximal run of windows that are filed alike."""
    found = []
    for i, j in tk.slices(offs):
        base = offs[i]
        part, o = buf[base : offs[j]], offs[i : j + 1] - base
        n = len(part)
        if n < width:
            continue
        v = tk.eights(part)
        x = v[: n - gram + 1] * U(0x9E3779B97F4A7C15)
        x ^= x >> U(32)
        x += v[8 : n - gram + 9]
        x *= U(0xBF58476D1CE4E5B9)
        x ^= x >> U(29)
        x += v[gram - 8 : n - 7]
        x *= U(0x94D049BB133111EB)
        x ^= x >> U(32)
        low = tk.sliding_min(x, width - gram + 1)
        bad = np.zeros(n + 1, np.int64)
        np.add.at(bad, np.maximum(o[:-1], o[1:] - width + 1), 1)
        np.add.at(bad, o[1:], -1)
        at = np.flatnonzero(np.cumsum(bad[: n - width + 1]) == 0)
        if not len(at):
            continue
        key = low[at]
        new = np.r_[True, (key[1:] != key[:-1]) | (at[1:] != at[:-1] + 1)]
        head = np.flatnonzero(new)
        size = np.diff(np.r_[head, len(at)])
        if size.max() > STRETCH:
            new |= (np.arange(len(at)) - np.repeat(head, size)) % STRETCH == 0
            head = np.flatnonzero(new)
            size = np.diff(np.r_[head, len(at)])
        found.append((at[head] + base, at[head] + size + base, key[head]))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, U)
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


class _Group:
    """A group's bytes, document of each stretch, and its files."""

    def __init__(self, table: pa.Table):
        self.buf, self.offs = tk.raw(table.column("text"))
        ids = table.column("doc_id").combine_chunks()
        self.ids = ids.fill_null(NEVER).to_numpy(zero_copy_only=False).astype(np.int64)
        self.first, self.end, self.key = stretches(self.buf, self.offs)
        self.row = np.searchsorted(self.offs, self.first, side="right") - 1
        self.doc = self.ids[self.row]
        self.files, self.file = np.unique(self.key, return_inverse=True)

    def local(self) -> np.ndarray:
        """Files that two documents of the group use."""
        low, high = np.full(len(self.files), NEVER), np.full(len(self.files), np.iinfo(np.int64).min)
        np.minimum.at(low, self.file, self.doc)
        np.maximum.at(high, self.file, self.doc)
        return low < high

    def distinct(self, shared: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Of the stretches in shared files: their places; a representative of each distinct content in file order;
        the content of each; the smallest doc_id of each content."""
        at = np.flatnonzero(shared[self.file])
        content = tk.word_hashes(self.buf, self.first[at], self.end[at] + WIDTH - 1)
        order = np.lexsort((content, self.key[at]))
        k, c = self.key[at][order], content[order]
        new = np.r_[True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])] if len(at) else np.zeros(0, bool)
        inverse = np.zeros(len(at), np.int64)
        inverse[order] = np.cumsum(new) - 1
        rep = at[order[new]]
        least = np.full(len(rep), NEVER)
        np.minimum.at(least, inverse, self.doc[at])
        return at, rep, inverse, least


def _gather(buf: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
    within = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
    return buf[np.repeat(first, size) + within]


def _pack(*arrays: np.ndarray) -> bytes:
    return pa.compress(b"".join(np.ascontiguousarray(a).tobytes() for a in arrays), codec="zstd", asbytes=True)


def earliest(sizes: np.ndarray, data: np.ndarray, least: np.ndarray) -> np.ndarray:
    """For each window of each content, the smallest doc_id whose content holds that window, by suffix sorting.

    Contents stand apart by a byte that UTF-8 never has."""
    total = int(sizes.sum()) + len(sizes)
    t = np.full(total, 0xFF, np.uint8)
    begin = np.cumsum(sizes + 1) - (sizes + 1)
    within = np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    t[np.repeat(begin, sizes) + within] = data
    windows = sizes - WIDTH + 1
    starts = np.repeat(begin, windows) + np.arange(windows.sum()) - np.repeat(np.cumsum(windows) - windows, windows)
    number = np.full(total, -1)
    number[starts] = np.arange(len(starts))
    sa = suffix_array(t, WIDTH)
    alike = adjacent_common(t, sa, WIDTH) >= WIDTH
    which = number[sa]
    keep = which >= 0
    which, new = which[keep], ~alike[keep]
    new[0] = True
    doc = np.repeat(least, windows)[which]
    low = np.minimum.reduceat(doc, np.flatnonzero(new))
    out = np.zeros(len(starts), np.int64)
    out[which] = low[np.cumsum(new) - 1]
    return out


def _judge(blocks: list[bytes], counts: list[int], lengths: list[int]) -> list[bytes]:
    """Answers to blocks of contents: run lengths and smallest doc_ids over the windows of each content."""
    keys, sizes, least, data = [], [], [], []
    for block, n, raw in zip(blocks, counts, lengths, strict=True):
        b = pa.decompress(block, decompressed_size=raw, codec="zstd", asbytes=True)
        keys.append(np.frombuffer(b, U, n, 0))
        least.append(np.frombuffer(b, np.int64, n, 8 * n))
        sizes.append(np.frombuffer(b, np.int32, n, 16 * n).astype(np.int64))
        data.append(np.frombuffer(b, np.uint8, -1, 20 * n))
    key, size, low, flat = (np.concatenate(x) for x in (keys, sizes, least, data))
    begin = np.cumsum(size) - size
    content = tk.word_hashes(flat, begin, begin + size)
    order = np.lexsort((content, key))
    k, c = key[order], content[order]
    new = np.r_[True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])]
    inverse = np.zeros(len(key), np.int64)
    inverse[order] = np.cumsum(new) - 1
    rep = order[new]
    docs = np.full(len(rep), NEVER)
    np.minimum.at(docs, inverse, low)
    # contents in the order of their files; equal windows never lie in different files, so files may be sorted in batches
    file_new = np.r_[True, key[rep][1:] != key[rep][:-1]]
    edge = np.cumsum(size[rep])
    found, i = [], 0
    heads = np.flatnonzero(file_new)
    while i < len(rep):
        limit = (edge[i - 1] if i else 0) + BATCH
        j = int(np.searchsorted(edge, limit, side="right"))
        h = int(np.searchsorted(heads, j, side="right")) - 1
        j = len(rep) if j >= len(rep) else (int(heads[h]) if heads[h] > i else int(heads[h + 1]) if h + 1 < len(heads) else len(rep))
        some = rep[i:j]
        found.append(earliest(size[some], _gather(flat, begin[some], size[some]), docs[i:j]))
        i = j
    every = np.concatenate(found)
    windows = size[rep] - WIDTH + 1
    offset = np.cumsum(windows) - windows
    change = np.r_[True, every[1:] != every[:-1]]
    change[offset] = True
    head = np.flatnonzero(change)
    length, value = np.diff(np.r_[head, len(every)]).astype(np.int32), every[head]
    runs_first = np.searchsorted(head, offset)
    runs_count = np.diff(np.r_[runs_first, len(head)])
    out, at = [], 0
    for n in counts:
        which = inverse[at : at + n]
        many = runs_count[which]
        pick = np.repeat(runs_first[which], many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
        out.append(_pack(length[pick], value[pick]))
        out[-1] = len(pick).to_bytes(8, "little") + out[-1]
        at += n
    return out


def removed_bytes(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept): bytes covered by a WIDTH-byte string that starts in a document with a smaller doc_id are taken out."""
    texts, buckets = dealt(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))

    def files(table: pa.Table) -> np.ndarray:
        return _Group(table).files

    told = answers(first_pass(texts, files, buckets, 6), 6)

    def contents(group: int, rows: pa.Table, answer: pa.Table) -> pa.Table:
        empty = pa.table({"bucket": pa.array([], pa.int32()), "grp": pa.array([], pa.int64()), "n": pa.array([], pa.int32()), "raw": pa.array([], pa.int64()), "shared": pa.array([], pa.binary()), "block": pa.array([], pa.binary())})
        if not rows.num_rows:
            return empty
        g = _Group(rows)
        shared = g.local() | answered(g.files, answer, buckets)
        _, rep, _, least = g.distinct(shared)
        key, size = g.key[rep], (g.end - g.first)[rep] + WIDTH - 1
        at = edges_of(key, buckets)
        bits = edges_of(g.files, buckets)
        out = []
        for b in np.flatnonzero(np.diff(at)).tolist():
            x = slice(at[b], at[b + 1])
            block = _pack(key[x], least[x], size[x].astype(np.int32), _gather(g.buf, g.first[rep[x]], size[x]))
            n = at[b + 1] - at[b]
            out.append((b, group, n, 20 * n + int(size[x].sum()), np.packbits(shared[bits[b] : bits[b + 1]]).tobytes(), block))
        return pa.table(dict(zip(empty.column_names, (pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), empty.schema, strict=True)), strict=True))) if out else empty

    sent = next_pass(texts, told, contents, "bucket int, grp long, n int, raw long, shared binary, block binary")

    def run_bucket(key: tuple, table: pa.Table) -> pa.Table:
        got = _judge(*(table.column(c).to_pylist() for c in ("block", "n", "raw")))
        return pa.table({GROUP_COLUMN: table.column("grp"), "bucket": table.column("bucket"), "bits": table.column("shared"), "verdict": pa.array(got, pa.binary())})

    verdicts = sent.groupBy("bucket").applyInArrow(run_bucket, f"{GROUP_COLUMN} long, bucket int, bits binary, verdict binary")

    def remove(group: int, rows: pa.Table, answer: pa.Table) -> pa.Table:
        g = _Group(rows)
        n = len(g.buf)
        hits = np.zeros(n + 1, bool)
        if answer.num_rows:
            answer = answer.sort_by("bucket")
            at, _, inverse, _ = g.distinct(answered(g.files, answer, buckets))
            length, value = [], []
            for v in answer.column("verdict").to_pylist():
                runs = int.from_bytes(v[:8], "little")
                raw = pa.decompress(v[8:], decompressed_size=12 * runs, codec="zstd", asbytes=True)
                length.append(np.frombuffer(raw, np.int32, runs, 0))
                value.append(np.frombuffer(raw, np.int64, runs, 4 * runs))
            length, value = np.concatenate(length).astype(np.int64), np.concatenate(value)
            windows = (g.end - g.first)[at]
            per = np.zeros(int(inverse.max()) + 1, np.int64)
            per[inverse] = windows
            lowest = np.repeat(value, length)
            begin = (np.cumsum(per) - per)[inverse]
            # a bounded number of windows at a time
            total = np.cumsum(windows)
            i = 0
            while i < len(at):
                j = max(i + 1, int(np.searchsorted(total, (total[i - 1] if i else 0) + (1 << 20), side="right")))
                w = windows[i:j]
                within = np.arange(w.sum()) - np.repeat(np.cumsum(w) - w, w)
                hit = lowest[np.repeat(begin[i:j], w) + within] < np.repeat(g.doc[at[i:j]], w)
                hits[(np.repeat(g.first[at[i:j]], w) + within)[hit]] = True
                i = j
        step = hits.astype(np.int32)
        step[WIDTH:] -= hits[: max(0, n + 1 - WIDTH)]
        gone = np.cumsum(step[:-1]) > 0
        size = np.diff(g.offs)
        count = np.r_[0, np.cumsum(gone)]
        opens = gone.copy()
        opens[1:] &= ~gone[:-1]
        head = g.offs[:-1][size > 0]
        opens[head] = gone[head]
        spans = np.r_[0, np.cumsum(opens)]
        kept = g.buf[~gone]
        keep_at = g.offs - count[g.offs]
        whole = kept.tobytes()
        texts_out = [whole[a:b] for a, b in zip(keep_at[:-1].tolist(), keep_at[1:].tolist(), strict=True)]
        return pa.table({"doc_id": rows.column("doc_id"), "n_bytes": pa.array(size), "n_removed": pa.array(count[g.offs[1:]] - count[g.offs[:-1]]),
                         "n_spans": pa.array(spans[g.offs[1:]] - spans[g.offs[:-1]]), "kept": pa.array(texts_out, pa.binary())})

    return next_pass(texts, verdicts, remove, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")
