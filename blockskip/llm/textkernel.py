"""Array kernels over the bytes of many texts: words, hashes and windows without a loop over words.

All hashes depend on the bytes alone, never on the process, so that tasks agree about names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE = np.zeros(256, dtype=bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words whose output bits all depend on all input bits."""
    x = x.astype(U, copy=True)
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


#: Masks that keep the first 0 to 8 bytes of a little-endian word.
_FIRST = np.array([(1 << 8 * i) - 1 for i in range(9)], dtype=U)


def raw(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offset of each row; null is empty."""
    if isinstance(text, pa.ChunkedArray):
        text = text.combine_chunks()
    if text.null_count:
        text = pc.fill_null(text, "" if not pa.types.is_binary(text.type) else b"")
    text = text.cast(pa.large_binary())
    if not len(text):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(text.buffers()[1], np.int64)[text.offset : text.offset + len(text) + 1]
    data = text.buffers()[2]
    buf = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def slices(offs: np.ndarray, limit: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes; a longer text makes a range alone."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, side="right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def words(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of each word of all rows, and for each row the number of the first of its words."""
    if not len(buf):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offs), np.int64)
    ns = ~SPACE[buf]
    start = ns.copy()
    start[1:] &= ~ns[:-1]
    end = ns.copy()
    end[:-1] &= ~ns[1:]
    first = offs[:-1][offs[:-1] < offs[1:]]
    start[first] = ns[first]
    last = offs[1:][offs[:-1] < offs[1:]] - 1
    end[last] = ns[last]
    s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
    return s, e, np.searchsorted(s, offs)


def eights(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each byte on, as a little-endian number; zeros follow the end."""
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    return np.ndarray((len(buf),), "<u8", padded, strides=(1,))


def word_hashes(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the bytes of each word, eight bytes a step."""
    lens = e - s
    h = lens.astype(U) * U(0xD1B54A32D192ED03)
    at, left, view = np.arange(len(s)), lens, eights(buf)
    while len(at):
        h[at] = mix((h[at] ^ (view[s[at] + (lens[at] - left)] & _FIRST[np.minimum(left, 8)])) * U(0x9E3779B97F4A7C15))
        more = left > 8
        at, left = at[more], left[more] - 8
    return h


def run_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """For each start, a hash of ``k`` items in order; the last k - 1 starts are missing."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    out = np.zeros(n, U)
    for j in range(k):
        out *= U(0x9E3779B97F4A7C15)
        out += h[j : j + n]
        out ^= out >> U(29)
    return mix(out)


def window_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """As run_hashes for larger k, by doubling: about 2 log k array passes."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    out, done, cur, width, left = None, 0, h.astype(U), 1, k
    while left:
        if left & 1:
            part = cur[done : done + n]
            out = mix(part + U(done + 1)) if out is None else mix(out * U(0x9FB21C651E98DF25) + part)
            done += width
        left >>= 1
        if left:
            m = len(cur) - width
            cur = mix(cur[:m] * U(0xA24BAED4963EE407) + cur[width : width + m])
            width *= 2
    return out


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each window of ``w`` items."""
    n = len(x) - w + 1
    if n <= 0:
        return x[:0]
    p = 1
    while p * 2 <= w:
        x = np.minimum(x[:-p], x[p:])
        p *= 2
    return np.minimum(x[:n], x[w - p : w - p + n])


def covered(starts: np.ndarray, width: int, n: int) -> np.ndarray:
    """Which of n items lie in a window of ``width`` items that begins at one of ``starts``."""
    step = np.zeros(n + 1, np.int64)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(starts + width, n), -1)
    return np.cumsum(step[:-1]) > 0
