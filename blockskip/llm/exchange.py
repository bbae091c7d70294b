"""Which values of many texts occur in more than one place, without a row per value.

Texts are dealt into groups of bounded bytes.  A group sends its distinct 64-bit values, sorted, as one
packed block per bucket of the value range; a bucket answers each group with one bit per value it sent:
set if another group sent it too.  What a group knows by itself (a value it holds twice) never travels,
so a value that a third of all texts hold reaches its bucket once per group.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts_for, row_key, text_bytes

#: Bytes of text of a group, and of all texts per bucket.
GROUP, BUCKET = 4 << 20, 6 << 20
GROUP_COLUMN = "__grp"


def dealt(docs: DataFrame) -> tuple[DataFrame, int]:
    """The rows with their group, and the number of buckets (a power of two)."""
    total = text_bytes(docs)
    groups = parts_for(total, GROUP)
    buckets = 1
    while buckets < parts_for(total, BUCKET):
        buckets *= 2
    return docs.withColumn(GROUP_COLUMN, F.pmod(row_key(docs), F.lit(groups))), buckets


def edges_of(values: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket's stretch of the sorted values begins, and the end."""
    if buckets == 1:
        return np.array([0, len(values)])
    step = np.arange(1, buckets, dtype=np.uint64) << np.uint64(64 - (buckets.bit_length() - 1))
    return np.r_[0, np.searchsorted(values, step), len(values)]


def packed(values: np.ndarray, width: int) -> bytes:
    """The leading bytes of each value; fewer than 8 serve where a rare false match only costs work."""
    return np.ascontiguousarray(values.astype(">u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def unpacked(data: bytes, width: int) -> np.ndarray:
    out = np.zeros((len(data) // width, 8), np.uint8)
    out[:, :width] = np.frombuffer(data, np.uint8).reshape(-1, width)
    return out.view(">u8").ravel().astype(np.uint64)


def sent(values: np.ndarray, group: int, buckets: int, width: int) -> pa.Table:
    """The blocks of a group's sorted distinct values."""
    at = edges_of(values, buckets)
    full = np.flatnonzero(np.diff(at))
    blocks = [packed(values[at[b] : at[b + 1]], width) for b in full]
    return pa.table({"bucket": pa.array(full, pa.int32()), "grp": pa.array(np.full(len(full), group), pa.int64()), "block": pa.array(blocks, pa.binary())})


SENT = "bucket int, grp long, block binary"
CHECKED = f"{SENT}, checks binary"
RANKED = f"{CHECKED}, ranks binary"


def _beside(table: pa.Table, name: str, items: np.ndarray, at: np.ndarray) -> pa.Table:
    """With a column of what stands beside each block's values."""
    blocks = [items[at[b] : at[b + 1]].tobytes() for b in table.column("bucket").to_pylist()]
    return table.append_column(name, pa.array(blocks, pa.binary()))


def checked(values: np.ndarray, checks: np.ndarray, group: int, buckets: int) -> pa.Table:
    """The blocks of a group's distinct pairs of value and 32-bit check, in their order."""
    return _beside(sent(values, group, buckets, 8), "checks", checks.astype("<u4"), edges_of(values, buckets))


def ranked(values: np.ndarray, checks: np.ndarray, ranks: np.ndarray, group: int, buckets: int) -> pa.Table:
    """As ``checked``, with the rank of each pair (a 64-bit integer)."""
    return _beside(checked(values, checks, group, buckets), "ranks", ranks.astype("<i8"), edges_of(values, buckets))


def pairs_in_order(values: np.ndarray, checks: np.ndarray | None, *less: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of the pairs of value and check (then of ``less``, most important first), and which but the first
    equal the one before them there.

    Values alone nearly always decide, so checks are sorted by only where two of one value differ."""
    order = np.lexsort((*less[::-1], values)) if less else np.argsort(values)
    same = values[order[1:]] == values[order[:-1]]
    if checks is not None and (same & (checks[order[1:]] != checks[order[:-1]])).any():
        order = np.lexsort((*less[::-1], checks, values))
        same = (values[order[1:]] == values[order[:-1]]) & (checks[order[1:]] == checks[order[:-1]])
    return order, same


def _checks(table: pa.Table) -> np.ndarray | None:
    if "checks" not in table.column_names:
        return None
    return np.concatenate([np.frombuffer(b, "<u4") for b in table.column("checks").to_pylist()])


def outranked(blocks: DataFrame) -> DataFrame:
    """(__grp, bucket, bits): for each block, which of its pairs another group sent with a smaller rank; of equal
    ranks the smaller group number counts as smaller."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        parts = [unpacked(b, 8) for b in table.column("block").to_pylist()]
        flat = np.concatenate(parts)
        size = [len(p) for p in parts]
        rank = np.concatenate([np.frombuffer(b, "<i8") for b in table.column("ranks").to_pylist()])
        order, same = pairs_in_order(flat, _checks(table), rank, np.repeat(table.column("grp").to_numpy(), size))
        later = np.zeros(len(flat), bool)
        later[order[1:]] = same
        bits = [np.packbits(x).tobytes() for x in np.split(later, np.cumsum(size)[:-1])]
        return pa.table({GROUP_COLUMN: table.column("grp"), "bucket": table.column("bucket"), "bits": pa.array(bits, pa.binary())})

    return blocks.groupBy("bucket").applyInArrow(run, f"{GROUP_COLUMN} long, bucket int, bits binary")


def answers(blocks: DataFrame, width: int) -> DataFrame:
    """(__grp, bucket, bits): for each block, which of its values (pairs, where it has checks) another group sent."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        parts = [unpacked(b, width) for b in table.column("block").to_pylist()]
        flat = np.concatenate(parts)
        order, same = pairs_in_order(flat, _checks(table))
        twice = np.zeros(len(flat), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        cut = np.cumsum([len(p) for p in parts])[:-1]
        bits = [np.packbits(x).tobytes() for x in np.split(twice, cut)]
        return pa.table({GROUP_COLUMN: table.column("grp"), "bucket": table.column("bucket"), "bits": pa.array(bits, pa.binary())})

    return blocks.groupBy("bucket").applyInArrow(run, f"{GROUP_COLUMN} long, bucket int, bits binary")


def answered(values: np.ndarray, table: pa.Table, buckets: int) -> np.ndarray:
    """The bits of a group's sorted distinct values."""
    out, at = np.zeros(len(values), bool), edges_of(values, buckets)
    for b, bits in zip(table.column("bucket").to_pylist(), table.column("bits").to_pylist(), strict=True):
        i, j = at[b], at[b + 1]
        out[i:j] = np.unpackbits(np.frombuffer(bits, np.uint8), count=j - i).astype(bool)
    return out


def first_pass(texts: DataFrame, values: Callable[[pa.Table], np.ndarray], buckets: int, width: int) -> DataFrame:
    """Blocks of what ``values`` finds in each group: sorted distinct 64-bit values."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        return sent(values(table), key[0].as_py(), buckets, width)

    return texts.groupBy(GROUP_COLUMN).applyInArrow(run, SENT)


def next_pass(texts: DataFrame, told: DataFrame, work: Callable[[int, pa.Table, pa.Table], pa.Table], schema: str) -> DataFrame:
    """``work(group, rows, answers)`` for each group that has rows."""

    def run(key: tuple, rows: pa.Table, answer: pa.Table) -> pa.Table:
        return work(key[0].as_py(), rows, answer)

    return texts.groupBy(GROUP_COLUMN).cogroup(told.groupBy(GROUP_COLUMN)).applyInArrow(run, schema)
