"""Packing documents into training sequences: first-fit decreasing with a tournament tree of bin capacities.

A document's ids are those of the tokenizer and a closing id 0.  It is cut into pieces of ``length``
ids; whole pieces are sequences of their own, the rests are packed first-fit decreasing, each
randomised group of documents by itself.  The tree keeps the largest free capacity under each node, so
the first bin with room is found in log(bins) steps.

Edge cases: null or empty text is the closing id alone; repeated rows and null ids are packed as
documents of their own; texts of any length are cut, never dropped; an empty table gives no pieces;
other columns are ignored.  The grouping is a hash of the row, so reruns agree.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts_for, row_key

LENGTH, END = 1024, 0
#: Documents of a group: enough that the rests fill bins well, and few enough for one task.
GROUP = 8192

def byte_alphabet() -> dict[str, int]:
    """The byte that each character of a byte-level vocabulary stands for: printable Latin-1 is itself, the rest follow from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(others)}


class Tokens:
    """Ids of texts as little-endian 32-bit bytes.

    The vocabulary and its ids are the tokenizer file's; the byte-pair merging is done by a faster encoder
    built from that file, which is held against the tokenizer itself when it is loaded.  A text that holds the string
    of an added token (an end-of-text mark, say) is left to the tokenizer, which gives that token's id."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = tokenizer = Tokenizer.from_file(path)
        self.special = special = {t.content for t in tokenizer.get_added_tokens_decoder().values()}
        alphabet = byte_alphabet()
        ranks = {bytes(alphabet[c] for c in t): i for t, i in tokenizer.get_vocab(with_added_tokens=True).items() if t not in special}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"  # fixed value: byte-level splitting
        self.encoder = tiktoken.Encoding("file", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        for text in ("A text: it's 12 words,\nor so.  \t(naïve)", " Übergrößenträger\r\n\n x", "日本 ==> 3.14", "".join(map(chr, range(33, 600)))):
            if self.encoder.encode_ordinary(text) != tokenizer.encode(text, add_special_tokens=False).ids:
                raise ValueError("not a byte-level vocabulary whose ids are in the order of its merges")

    def encode(self, text: str) -> bytes:
        if any(x in text for x in self.special):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        return np.array(self.encoder.encode_ordinary(text), "<u4").tobytes()


class Capacities:
    """A tournament tree over bins that all start with the same capacity."""

    def __init__(self, bins: int, capacity: int):
        self.size = 1
        while self.size < max(1, bins):
            self.size *= 2
        self.tree = [capacity] * (2 * self.size)

    def first_fit(self, need: int) -> int:
        """The first bin with at least ``need`` free; takes it."""
        tree, at = self.tree, 1
        while at < self.size:
            at *= 2
            if tree[at] < need:
                at += 1
        found = at - self.size
        tree[at] -= need
        while at > 1:
            at //= 2
            best = max(tree[2 * at], tree[2 * at + 1])
            if tree[at] == best:
                break
            tree[at] = best
        return found


def first_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each item; ties keep their order."""
    order = np.argsort(-lengths, kind="stable")
    tree, used = Capacities(len(lengths), capacity), [0] * (len(lengths) + 1)
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    for i in order.tolist():
        need = int(lengths[i])
        b = tree.first_fit(need)
        bins[i], offsets[i] = b, used[b]
        used[b] += need
    return bins, offsets


def tokenized(docs: DataFrame, tokenizer: str, length: int = LENGTH) -> DataFrame:
    """(doc_id, place, doc_tokens, crcs): the CRC of each piece of ``length`` ids and of the rest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = Tokens(tokenizer)
        for batch in batches:
            texts, n, crcs = batch.column("text"), [], []
            for text in texts:
                ids = tokens.encode(text.as_py() or "") + END.to_bytes(4, "little")
                view = memoryview(ids)
                n.append(len(ids) // 4)
                crcs.append([zlib.crc32(view[x : x + 4 * length]) for x in range(0, len(ids), 4 * length)])
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("place"), pa.array(n, pa.int64()), pa.array(crcs, pa.list_(pa.int64()))],
                ["doc_id", "place", "doc_tokens", "crcs"],
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.lit("pack"), row_key(docs)).alias("place"), "text")
    return rows.mapInArrow(run, "doc_id long, place long, doc_tokens long, crcs array<long>")


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, tokenizer: str, length: int = LENGTH, group: int = GROUP) -> DataFrame:
    """Pieces of all documents with their place: see PIECES.  Sequence ids are unique over all groups."""
    groups = parts_for(docs.count(), group)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by([("place", "ascending"), ("doc_id", "ascending"), ("doc_tokens", "ascending")])
        n = table.column("doc_tokens").to_numpy()
        crcs = table.column("crcs").combine_chunks()
        crc, per = crcs.flatten().to_numpy(), np.diff(crcs.offsets.to_numpy())
        doc = np.repeat(np.arange(len(n)), per)
        number = np.arange(len(doc)) - np.repeat(np.cumsum(per) - per, per)
        size = np.minimum(length, n[doc] - number * length)
        rest = size < length
        sequence, offset = np.zeros(len(doc), np.int64), np.zeros(len(doc), np.int64)
        bins, offset[rest] = first_fit_decreasing(size[rest], length)
        sequence[rest] = bins
        sequence[~rest] = (bins.max() + 1 if len(bins) else 0) + np.arange((~rest).sum())
        sequence += int(key[0].as_py()) << 32
        out = [table.column("doc_id").combine_chunks().take(pa.array(doc)), number * length, size, crc, n[doc], sequence, offset]
        return pa.table(dict(zip(("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"), map(pa.array, out), strict=True)))

    rows = tokenized(docs, tokenizer, length).withColumn("grp", F.pmod(F.xxhash64("place"), F.lit(groups)))
    return rows.groupBy("grp").applyInArrow(run, PIECES)
