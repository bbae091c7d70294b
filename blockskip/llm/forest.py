"""Near-duplicate documents by an LSH forest over MinHash signatures, with links confirmed on full shingle sets.

Each distinct shingle set is a node.  A tree is a global sort of all nodes by a stretch of the signature
that begins at its own place; neighbours in the sort whose common prefix reaches ``DEPTH`` values are
candidates.  Candidates that hang together form a region.  A region of up to ``REGION`` nodes is judged
whole, all pairs, in one task.  In a larger region the prefix gets longer: some of its trees are descended, group by
group, to the least depth in ``DEEPER`` at which a group has no more than ``REGION`` nodes, and those groups are judged
whole.  That joins what is dense.  Pairs between the components so found are then left to an exact join: shingles are
ordered by an estimate of how many nodes of large regions have them, rarest first, and two sets that link must share
a shingle among the first few of both (how many follows from the sizes and the similarity, for any order).  Only such
pairs are held against each other, so a loose region costs about what its rare shingles cost, not its square.

Nodes are named by 64-bit hashes of their sets: two different sets have the same name with a chance of
2 to the -64 a pair.  Links are decided on the sets of 64-bit shingle hashes, not on signatures.

Edge cases: null or empty texts and texts without words have no shingles and link with nothing; a text
with fewer words than a shingle has its whole sequence as its one shingle; rows with equal sets share a
node however many they are; repeated rows share their fate; a row with a null doc_id links with nothing
visible: its component is null and it is kept; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk
from .common import durable, parts_for
from .graph import components

TREES, DEPTH = 32, 4
VALUES = TREES * DEPTH
#: Nodes of a region that one task judges whole, and how many such nodes' texts one task gets of small regions.
REGION, TOGETHER = 2048, 1024
#: Trees in which a large region is descended, and the prefix lengths tried there.
DESCENDED, DEEPER = (3, 13, 23), (6, 8, 12, 20)
#: Counters of the estimate by which shingles are ordered; the order decides cost, never a result.
COUNTERS = 1 << 18
_A = (tk.mix(np.arange(1, VALUES + 1, dtype=np.uint64)) | np.uint64(1)).astype(np.uint32)
_B = (tk.mix(np.arange(1001, VALUES + 1001, dtype=np.uint64)) | np.uint64(1)).astype(np.uint32)


def shingle_sets(text: pa.Array, width: int) -> Iterator[np.ndarray]:
    """For each row, its distinct shingle hashes in ascending order."""
    buf, offs = tk.raw(text)
    for i, j in tk.slices(offs):
        part, o = tk.LOWER[buf[offs[i] : offs[j]]], offs[i : j + 1] - offs[i]
        s, e, first = tk.words(part, o)
        h = tk.word_hashes(part, s, e)
        runs = tk.run_hashes(h, width)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
            if b - a >= width:
                yield np.unique(runs[a : b - width + 1])
            elif b > a:
                yield tk.run_hashes(h[a:b], b - a)
            else:
                yield runs[:0]


def signature(shingles: np.ndarray) -> np.ndarray:
    """VALUES minima of the set under as many hash functions."""
    out = np.full(VALUES, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(shingles), 2048):
        x = shingles[at : at + 2048]
        low, high = x.astype(np.uint32)[:, None], (x >> np.uint64(32)).astype(np.uint32)[:, None]
        v = low * _A
        v += high * _B
        v ^= v >> np.uint32(15)
        v *= np.uint32(0x2C1B3C6D)
        np.minimum(out, v.min(axis=0), out=out)
    return out


def name(shingles: np.ndarray) -> int:
    """The node of a set: a 64-bit hash of its members."""
    if not len(shingles):
        return 0
    return int(tk.mix(np.array([np.add.reduce(tk.mix(shingles)) + np.uint64(len(shingles))], np.uint64)).view(np.int64)[0])


def nodes_of(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n_shingles, node, signature) per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size, node, sig = [], [], []
            for x in shingle_sets(batch.column("text"), width):
                size.append(len(x))
                node.append(name(x))
                sig.append(signature(x).tobytes() if len(x) else b"")
            cols = [batch.column("doc_id"), pa.array(size, pa.int64()), pa.array(node, pa.int64()), pa.array(sig, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_shingles", "node", "signature"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(run, "doc_id long, n_shingles long, node long, signature binary")


def _orders(sig: np.ndarray, tree: int) -> tuple[np.ndarray, np.ndarray]:
    """Of many signatures: the hash of the first DEPTH values of a tree, and the order of the next four."""
    at = tree * DEPTH
    key = tk.run_hashes(sig[:, at : at + DEPTH].astype(np.uint64).ravel(), DEPTH)[::DEPTH]
    deep = np.zeros(len(sig), np.uint64)
    for k in range(4):
        deep = deep << np.uint64(16) | (sig[:, (at + DEPTH + k) % VALUES] >> np.uint32(16)).astype(np.uint64)
    return key.view(np.int64), deep.view(np.int64)


def forest(nodes: DataFrame) -> DataFrame:
    """(tree, key, deep, node): each node's place in each tree."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sig = np.frombuffer(b"".join(batch.column("signature").to_pylist()), np.uint32).reshape(-1, VALUES)
            for t in range(TREES):
                key, deep = _orders(sig, t)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(sig), t, np.int32)), pa.array(key), pa.array(deep), batch.column("node")], ["tree", "key", "deep", "node"])

    return nodes.select("node", "signature").mapInArrow(run, "tree int, key long, deep long, node long")


def neighbours(trees: DataFrame, parts: int) -> DataFrame:
    """Edges (a, b), a < b, between nodes that stand next to each other in a tree and share DEPTH values there.

    The trees are range-sorted over all tasks, so a common prefix of many nodes is dealt over several; what
    stands at the two ends of each task's stretch is compared afterwards."""
    placed = trees.repartitionByRange(parts, "tree", "key", "deep", "node").sortWithinPartitions("tree", "key", "deep", "node")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["inner", "a", "b", "tree", "key", "deep"]
        last, first = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            if first is None:
                first = batch.slice(0, 1)
            table = pa.Table.from_batches([batch] if last is None else [last, batch])
            t, k, n = (table.column(c).to_numpy() for c in ("tree", "key", "node"))
            at = np.flatnonzero((t[1:] == t[:-1]) & (k[1:] == k[:-1]) & (n[1:] != n[:-1]))
            a, b = np.minimum(n[at], n[at + 1]), np.maximum(n[at], n[at + 1])
            nothing = pa.nulls(len(at), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(at), bool)), pa.array(a), pa.array(b), pa.nulls(len(at), pa.int32()), nothing, nothing], names)
            last = batch.slice(batch.num_rows - 1, 1)
        for end in (first, last):
            if end is not None:
                yield pa.RecordBatch.from_arrays([pa.array([False]), end.column("node"), pa.nulls(1, pa.int64()), end.column("tree"), end.column("key"), end.column("deep")], names)

    found = durable(placed.mapInArrow(run, "inner boolean, a long, b long, tree int, key long, deep long"))
    ends = found.where("not inner").collect()  # two rows of each task
    ends.sort(key=lambda r: (r.tree, r.key, r.deep, r.a))
    across = [(min(x.a, y.a), max(x.a, y.a)) for x, y in zip(ends, ends[1:], strict=False) if (x.tree, x.key) == (y.tree, y.key) and x.a != y.a]
    edges = found.where("inner").select("a", "b")
    if across:
        edges = edges.union(found.sparkSession.createDataFrame(across, "a long, b long"))
    return edges.distinct()


def overlaps(sets: list[np.ndarray], rows: int | None = None) -> np.ndarray:
    """Sizes of the intersections of the first ``rows`` sets (all by default) with all sets.

    Shingles of many sets are counted by matrix products, a bounded number of columns at a time; shingles
    of few sets by adding to the pairs that hold them."""
    m = len(sets)
    rows = m if rows is None else rows
    if m == 2 and rows == 2:
        both = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
        return np.array([[len(sets[0]), both], [both, len(sets[1])]])
    out = np.zeros((rows, m), np.float32)
    owner = np.repeat(np.arange(m), [len(s) for s in sets])
    flat = np.concatenate(sets) if m else np.zeros(0, np.uint64)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    start = np.flatnonzero(np.r_[True, flat[1:] != flat[:-1]]) if len(flat) else np.zeros(0, np.int64)
    count = np.diff(np.r_[start, len(flat)])
    many = count > max(8, m // 8)
    heavy, light = np.flatnonzero(many), np.flatnonzero(~many & (count > 1))
    for at in range(0, len(heavy), 1024):
        some = heavy[at : at + 1024]
        x = np.zeros((m, len(some)), np.float32)
        x[owner[np.repeat(start[some], count[some]) + _within(count[some])], np.repeat(np.arange(len(some)), count[some])] = 1
        out += x[:rows] @ x.T
    size = count[light].astype(np.int64) ** 2
    at = 0
    while at < len(light):
        end = max(at + 1, int(np.searchsorted(np.cumsum(size[at:]), 4_000_000, side="right")) + at)
        some = light[at:end]
        c, s = count[some], start[some]
        left = np.repeat(np.repeat(s, c) + _within(c), np.repeat(c, c))
        right = np.repeat(s, c * c) + _within(np.repeat(c, c))
        a, b = owner[left], owner[right]
        if rows < m:
            a, b = a[a < rows], b[a < rows]
        out += np.bincount(a * m + b, minlength=rows * m).reshape(rows, m)
        at = end
    if rows == m:
        out[np.arange(m), np.arange(m)] = [len(s) for s in sets]
    return out.astype(np.int64)


def _within(count: np.ndarray) -> np.ndarray:
    return np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)


def linked(sets: list[np.ndarray], similarity: int, rows: int | None = None) -> np.ndarray:
    """Which of the first ``rows`` sets link with which sets: 100 * intersection >= similarity * union."""
    both = overlaps(sets, rows)
    n = np.array([len(s) for s in sets])
    return 100 * both >= similarity * (n[: len(both), None] + n[None, :] - both)


def labels(link: np.ndarray) -> np.ndarray:
    """Component of each item of a symmetric boolean matrix: the smallest item's place."""
    m = len(link)
    out = np.full(m, -1)
    for i in range(m):
        if out[i] < 0:
            front = np.zeros(m, bool)
            front[i] = True
            while front.any():
                out[front] = i
                front = link[front].any(axis=0) & (out < 0)
    return out


def _read(table: pa.Table, width: int) -> tuple[list[int], list[int], list[np.ndarray]]:
    """Region, node and set of each distinct node of each region of a task's rows, whose text has that node's name."""
    region, node = table.column("region").to_pylist(), table.column("node").to_pylist()
    out: dict[tuple[int, int], np.ndarray] = {}
    for r, n, s in zip(region, node, shingle_sets(table.column("text"), width), strict=True):
        if (r, n) not in out and name(s) == n:
            out[r, n] = s
    order = sorted(out)
    return [r for r, _ in order], [n for _, n in order], [out[x] for x in order]


def _edges(a: list[int], b: list[int]) -> pa.Table:
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})


def judged(rows: DataFrame, width: int, similarity: int) -> DataFrame:
    """Confirmed links as stars (a, b): rows are (task, region, node, text); a task's regions are judged whole."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        region, node, sets = _read(table, width)
        a, b = [], []
        cut = np.flatnonzero(np.r_[True, np.diff(np.array(region, np.int64)) != 0, True]) if region else np.zeros(1, int)
        for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            if j - i > 1:
                got = labels(linked(sets[i:j], similarity))
                far = np.flatnonzero(got != np.arange(j - i))
                a += [node[i + x] for x in far]
                b += [node[i + got[x]] for x in far]
        return _edges(a, b)

    return rows.groupBy("task").applyInArrow(run, "a long, b long")


def _descended(nodes: DataFrame) -> DataFrame:
    """(node, grp): groups of nodes of large regions, from (node, region, signature), each in its tree at its own depth.

    A group that is still too large at the greatest depth is dealt into parts by a hash."""
    keys = [f"k{d}" for d in DEEPER]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sig = np.frombuffer(b"".join(batch.column("signature").to_pylist()), np.uint32).reshape(-1, VALUES).astype(np.uint64)
            for t in DESCENDED:
                cols = [np.ascontiguousarray(sig[:, (t * DEPTH + np.arange(d)) % VALUES]) for d in DEEPER]
                found = [pa.array(tk.run_hashes(c.ravel(), d)[::d].view(np.int64)) for c, d in zip(cols, DEEPER, strict=True)]
                tree = pa.array(np.full(len(sig), t, np.int32))
                yield pa.RecordBatch.from_arrays([batch.column("node"), batch.column("region"), tree, *found], ["node", "region", "tree", *keys])

    rows = durable(nodes.select("node", "region", "signature").mapInArrow(run, "node long, region long, tree int, " + ", ".join(f"{k} long" for k in keys)))
    left, out = rows, None
    for i, k in enumerate(keys):
        sizes = left.groupBy("region", "tree", k).agg(F.count("*").alias("n"))
        placed = left.join(sizes, ["region", "tree", k])
        last = i + 1 == len(keys)
        part = F.pmod(F.xxhash64("node"), (F.col("n") / REGION + 1).cast("int")) if last else F.lit(0)
        done = (placed if last else placed.where(F.col("n") <= REGION)).select("node", F.xxhash64("region", "tree", F.lit(i), k, part).alias("grp"))
        out = done if out is None else out.union(done)
        left = placed.where(F.col("n") > REGION).drop("n")
    return out


def _slots(shingles: np.ndarray) -> np.ndarray:
    return (shingles & np.uint64(COUNTERS - 1)).astype(np.int64)


def _counts(texts: DataFrame, width: int) -> np.ndarray:
    """About how many sets hold each shingle, by a hash of it: COUNTERS numbers, whatever the data's size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(COUNTERS, np.int64)
        for batch in batches:
            for x in shingle_sets(batch.column("text"), width):
                np.add.at(held, _slots(x), 1)
        at = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(held[at])], ["slot", "n"])

    got = texts.select("text").mapInArrow(run, "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(COUNTERS, np.int64)
    out[got.column("slot").to_numpy()] = got.column("n").to_numpy()
    return out


def _rarest(members: DataFrame, counts: np.ndarray, width: int, similarity: int) -> DataFrame:
    """(token, node, root, n, place, indexed): of each set of n shingles, rarest first, those among which a link must
    show: with a set no smaller than itself (indexed), or with any."""
    names = ["token", "node", "root", "n", "place", "indexed"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = []
            for k, x in enumerate(shingle_sets(batch.column("text"), width)):
                n = len(x)
                probe = n - -(-similarity * n // 100) + 1
                index = n - -(-2 * similarity * n // (100 + similarity)) + 1
                order = np.lexsort((x, counts[_slots(x)]))[:probe]
                place = np.arange(len(order))
                parts.append((x[order].view(np.int64), np.full(len(order), k), np.full(len(order), n), place, place < index))
            if parts:
                token, k, n, place, indexed = (np.concatenate(c) for c in zip(*parts, strict=True))
                owner = [batch.column(c).take(pa.array(k)) for c in ("node", "root")]
                yield pa.RecordBatch.from_arrays([pa.array(token), *owner, pa.array(n), pa.array(place), pa.array(indexed)], names)

    return members.select("node", "root", "text").mapInArrow(run, "token long, node long, root long, n long, place long, indexed boolean")


def _across(members: DataFrame, width: int, similarity: int) -> DataFrame:
    """Links between nodes of different roots: members are (node, root, text)."""
    rows = durable(_rarest(members, _counts(members, width), width, similarity))
    names = ["node", "root", "n", "place"]
    x = rows.where("indexed").select("token", *[F.col(c).alias(f"x_{c}") for c in names])
    y = rows.select(F.col("token").alias("y_token"), *[F.col(c).alias(f"y_{c}") for c in names])
    larger = (F.col("y_n") > F.col("x_n")) | ((F.col("y_n") == F.col("x_n")) & (F.col("y_node") > F.col("x_node")))
    near = 100 * F.col("x_n") >= similarity * F.col("y_n")
    enough = (100 + similarity) * F.least(F.col("x_n") - F.col("x_place"), F.col("y_n") - F.col("y_place")) >= similarity * (F.col("x_n") + F.col("y_n"))
    pairs = x.join(y, (F.col("token") == F.col("y_token")) & (F.col("x_root") != F.col("y_root")) & larger & near & enough)
    pairs = durable(pairs.select(F.col("x_node").alias("a"), F.col("y_node").alias("b")).distinct())
    one = members.select(F.col("node").alias("a"), F.col("text").alias("text_a"))
    two = members.select(F.col("node").alias("b"), F.col("text").alias("text_b"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hold = []
            for p, q in zip(*(shingle_sets(batch.column(c), width) for c in ("text_a", "text_b")), strict=True):
                both = len(np.intersect1d(p, q, assume_unique=True))
                hold.append(100 * both >= similarity * (len(p) + len(q) - both))
            yield batch.select(["a", "b"]).filter(pa.array(hold, pa.bool_()))

    return pairs.join(one, "a").join(two, "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _large(members: DataFrame, signatures: DataFrame, width: int, similarity: int) -> DataFrame:
    """Confirmed links of regions beyond REGION nodes: members are (region, size, node, text)."""
    groups = durable(_descended(members.select("node", "region").join(signatures, "node")))
    rows = groups.join(members.select("node", "text"), "node")
    tasks = parts_for(groups.count(), TOGETHER)
    edges = durable(judged(rows.select(F.pmod("grp", F.lit(tasks)).alias("task"), F.col("grp").alias("region"), "node", "text"), width, similarity))
    found = members.select("node", "text")
    if edges.isEmpty():
        found = found.withColumn("root", F.col("node"))
    else:
        found = found.join(components(edges), "node", "left").select("node", "text", F.coalesce("root", "node").alias("root"))
    return edges.union(_across(durable(found), width, similarity))


def near_duplicates(docs: DataFrame, width: int = 5, similarity: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), a row for each row of docs; ``similarity`` in percent."""
    rows = durable(nodes_of(docs, width))
    named = rows.where("n_shingles > 0 and doc_id is not null")
    nodes = durable(named.groupBy("node").agg(F.min("doc_id").alias("least"), F.first("signature").alias("signature")))
    trees = forest(nodes)
    edges = durable(neighbours(trees, parts_for(nodes.count() * TREES, 200_000, 8)))
    own = nodes.select("node", "least")
    if not edges.isEmpty():
        regions = durable(components(edges).select("node", F.col("root").alias("region")))
        sizes = regions.groupBy("region").agg(F.count("*").alias("size"))
        members = regions.join(sizes, "region").join(own, "node")
        texts = docs.select(F.col("doc_id").cast("long").alias("least"), "text")
        members = durable(members.join(texts, "least").select("region", "size", "node", "text"))
        tasks = parts_for(regions.count(), TOGETHER)
        small = members.where(F.col("size") <= REGION).withColumn("task", F.pmod(F.xxhash64("region"), F.lit(tasks)))
        links = judged(small, width, similarity)
        if members.where(F.col("size") > REGION).limit(1).count():
            links = links.union(_large(members.where(F.col("size") > REGION), nodes.select("node", "signature"), width, similarity))
        links = durable(links)
        if not links.isEmpty():
            found = components(links)
            least = own.join(found, "node").groupBy("root").agg(F.min("least").alias("component"))
            found = found.join(least, "root").select("node", "component")
            own = own.join(found, "node", "left").select("node", F.coalesce("component", "least").alias("least"))
    out = rows.select("doc_id", "n_shingles", "node").join(own, "node", "left")
    component = F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.when(F.col("doc_id").isNotNull(), F.col("least")))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))
    )


def survivors(docs: DataFrame, width: int = 5, similarity: int = 80) -> DataFrame:
    """The rows of docs less their near-duplicates: of each component exactly one row stays, that with the smallest
    doc_id (a null one comes last).  Each row is judged under a key of its own, so repeated and null ids count."""
    keyed = durable(docs.withColumn("__row", F.monotonically_increasing_id()))
    found = near_duplicates(keyed.select(F.col("__row").alias("doc_id"), "text"), width, similarity)
    found = found.select(F.col("doc_id").alias("__row"), F.col("component_id").alias("__component"))
    ids = keyed.select("__row", F.col("doc_id").cast("long").alias("__id"))
    placed = durable(found.join(ids, "__row"))
    order = F.struct(F.col("__id").isNull(), "__id", "__row")
    first = placed.groupBy("__component").agg(F.min_by("__row", order).alias("__first"), F.count("*").alias("__n")).where("__n > 1")
    gone = placed.join(first, "__component").where("__row <> __first").select("__row")
    return keyed.join(gone, "__row", "left_anti").select(*docs.columns)
