"""Frequent predicate sets by subsumption, and the features chosen from them.

A query's items are closed over the dictionary: it also has every item that its own items imply.  A set
subsumes exactly the queries whose closure holds it, so plain level-wise counting on closures counts
subsumption.  Implication is decided once per pair of distinct items on the driver (both are bounded by the
log's dictionary); queries meet the result in joins, and levels are joins too.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import predicates as P
from ..storage import durable


@dataclass(frozen=True)
class Feature:
    """A filter with the weight of queries it subsumes."""

    cnf: P.Conjunction
    support: int

    @property
    def sql(self) -> str:
        return P.to_sql(self.cnf)


def items_of(c: P.Conjunction, range_items: str = "both") -> set[P.Clause]:
    """Items of a query: bounds of one column merged, apart, or both."""
    merged = P.merge(c)
    out = set()
    if range_items in ("merged", "both") and merged is not None:
        out |= set(merged)
    if range_items in ("split", "both"):
        out |= set(c)
    return out


def dictionary(queries: list[P.Conjunction], range_items: str = "both") -> list[P.Clause]:
    return sorted({i for q in queries for i in items_of(q, range_items)}, key=repr)


def widen(log: list[tuple[int, int, P.Conjunction]], constants: int) -> list[tuple[int, int, P.Conjunction]]:
    """The log with at most ``constants`` bounds per column and side, for logs whose constants are too many to mine.

    A lower bound moves down and an upper bound up to the next of the column's quantiles, so a widened query passes all
    that the query passes, and what subsumes the widened one subsumes the query.  Other atoms stay."""
    ends: dict[tuple, set] = {}
    for _, _, c in log:
        for a in (a for clause in c for a in clause if a.op == P.RANGE and a.lo != a.hi):
            for side in ("lo", "hi"):
                if getattr(a, side) is not None:
                    ends.setdefault((a.col, a.family, side), set()).add(getattr(a, side))
    grid = {}
    for (col, family, side), found in ends.items():
        xs = sorted(found)
        picks = {round(i * (len(xs) - 1) / max(1, constants - 1)) for i in range(constants)} if len(xs) > constants else range(len(xs))
        picks = {*picks, 0 if side == "lo" else len(xs) - 1}
        grid[col, family, side] = [xs[i] for i in sorted(picks)]

    def wider(a: P.Atom) -> P.Atom:
        if a.op != P.RANGE or a.lo == a.hi:
            return a
        if a.lo is not None:
            to = max(x for x in grid[a.col, a.family, "lo"] if x <= a.lo)
            a = replace(a, lo=to, lo_incl=a.lo_incl or to != a.lo)
        if a.hi is not None:
            to = min(x for x in grid[a.col, a.family, "hi"] if x >= a.hi)
            a = replace(a, hi=to, hi_incl=a.hi_incl or to != a.hi)
        return a

    return [(q, w, P.canonical([tuple(map(wider, clause)) for clause in c])) for q, w, c in log]


def implied_pairs(items: list[P.Clause]) -> list[tuple[int, int]]:
    """(specific, general) for distinct items: every atom of the specific one implies an atom of the general one.

    Atoms are compared once per pair on a column; clauses meet them in matrix products, some rows at a time."""
    atoms = sorted({a for x in items for a in x}, key=repr)
    at, by = {a: i for i, a in enumerate(atoms)}, {}
    for a in atoms:
        by.setdefault(a.col, []).append(a)
    holds = np.zeros((len(items), len(atoms)), np.float32)
    for i, x in enumerate(items):
        holds[i, [at[a] for a in x]] = 1
    implies = np.zeros((len(atoms), len(atoms)), np.float32)
    for group in by.values():
        for a in group:
            for b in group:
                implies[at[a], at[b]] = P.atom_implies(a, b)
    reaches = (implies @ holds.T > 0).astype(np.float32)  # atom implies some atom of the clause
    out, size = [], holds.sum(axis=1)
    for k in range(0, len(items), 1024):
        found = holds[k : k + 1024] @ reaches == size[k : k + 1024, None]
        out += [(int(i) + k, int(j)) for i, j in np.argwhere(found) if i + k != j]
    return out


def item_frame(spark: SparkSession, log: list[tuple[int, int, P.Conjunction]], items: list[P.Clause], range_items: str = "both") -> DataFrame:
    """(query_id, weight, item_id) as queries state them."""
    at = {x: i for i, x in enumerate(items)}
    rows = [(q, w, at[i]) for q, w, c in log for i in sorted(items_of(c, range_items), key=repr) if i in at]
    return spark.createDataFrame(rows, "query_id long, weight long, item_id int")


def close_queries(stated: DataFrame, pairs: list[tuple[int, int]]) -> DataFrame:
    """Adds to each query the items its own imply."""
    implied = stated.sparkSession.createDataFrame(pairs or [(-1, -1)], "item_id int, general int")
    more = stated.join(implied, "item_id").select("query_id", "weight", F.col("general").alias("item_id"))
    return stated.union(more).distinct()


def mine(closed: DataFrame, pairs: list[tuple[int, int]], min_support: int, max_set_size: int = 3) -> DataFrame:
    """(items array<int>, support): sets of items none of which implies another, subsuming queries of enough weight."""
    spark = closed.sparkSession
    chained = spark.createDataFrame([(min(p), max(p)) for p in pairs] or [(-1, -1)], "x int, y int").distinct()
    frequent = closed.groupBy("item_id").agg(F.sum("weight").alias("support")).where(F.col("support") >= min_support)
    closed = closed.join(frequent.select("item_id"), "item_id").persist()
    level = closed.select("query_id", "weight", F.array("item_id").alias("items"))
    found = frequent.select(F.array("item_id").alias("items"), "support")
    for _ in range(1, max_set_size):
        nxt = level.join(closed.select("query_id", F.col("item_id").alias("new")), "query_id").where(F.col("new") > F.element_at("items", -1))
        combos = nxt.select("items", "new", "weight")
        counts = combos.groupBy("items", "new").agg(F.sum("weight").alias("support")).where(F.col("support") >= min_support)
        pairs_of = counts.select("items", "new", F.explode("items").alias("member"))
        hit = pairs_of.join(chained, (pairs_of["member"] == chained["x"]) & (pairs_of["new"] == chained["y"])).select("items", "new").distinct()
        counts = counts.join(hit, ["items", "new"], "left_anti")
        keep = counts.select("items", "new", "support").persist()
        found = found.union(keep.select(F.concat("items", F.array("new")).alias("items"), "support"))
        level = nxt.join(keep.select("items", "new"), ["items", "new"]).select("query_id", "weight", F.concat("items", F.array("new")).alias("items"))
    return found


def closures(marked: DataFrame, closed: DataFrame) -> DataFrame:
    """(gen, support, items): for sets named by ``gen`` with the queries they subsume, the complete set: all items that
    every one of those queries has."""
    support = marked.groupBy("gen").agg(F.sum("weight").alias("support"))
    both = marked.join(closed.select("query_id", "item_id"), "query_id").groupBy("gen", "item_id").agg(F.sum("weight").alias("n"))
    whole = both.join(support, "gen").where("n = support").groupBy("gen", "support").agg(F.array_sort(F.collect_list("item_id")).alias("items"))
    return whole


def mine_closed(closed: DataFrame, min_support: int, max_set_size: int = 3) -> DataFrame:
    """(items array<int>, support): the complete sets of all frequent sets of at most ``max_set_size`` items.  A level is
    two joins on the query and their counts; sets that subsume the same queries are one row."""
    closed = closed.persist()
    frequent = closed.groupBy("item_id").agg(F.sum("weight").alias("support")).where(F.col("support") >= min_support).select("item_id")
    single = closed.join(frequent, "item_id").persist()
    marked = single.select(F.array("item_id").alias("gen"), "query_id", "weight")
    found, known = None, None
    for level in range(max_set_size):
        whole = closures(marked, closed).groupBy("items", "support").agg(F.min("gen").alias("gen"))
        if known is not None:
            whole = whole.join(known, "items", "left_anti")
        whole = durable(whole)
        found = whole.select("items", "support") if found is None else found.union(whole.select("items", "support"))
        known = found.select("items")
        if level + 1 == max_set_size or whole.isEmpty():
            break
        held = marked.join(whole, "gen").select("query_id", "weight", "items")
        more = held.join(single.select("query_id", "item_id"), "query_id").where(~F.array_contains("items", F.col("item_id")))
        more = more.select(F.sort_array(F.concat("items", F.array("item_id"))).alias("gen"), "query_id", "weight").distinct()  # one set, several ways
        enough = more.groupBy("gen").agg(F.sum("weight").alias("n")).where(F.col("n") >= min_support).select("gen")
        marked = durable(more.join(enough, "gen"))
    return found


def occurrence_support(stated: DataFrame) -> DataFrame:
    """The contrast: in how many queries an item is written."""
    return stated.groupBy("item_id").agg(F.sum("weight").alias("support"))


def frequent_by_occurrence(stated: DataFrame, min_share: float) -> DataFrame:
    """Traditional frequent item sets of the stated items."""
    from pyspark.ml.fpm import FPGrowth

    baskets = stated.groupBy("query_id").agg(F.collect_set("item_id").alias("items"))
    return FPGrowth(itemsCol="items", minSupport=min_share).fit(baskets).freqItemsets


ATOMS_AT_ONCE = 100
#: Items times queries up to which query bitmaps are kept on the driver; beyond, levels are Spark joins.
BITMAP_CELLS = 200_000_000


def bitmaps(log: list[tuple[int, int, P.Conjunction]], items: list[P.Clause], pairs: list[tuple[int, int]], range_items: str = "both") -> np.ndarray:
    """Items by queries: which item subsumes which query."""
    at = {x: i for i, x in enumerate(items)}
    up: dict[int, list[int]] = {}
    for i, j in pairs:
        up.setdefault(i, []).append(j)
    out = np.zeros((len(items), len(log)), bool)
    for k, (_, _, c) in enumerate(log):
        for x in items_of(c, range_items):
            i = at[x]
            out[i, k] = True
            out[up.get(i, []), k] = True
    return out


def mine_bitmaps(marks: np.ndarray, weights: np.ndarray, pairs: list[tuple[int, int]], min_support: int, max_set_size: int = 3) -> dict[tuple, np.ndarray]:
    """Sets of items, none of which implies another, and the queries they subsume, level by level: the next level is
    an AND and a weighted count."""
    single = np.flatnonzero(marks @ weights >= min_support)
    related = np.zeros((len(marks), len(marks)), bool)
    for i, j in pairs:
        related[i, j] = related[j, i] = True
    found = {(int(i),): marks[i] for i in single}
    level = dict(found)
    weighted = (marks[single] * weights).astype(np.float32).T
    for _ in range(1, max_set_size):
        nxt: dict[tuple, np.ndarray] = {}
        sets = list(level)
        for at in range(0, len(sets), 2048):
            some = sets[at : at + 2048]
            support = np.array([level[x] for x in some], np.float32) @ weighted
            for r, c in np.argwhere(support >= min_support):
                x, i = some[r], int(single[c])
                if i > x[-1] and not related[i, list(x)].any():
                    nxt[(*x, i)] = level[x] & marks[i]
        found |= nxt
        level = nxt
    return found


def mine_closed_bitmaps(marks: np.ndarray, weights: np.ndarray, min_support: int, max_set_size: int = 3) -> dict[tuple, np.ndarray]:
    """The complete sets of all frequent sets of at most ``max_set_size`` items, as ``mine_closed`` finds them by joins.

    A set's queries are its name: of sets that subsume the same queries one is looked at."""
    single = np.flatnonzero(marks @ weights >= min_support)
    alike: dict[bytes, int] = {}
    for i in single:
        alike.setdefault(marks[i].tobytes(), int(i))
    single = np.array(sorted(alike.values()), int)
    weighted = (marks[single] * weights).astype(np.float32).T
    level = {marks[i].tobytes(): marks[i] for i in single}
    found = dict(level)
    for _ in range(1, max_set_size):
        nxt: dict[bytes, np.ndarray] = {}
        rows = list(level.values())
        for at in range(0, len(rows), 2048):
            some = np.array(rows[at : at + 2048])
            support = some.astype(np.float32) @ weighted
            for r, c in np.argwhere(support >= min_support):
                mark = some[r] & marks[single[c]]
                key = mark.tobytes()
                if key not in found:
                    found[key] = nxt[key] = mark
        level = nxt
        if not level:
            break
    out, rows = {}, list(found.values())
    missing = (~marks).astype(np.float32).T
    for at in range(0, len(rows), 2048):
        some = np.array(rows[at : at + 2048])
        lacks = some.astype(np.float32) @ missing  # how many of a set's queries each item does not mark
        for mark, row in zip(some, lacks, strict=True):
            out[tuple(np.flatnonzero(row == 0).tolist())] = mark
    return out


def _tight(c: P.Conjunction) -> P.Conjunction:
    """Without clauses that another one implies."""
    merged = P.merge(c)
    if merged is None:
        return c
    return tuple(x for x in merged if not any(y != x and P.clause_implies(y, x) and not (P.clause_implies(x, y) and repr(x) < repr(y)) for y in merged))


def _least(sets, items: list[P.Clause], pairs: list[tuple[int, int]]):
    """Each set of items as a conjunction without the items that others of it imply."""
    up = np.zeros((len(items), len(items)), bool)
    for i, j in pairs:
        up[i, j] = True
    both = up & up.T
    up &= ~(both & np.tri(len(items), dtype=bool).T)  # of two that say the same, the first stays
    for x in sets:
        ids = np.array(x, int)
        yield x, _tight(tuple(items[i] for i in ids[~up[np.ix_(ids, ids)].any(axis=0)]))


def candidates(spark: SparkSession, log: list[tuple[int, int, P.Conjunction]], min_support: int, max_set_size: int = 3, range_items: str = "both",
               closed: bool = False) -> list[Feature]:
    """Frequent predicate sets of a log of (query_id, weight, conjunction), heaviest first."""
    return marked_candidates(spark, log, min_support, max_set_size, range_items, closed)[0]


def marked_candidates(spark: SparkSession, log: list[tuple[int, int, P.Conjunction]], min_support: int, max_set_size: int = 3, range_items: str = "both",
                      closed: bool = False, cells: int = BITMAP_CELLS) -> tuple[list[Feature], np.ndarray | None]:
    """Candidates, and (where bitmaps were used) which queries of the log each subsumes.

    Up to ``cells`` items times queries the log is mined as bitmaps on the driver, beyond by joins; the candidates and
    their supports are the same."""
    marked: dict[P.Conjunction, np.ndarray] = {}
    items = dictionary([c for _, _, c in log], range_items)
    pairs = implied_pairs(items)
    seen: dict[P.Conjunction, int] = {}
    if len(items) * len(log) <= cells:
        marks, weights = bitmaps(log, items, pairs, range_items), np.array([w for _, w, _ in log])
        mined = mine_closed_bitmaps(marks, weights, min_support, max_set_size) if closed else mine_bitmaps(marks, weights, pairs, min_support, max_set_size)
        for x, cnf in _least(mined, items, pairs):
            mark = mined[x]
            seen[cnf] = max(seen.get(cnf, 0), int(weights[mark].sum()))
            marked[cnf] = marked[cnf] | mark if cnf in marked else mark
    else:
        stated = close_queries(item_frame(spark, log, items, range_items), pairs)
        got = (mine_closed(stated, min_support, max_set_size) if closed else mine(stated, pairs, min_support, max_set_size)).collect()  # dictionary-sized
        weight = {tuple(r["items"]): int(r["support"]) for r in got}
        for x, cnf in _least(weight, items, pairs):
            seen[cnf] = max(seen.get(cnf, 0), weight[x])
    found = sorted((Feature(c, s) for c, s in seen.items() if c), key=lambda f: (-f.support, len(f.cnf), f.sql))
    return found, np.array([marked[f.cnf] for f in found]) if marked else None


def covers(features: list[Feature], queries: list[P.Conjunction]) -> np.ndarray:
    """Features by queries: which subsumes which.  Each distinct clause is held against each distinct query once."""
    clauses = {c: i for i, c in enumerate({c for f in features for c in f.cnf})}
    known: dict[P.Conjunction, np.ndarray] = {}
    for q in queries:
        if q not in known:
            known[q] = np.array([P.subsumes((c,), q) for c in clauses], bool)
    if not queries:
        return np.zeros((len(features), 0), bool)
    marks = np.array([known[q] for q in queries]).T.reshape(len(clauses), len(queries))
    return np.array([marks[[clauses[c] for c in f.cnf]].all(axis=0) for f in features], bool).reshape(len(features), len(queries))


def prune_strict(found: list[Feature], m: int | None = None) -> list[Feature]:
    """Heaviest first; a set goes if a kept one subsumes it.

    What is kept are single items: each item of a larger set is frequent itself, subsumes the set, weighs no less, and
    is either kept or subsumed by a kept one.  So candidates of one item give the result of candidates of any size."""
    kept: list[Feature] = []
    for f in found:
        if not any(P.subsumes(k.cnf, f.cnf) for k in kept):
            kept.append(f)
            if m is not None and len(kept) == m:
                break
    return kept


def prune_closed(found: list[Feature], queries: list[P.Conjunction], cover: np.ndarray | None = None) -> list[Feature]:
    """Of sets that subsume the same queries, the most specific: it marks fewest rows."""
    groups: dict[bytes, list[Feature]] = {}
    for f, row in zip(found, covers(found, queries) if cover is None else cover, strict=True):
        groups.setdefault(row.tobytes(), []).append(f)
    out = []
    for fs in groups.values():
        best = fs[0]
        for f in fs[1:]:
            if P.subsumes(best.cnf, f.cnf) and not P.subsumes(f.cnf, best.cnf):
                best = f
        out.append(best)
    return sorted(out, key=lambda f: (-f.support, f.sql))


def selectivities(df: DataFrame, features: list[Feature], sample: int = 20_000, total: int | None = None) -> np.ndarray:
    """Share of rows that pass each filter, in one scan of a sample of about ``sample`` rows: estimates only rank
    features, they never decide a skip."""
    atoms = sorted({a for f in features for c in f.cnf for a in c}, key=repr)
    if not atoms:
        return np.ones(len(features))
    total = df.count() if total is None else total
    used = sorted({a.col for a in atoms if a.col in df.columns})
    some = durable((df if len(used) < len({a.col for a in atoms}) else df.select(*used)).sample(fraction=min(1.0, sample / max(1, total)), seed=7))
    parts = []
    for i in range(0, len(atoms), ATOMS_AT_ONCE):  # one projection of them all would be too large to compile
        got = some.selectExpr(f"array({', '.join(f'coalesce(({a.sql()}), false)' for a in atoms[i : i + ATOMS_AT_ONCE])}) AS t").toPandas()["t"]
        parts.append(np.array(got.tolist(), bool).reshape(len(got), -1))
    at, truth = {a: i for i, a in enumerate(atoms)}, np.concatenate(parts, axis=1)
    clauses = {c: i for i, c in enumerate({c for f in features for c in f.cnf})}
    whole = np.array([truth[:, [at[a] for a in c]].any(axis=1) for c in clauses], np.float32)  # clauses by rows
    member = np.zeros((len(features), len(clauses)), np.float32)
    for k, f in enumerate(features):
        member[k, [clauses[c] for c in f.cnf]] = 1
    if not len(truth):
        return np.ones(len(features))
    return np.concatenate([(m @ whole == m.sum(axis=1)[:, None]).mean(axis=1) for m in np.array_split(member, -(-len(member) // 256))])


def select_benefit(found: list[Feature], queries: list[P.Conjunction], weights: list[int], share: np.ndarray, m: int,
                   cover: np.ndarray | None = None) -> list[Feature]:
    """Greedy by marginal gain: each query counts the rows that its best subsuming feature lets it leave out."""
    cover = covers(found, queries) if cover is None else cover
    value = cover * (1 - share)[:, None]
    best, left, out = np.zeros(len(queries)), list(range(len(found))), []
    w = np.array(weights, float)
    while left and len(out) < m:
        gain = (np.maximum(value[left] - best, 0) * w).sum(axis=1)
        k = int(gain.argmax())
        if gain[k] <= 0:
            break
        i = left.pop(k)
        best = np.maximum(best, value[i])
        out.append(found[i])
    return out


def only_on(f: Feature, column: str) -> bool:
    """A filter on the date partition's own column: partition pruning has it already."""
    return P.columns_of(f.cnf) <= {column}


def select(spark: SparkSession, log: list[tuple[int, int, P.Conjunction]], data: DataFrame | None = None, num_features: int = 15, policy: str = "benefit",
           min_support: int | None = None, max_set_size: int = 3, partition_column: str | None = "o_orderdate", range_items: str = "both",
           constants: int | None = None) -> list[Feature]:
    """The whole workload analysis: mine, drop what partition pruning has, remove redundancy, keep the best.

    ``constants`` widens the log's bounds to so many per column first (``widen``); by default all are mined."""
    log = widen(log, constants) if constants else log
    total = sum(w for _, w, _ in log)
    least = max(1, total // 100) if min_support is None else min_support
    found, cover = marked_candidates(spark, log, least, max_set_size if policy != "strict" else 1, range_items, closed=policy != "strict")
    if partition_column:
        keep = [i for i, f in enumerate(found) if not only_on(f, partition_column)]
        found, cover = [found[i] for i in keep], None if cover is None else cover[keep]
    if policy == "strict":
        return prune_strict(found, num_features)
    queries = [c for _, _, c in log]
    if policy == "closed":
        return prune_closed(found, queries, cover)[:num_features]
    return select_benefit(found, queries, [w for _, w, _ in log], selectivities(data, found), num_features, cover)
