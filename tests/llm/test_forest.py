"""LSH forest against brute force, with small and with large regions."""

import pytest

from blockskip.llm import forest


def brute(rows, width, similarity):
    sets = {}
    for doc, text in rows:
        w = "".join(c.lower() if c.isascii() else c for c in (text or "")).encode().split()
        sets[doc] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    docs = sorted(sets)
    holders = {}
    for d in docs:
        for s in sets[d]:
            holders.setdefault(s, []).append(d)
    for a in docs:
        near = {b for s in sets[a] for b in holders[s] if b > a}
        for b in near:
            both = len(sets[a] & sets[b])
            if 100 * both >= similarity * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), root(d)) for d in docs}


@pytest.mark.parametrize("region", [2048, 16])
def test_matches_brute_force(spark, sf_small, region, monkeypatch):
    monkeypatch.setattr(forest, "REGION", region)
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in forest.near_duplicates(docs, 4).collect()}
    assert got == brute([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()], 4, 80)


def test_loose_and_dense_regions(spark, monkeypatch):
    """One template filled in many ways, just below the similarity, with some texts just above it, and a dense cluster:
    links are those of brute force, and the loose ones are not all held against each other."""
    import random

    monkeypatch.setattr(forest, "REGION", 24)
    r = random.Random(3)
    template = [f"t{i}" for i in range(120)]

    def filled(share):
        n = int(120 * share)
        return " ".join(template[: 120 - n] + [f"x{r.randrange(10**9)}" for _ in range(n)])

    texts = [filled(0.16) for _ in range(150)] + [filled(0.08) for _ in range(30)] + [filled(0.12) for _ in range(60)]
    rows = list(enumerate(texts))
    held = []
    real = forest._across
    monkeypatch.setattr(forest, "_across", lambda *a: held.append(1) or real(*a))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in forest.near_duplicates(docs, 4).collect()}
    assert got == brute(rows, 4, 80) and held


def test_edges(spark):
    rows = [(1, "a b c d e"), (1, "a b c d e"), (2, "A B C D E"), (3, None), (4, ""), (5, "x y"), (6, "X Y"), (None, "a b c d e"), (7, " \n ")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "text", "1 AS node", "2 AS region")
    got = sorted(((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in forest.near_duplicates(docs, 4).collect()), key=str)
    assert got == sorted([(1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False), (3, 0, 3, True), (4, 0, 4, True), (5, 1, 5, True), (6, 1, 5, False), (None, 2, None, True), (7, 0, 7, True)], key=str)
    assert forest.near_duplicates(docs.limit(0), 4).count() == 0


def test_components_both_ways(spark):
    import random

    from blockskip.llm.graph import components, union_find

    r = random.Random(5)
    edges = [(r.randrange(300), r.randrange(300)) for _ in range(160)] + [(i, i + 1) for i in range(400, 440)]
    edges = [(a, b) for a, b in edges if a != b]
    want = union_find([a for a, _ in edges], [b for _, b in edges])
    df = spark.createDataFrame(edges, "a long, b long").repartition(5)
    for whole in (10**6, 0):
        got = {x.node: x.root for x in components(df, whole=whole).collect()}
        assert all(got[n] == root for n, root in want.items()) and set(got) == {x for e in edges for x in e}
