"""Mining, clustering, layouts and skipping: worked examples and invariants."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from blockskip.functions import predicates as P
from blockskip.functions import vectors as V
from blockskip.operators import baselines, cluster, metrics, mining
from blockskip.operators import layout as L
from blockskip.plans import scan, skipping, sqlfilters
from blockskip.sources import tables, workload

FEATURES = ["l_quantity < 10", "l_returnflag = 'R'", "o_orderpriority = '1-URGENT' AND l_discount >= 0.05"]
QUERIES = ["l_quantity < 5", "l_returnflag = 'R' AND l_quantity < 3", "l_discount = 0.07 AND o_orderpriority = '1-URGENT'", "l_shipdate < '1996-01-01'", "l_quantity > 60", "true"]


@pytest.fixture(scope="module")
def denorm(spark, sf_tiny):
    return tables.denormalized(spark, sf_tiny).persist()


@pytest.fixture(scope="module")
def layout(spark, denorm, tmp_path_factory):
    fs = [mining.Feature(sqlfilters.condition(spark, f), 1) for f in FEATURES]
    return L.load(denorm, fs, str(tmp_path_factory.mktemp("layout")), 30)


def test_six_vectors():
    vs = [V.parse(s) for s in ("010", "001", "000", "110", "011", "100")]
    for weights, how, best in (([1, 1, 1], "one", 8), ([1, 1, 1], "rows", 8), ([60, 20, 10], "rows", 300)):
        got = cluster.agglomerate(vs, [1] * 6, weights, 2, how)
        assert cluster.objective([int(np.bitwise_or.reduce(b)) for b in got], [len(b) for b in got], weights) == best
        assert cluster.exhaustive(vs, [1] * 6, weights, 3, 2)[0] == best
    printed = {frozenset(map(V.parse, p)) for p in (("010", "110"), ("001", "011"), ("000", "100"))}
    assert {frozenset(b) for b in cluster.agglomerate(vs, [1] * 6, [1, 1, 1], 2, "one")} == printed


def test_greedy_invariants():
    r = random.Random(3)
    for _ in range(30):
        n = r.randrange(1, 9)
        vs, cs, w = r.sample(range(32), n), [r.randrange(1, 9) for _ in range(n)], [r.random() for _ in range(5)]
        for leftover in ("keep", "absorb"):
            got = cluster.agglomerate(vs, cs, w, 6, leftover=leftover)
            assert sorted(v for b in got for v in b) == sorted(vs)
            sizes = [sum(cs[vs.index(v)] for v in b) for b in got]
            assert sum(s < 6 for s in sizes) <= 1
        got = cluster.agglomerate(vs, cs, w, 6)
        sizes = [sum(cs[vs.index(v)] for v in b) for b in got]
        value = cluster.objective([int(np.bitwise_or.reduce(b)) for b in got], sizes, w)
        assert value <= cluster.exhaustive(vs, cs, w, min_size=6)[0] + 1e-9 or len(got) > 1
    many = r.sample(range(1 << 12), 300)
    got = cluster.agglomerate(many, [1] * 300, [1.0] * 12, 10, max_vectors=50)
    assert sorted(v for b in got for v in b) == sorted(many)


def test_skip_check():
    uv = np.array([V.parse(s) for s in ("110", "011", "100")])
    assert skipping.by_vector(uv, V.parse("001"), 3).tolist() == [True, False, False]


def test_support_and_pruning(spark):
    log = [(i, 1, ((P.compare("x", "<", v),),)) for i, v in enumerate((0, 5, 10))]
    found = {f.sql: f.support for f in mining.candidates(spark, log, 1)}
    assert found == {"((x < 0))": 1, "((x < 5))": 2, "((x < 10))": 3}
    kept = mining.prune_strict(mining.candidates(spark, log, 1))
    assert [f.sql for f in kept] == ["((x < 10))"]


def _log(spark, n, templates):
    return [(q["query_id"], 1 + q["query_id"] % 2, sqlfilters.extract(spark, q["sql"])) for q in workload.generate(9, n, "x") if q["template"] in templates]


def test_bitmap_and_join_mining_agree(spark):
    log = _log(spark, 6, ("q6", "q10", "q14"))
    items = mining.dictionary([c for _, _, c in log])
    pairs = mining.implied_pairs(items)
    assert set(pairs) == {(i, j) for i, x in enumerate(items) for j, y in enumerate(items) if i != j and P.clause_implies(x, y)}
    w = np.array([x[1] for x in log])
    by_bits = {k: int(w[m].sum()) for k, m in mining.mine_bitmaps(mining.bitmaps(log, items, pairs), w, pairs, 3, 3).items()}
    closed = mining.close_queries(mining.item_frame(spark, log, items), pairs)
    by_join = {tuple(r["items"]): r["support"] for r in mining.mine(closed, pairs, 3, 3).collect()}
    assert by_bits == by_join
    for x, s in list(by_bits.items())[:40]:
        assert s == sum(k for _, k, c in log if P.subsumes(tuple(items[i] for i in x), c))


def test_complete_sets_agree_both_ways(spark):
    """Bitmaps and joins choose the same candidates, wide clauses of an OR included, and each is complete: no item can be
    added that all its queries have."""
    log = _log(spark, 3, ("q6", "q14", "q19"))
    a, _ = mining.marked_candidates(spark, log, 3, 3, closed=True)
    b, none = mining.marked_candidates(spark, log, 3, 3, closed=True, cells=0)
    assert none is None and a == b and any(len({x.col for x in c}) > 1 for f in a for c in f.cnf)
    for f in a[:30]:
        assert f.support == sum(w for _, w, c in log if P.subsumes(f.cnf, c))


def test_policies_against_brute_force(spark, denorm):
    log = _log(spark, 4, ("q5", "q6", "q10", "q14"))
    queries, weights = [c for _, _, c in log], [w for _, w, _ in log]
    found, cover = mining.marked_candidates(spark, log, 3, 2, closed=True)
    assert (cover == np.array([[P.subsumes(f.cnf, q) for q in queries] for f in found])).all()
    one, three = (mining.prune_strict(mining.candidates(spark, log, 3, k)) for k in (1, 3))
    assert [f.sql for f in one] == [f.sql for f in three]  # larger sets never stay
    assert not any(P.subsumes(a.cnf, b.cnf) for i, a in enumerate(one) for b in one[i + 1 :])
    kept = mining.prune_closed(found, queries, cover)
    alike = {tuple(P.subsumes(f.cnf, q) for q in queries) for f in found}
    assert len(kept) == len(alike)
    share = mining.selectivities(denorm, found, sample=10**9)
    want = [denorm.where(f.sql).count() / denorm.count() for f in found[:12]]
    assert np.allclose(share[:12], want)
    chosen, best, left = [], np.zeros(len(queries)), list(range(len(found)))
    for _ in range(5):  # greedy by its definition
        gains = [sum(w * max(0, (1 - share[i]) * cover[i, k] - best[k]) for k, w in enumerate(weights)) for i in left]
        i = left.pop(int(np.argmax(gains)))
        chosen.append(found[i].sql)
        best = np.maximum(best, (1 - share[i]) * cover[i])
    assert [f.sql for f in mining.select_benefit(found, queries, weights, share, 5, cover)] == chosen


def test_widened_logs_still_subsume(spark):
    log = _log(spark, 20, ("q6", "q14", "q3"))
    wide = mining.widen(log, 4)
    for (_, _, a), (_, _, b) in zip(log, wide, strict=True):
        assert P.subsumes(b, a)
    assert len(mining.dictionary([c for _, _, c in wide])) < len(mining.dictionary([c for _, _, c in log]))


def test_filters_round_trip(spark, denorm):
    for q in workload.generate(4, 1, "x"):
        cnf = sqlfilters.extract(spark, q["sql"])
        assert denorm.where(q["where"]).count() == denorm.where(P.to_sql(cnf)).count()
    has = lambda text: [a.col for (a,) in sqlfilters.extract(spark, text)]
    assert has("SELECT a, sum(c) FROM t JOIN u ON t.k = u.k WHERE b = 1 GROUP BY a ORDER BY a LIMIT 3") == ["b"]
    assert has("SELECT * FROM (SELECT a, b FROM t WHERE c < 2) x WHERE b = 1") == ["b", "c"]
    # filters above what makes other rows of them are not the relation's
    assert has("SELECT * FROM t LEFT JOIN u ON t.a = u.a WHERE b = 1") == []
    assert has("SELECT * FROM (SELECT *, row_number() OVER (ORDER BY a) rn FROM t) WHERE b = 1") == []
    assert has("SELECT * FROM (SELECT * FROM t ORDER BY a LIMIT 10) WHERE b = 1") == []
    assert has("SELECT * FROM (SELECT a, count(*) AS b FROM t GROUP BY a) WHERE b = 1") == []
    assert has("SELECT * FROM (SELECT a + 1 AS b FROM t WHERE c = 2) WHERE b = 1") == ["c"]


def test_no_false_skips(spark, denorm, layout):
    for how in ({}, {"use_features": False}, {"use_ranges": False}):
        assert metrics.false_skips(spark, layout, denorm, QUERIES, **how) == 0
    qs = [sqlfilters.condition(spark, q) for q in QUERIES]
    both, f, r = (metrics.tuples_scanned(layout, qs, *x) for x in ((True, True), (True, False), (False, True)))
    floor = metrics.selectivity(denorm, qs) * layout.rows
    assert (floor <= both + 1e-6).all() and (both <= np.minimum(f, r)).all() and both[-1] == layout.rows
    assert f[0] < layout.rows


def test_layout_invariants(spark, denorm, layout):
    assert layout.rows == denorm.count()
    assert metrics.block_sizes(layout, 30)["undersized_per_partition"] <= 1
    back = L.all_rows(spark, layout).withColumn("block_id", L.block_id("day"))
    again = V.with_vector(back, FEATURES).groupBy("block_id").agg(F.bit_or("fv").alias("uv")).toPandas().sort_values("block_id")
    assert again["uv"].tolist() == layout.unions()[:, 0].tolist()
    assert "fv" not in spark.read.parquet(layout.data).columns
    files = spark.read.parquet(layout.data).select(F.input_file_name().alias("f"), "day", "block").distinct()
    assert files.count() == len(layout.blocks)  # a block a file


def test_scan_opens_the_kept_blocks_only(spark, denorm, layout):
    """What the executed scan reads is what the catalog says, block for block."""
    for q in QUERIES:
        claimed = int(metrics.tuples_scanned(layout, [sqlfilters.condition(spark, q)])[0])
        assert metrics.rows_read(scan.read(spark, layout, q)) == claimed
    assert metrics.rows_read(scan.read(spark, layout, "l_quantity < 5")) < layout.rows
    resident = scan.memory_resident(spark, layout)
    for q in QUERIES:
        assert scan.read(spark, resident, q).count() == denorm.where(q).count()
    assert metrics.rows_read(scan.read(spark, resident, "l_quantity < 5")) < layout.rows
    scan.release(resident)


def test_heavy_vector_is_cut_without_a_hot_task(spark, denorm):
    """One vector holds nearly all rows of each month: its pieces are of even size, along a column or by hash."""
    fs = [mining.Feature(sqlfilters.condition(spark, "l_quantity < 2 AND l_discount = 0.05 AND l_tax = 0.03"), 1)]
    month = denorm.withColumn("part_key", F.lit("2000-01-01").cast("timestamp_ntz"))
    for order in ("l_shipdate", None):
        got = L.assign(month, fs, L.analyse(month, fs, 200), order)
        n = [r["count"] for r in got.groupBy("block").count().collect()]
        assert sum(n) == month.count() and len(n) >= 29 and max(n) < 320
        plan = got._jdf.queryExecution().executedPlan().toString()
        assert "Window" not in plan
    # many ties: a column of two values still gives even pieces
    got = L.assign(month.withColumn("flag", F.col("l_linenumber") % 2), fs, L.analyse(month, fs, 200), "flag")
    assert max(r["count"] for r in got.groupBy("block").count().collect()) < 330


def test_more_features_than_a_word(spark, denorm, tmp_path):
    """Seventy features, end to end."""
    texts = [f"l_quantity = {i}" for i in range(1, 51)] + [f"p_size = {i}" for i in range(1, 21)]
    fs = [mining.Feature(sqlfilters.condition(spark, t), 1 + i % 3) for i, t in enumerate(texts)]
    some = denorm.where("o_orderdate < '1995-07-01'")
    lay = L.load(some, fs, str(tmp_path), 40)
    opened = L.open_layout(spark, str(tmp_path))
    assert lay.unions().shape == (len(lay.blocks), 2) and (opened.unions() == lay.unions()).all()
    asked = ["l_quantity = 7", "p_size = 20 AND l_quantity = 50", "p_size = 3"]
    assert metrics.false_skips(spark, opened, some, asked) == 0
    n = metrics.tuples_scanned(opened, [sqlfilters.condition(spark, q) for q in asked], use_ranges=False)
    assert (n < opened.rows).all()
    shown = skipping.explain(spark, opened, sqlfilters.condition(spark, asked[1])).first()
    assert len(shown.uv) == len(shown.ored) == 70


def test_reopen_append_reorganise(spark, denorm, tmp_path):
    fs = [mining.Feature(sqlfilters.condition(spark, f), 1) for f in FEATURES]
    cut = F.lit("1999-01-01").cast("timestamp_ntz")
    first = L.load(denorm.where(F.col("part_key") < cut), fs, str(tmp_path), 20)
    ids = set(first.blocks["block_id"])
    # an append that got as far as its files, but not to its commit: readers and the next append do not mind
    late = denorm.where(F.col("part_key") >= cut)
    L.write(L.assign(late, fs, L.analyse(late, fs, 20)), str(tmp_path), 1, fs, batch=1, commit=False)
    assert metrics.false_skips(spark, L.open_layout(spark, str(tmp_path)), denorm.where(F.col("part_key") < cut), QUERIES[:3]) == 0
    L.append(spark, first, late, 20)
    assert first.rows == denorm.count() and metrics.false_skips(spark, first, denorm, QUERIES[:3]) == 0
    opened = L.open_layout(spark, str(tmp_path))
    assert ids <= set(opened.blocks["block_id"]) and opened.rows == denorm.count()
    assert metrics.false_skips(spark, opened, denorm, QUERIES[:3]) == 0
    L.reorganise(spark, opened, fs[:2], 40)
    newest = L.open_layout(spark, str(tmp_path))
    assert newest.version == 2 and len(newest.features) == 2
    assert metrics.false_skips(spark, newest, denorm, QUERIES[:3]) == 0
    assert L.versions(spark, str(tmp_path)).where("current").first().version == 2


def test_nulls_and_degenerate(spark, denorm):
    holed = denorm.withColumn("l_quantity", F.when(F.col("l_linenumber") != 7, F.col("l_quantity")))
    got = V.with_vector(holed, ["l_quantity < 40", "NOT l_quantity < 40", "l_quantity IS NULL"]).where("l_linenumber = 7").select("fv").distinct().collect()
    assert [r.fv for r in got] == [4]
    none = L.describe(baselines.month_blocks(denorm))
    assert skipping.plan(none, ()).all()
    assert cluster.agglomerate([], [], [1.0], 5) == [] and cluster.agglomerate([3], [100], [1.0, 1.0], 5) == [[3]]


def test_range_baseline_and_explain(spark, denorm, layout):
    cuts = {"c_region": list(workload.REGIONS), "l_quantity": baselines.cut_points(denorm, "l_quantity", 3)}
    lay = L.describe(baselines.range_blocks(denorm, cuts))
    q = sqlfilters.condition(spark, "c_region = 'ASIA' AND l_quantity < 5")
    assert 0 < metrics.tuples_scanned(lay, [q])[0] < lay.rows
    rows = skipping.explain(spark, layout, sqlfilters.condition(spark, "l_quantity < 5")).collect()
    assert len(rows) == len(layout.blocks) and any(not r.kept_by_features for r in rows)
    assert baselines.frequent_columns([q], 1) == ["c_region"]


def test_sql_through_the_scan(spark, denorm, layout):
    text = "SELECT l_returnflag, count(*) AS n FROM denorm WHERE l_quantity < 5 GROUP BY l_returnflag"
    got = {tuple(r) for r in scan.sql(spark, text, {"denorm": layout}).collect()}
    denorm.createOrReplaceTempView("whole")
    assert got == {tuple(r) for r in spark.sql(text.replace("denorm", "whole")).collect()}
    assert scan.read(spark, layout, "l_quantity > 1000").count() == 0


def test_replayed_batch_replaces_itself(spark, sf_tiny, tmp_path):
    from blockskip.streaming import ingest

    rows = ingest.with_day(tables.table(spark, sf_tiny, "events")).withColumn("block", F.lit(0).cast("long"))
    for _ in range(2):
        got = L.write(rows, str(tmp_path), 0, [], ["ts"], name="raw", organised=False)
    assert got.rows == rows.count() == L.open_layout(spark, str(tmp_path)).rows


def test_days_close_by_watermark_and_late_rows_fold_in(spark, sf_tiny, tmp_path):
    """Days arrive one by one, then a late slice of the second: closed days are organised, late rows stay raw and are
    read there, and folding them in changes no answer."""
    from blockskip.streaming import ingest

    events = tables.table(spark, sf_tiny, "events").where("ts < '2024-01-06'")
    late = events.where("ts >= '2024-01-02' AND ts < '2024-01-03' AND event_id % 3 = 0")
    source, raw, done = (str(tmp_path / x) for x in ("source", "raw", "done"))
    fs = [mining.Feature(sqlfilters.condition(spark, c), 1) for c in ("event_type = 'purchase'", "value < 10")]
    put = lambda df: df.coalesce(1).write.mode("append").parquet(source)
    put(events.where("ts < '2024-01-02'"))

    def run():
        stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(source)
        ingest.ingest(stream, raw, fs, ["ts", "value"], str(tmp_path / "c1")).awaitTermination()
        ingest.organise_as_days_close(stream, raw, done, fs, 5, str(tmp_path / "c2")).awaitTermination()

    run()
    put(events.where("ts >= '2024-01-02' AND ts < '2024-01-03'").exceptAll(late))
    run()
    for a, b in (("03", "04"), ("04", "05"), ("05", "06")):
        put(events.where(f"ts >= '2024-01-{a}' AND ts < '2024-01-{b}'"))
    run()
    put(late)
    run()
    tiers = lambda: (L.open_layout(spark, done), ingest.still_raw(L.open_layout(spark, raw, 0), L.open_layout(spark, done)))
    organised, left = tiers()
    days = set(organised.blocks["part_key"])
    assert "2024-01-02" in days and "2024-01-05" not in days and organised.rows + left.rows == events.count()
    assert (left.blocks["part_key"] == "2024-01-02").any() and not left.blocks["organised"].any()
    for where in ("event_type = 'purchase'", "value < 5", "ts >= '2024-01-02' AND ts < '2024-01-03'"):
        assert ingest.read(spark, raw, done, where).select("event_id").exceptAll(events.where(where).select("event_id")).isEmpty()
        assert ingest.read(spark, raw, done, where).count() == events.where(where).count()
    ingest.fold_late(spark, raw, done, fs, 5)
    again, rest = tiers()
    assert not (rest.blocks["part_key"] == "2024-01-02").any() and again.rows + rest.rows == events.count()
    assert ingest.read(spark, raw, done, "value < 5").count() == events.where("value < 5").count()
    ingest.fold_late(spark, raw, done, fs, 5)
    assert tiers()[0].rows == again.rows


def test_block_source(spark, denorm, layout):
    from blockskip.sources.blocksource import BlockSource

    spark.dataSource.register(BlockSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    df = spark.read.format("blocks").option("path", layout.path).load().where("l_quantity < 5")
    assert df.count() == denorm.where("l_quantity < 5").count()


def test_small_blocks_share_files(spark, denorm, tmp_path, monkeypatch):
    """More blocks than files: the catalog keeps them all, few files are written, and scans lose and invent nothing, after an
    append and a reopening, through the data source, and where the kept blocks are named instead of flagged."""
    from blockskip.sources.blocksource import BlockSource

    monkeypatch.setattr(L, "FILES", 100)
    monkeypatch.setattr(L, "SHARED", 100)
    fs = [mining.Feature(sqlfilters.condition(spark, f), 1) for f in FEATURES]
    cut = F.lit("1999-01-01").cast("timestamp_ntz")
    lay = L.load(denorm.where(F.col("part_key") < cut), fs, str(tmp_path), 10, order_by="l_shipdate")
    L.append(spark, lay, denorm.where(F.col("part_key") >= cut), 10)
    opened = L.open_layout(spark, str(tmp_path))
    files = spark.read.parquet(opened.data).select(F.input_file_name().alias("f")).distinct().count()
    assert len(opened.blocks) > 400 and files < len(opened.blocks) / 2 and opened.rows == denorm.count()
    assert metrics.block_sizes(opened, 10)["undersized_per_partition"] <= 2  # one a month and write
    back = L.all_rows(spark, opened).withColumn("block_id", L.block_id("day"))
    again = V.with_vector(back, FEATURES).groupBy("block_id").agg(F.bit_or("fv").alias("uv")).toPandas().sort_values("block_id")
    assert again["uv"].tolist() == opened.unions()[:, 0].tolist()
    assert metrics.false_skips(spark, opened, denorm, QUERIES) == 0
    got = scan.relation(spark, opened, sqlfilters.condition(spark, QUERIES[0])).count()  # rows of other blocks in an opened file are not let through
    assert got == metrics.tuples_scanned(opened, [sqlfilters.condition(spark, QUERIES[0])])[0] < opened.rows
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(BlockSource)
    assert spark.read.format("blocks").option("path", str(tmp_path)).load().where("l_quantity < 5").count() == denorm.where("l_quantity < 5").count()
    resident = scan.memory_resident(spark, opened)
    assert scan.read(spark, resident, QUERIES[0]).count() == denorm.where(QUERIES[0]).count()
    scan.release(resident)
    monkeypatch.setattr(scan, "LITERAL_BYTES", 1)
    assert metrics.false_skips(spark, L.open_layout(spark, str(tmp_path)), denorm, QUERIES) == 0


def test_planned_measures_need_no_catalog_on_the_driver(spark, denorm, monkeypatch):
    """The executors' sums are those of the collected catalog, and no block is collected for them."""
    fs, qs = [mining.Feature(sqlfilters.condition(spark, f), 1 + i) for i, f in enumerate(FEATURES)], [sqlfilters.condition(spark, q) for q in QUERIES]
    rows = L.assign(denorm, fs, L.analyse(denorm, fs, 20), "l_shipdate").localCheckpoint()
    lay = L.describe(rows, fs)
    want = (len(lay.blocks), metrics.tuples_scanned(lay, qs).mean() / lay.rows, metrics.objective(lay))
    monkeypatch.setattr(L, "describe", None)
    monkeypatch.setattr(type(rows), "toPandas", None)
    assert metrics.planned_measures(rows, fs, qs) == pytest.approx(want)


def test_an_ended_arm_leaves_nothing(spark, sf_tiny):
    """Rows that were kept in memory and files of a finished arm go; the cached arm is filled without an exchange."""
    import os

    from blockskip import queries as Q

    lay = Q.written(spark, sf_tiny, "range")
    resident = Q.memo(("resident", lay.path, Q._app(spark)), lambda: scan.memory_resident(spark, lay))
    cache = resident.__dict__["_cache"]
    assert "Exchange rangepartitioning" not in cache._jdf.queryExecution().logical().toString() + cache._jdf.queryExecution().executedPlan().toString()
    assert cache.storageLevel.useMemory and os.path.exists(lay.path.removeprefix("file:"))
    Q.end_arm(spark, sf_tiny, "range")
    assert not cache.storageLevel.useMemory and not os.path.exists(lay.path.removeprefix("file:"))
    assert Q.written(spark, sf_tiny, "range").path != lay.path
