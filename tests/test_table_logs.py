"""Queries whose log was made up in Python: each reads a given table, and its rows are those of its SQL."""

import duckdb
import pytest

from blockskip import queries as Q

TABLES = {"example_features": "events"} | {n: "orders" for n in ("query_log_signatures", "item_support", "occurrence_support", "op_range_join", "query_vectors", "six_vector_clusters", "joins_dropped")}


def _read(spark) -> int:
    found = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(found.apply(i).totalInputBytes() for i in range(found.size()))


@pytest.mark.parametrize("name", sorted(TABLES))
def test_reads_its_table_and_agrees_with_sql(spark, sf_small, name):
    before = _read(spark)
    df = Q.QUERIES[name](spark, sf_small)
    got = sorted(tuple(r) for r in df.collect())
    assert _read(spark) > before
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {TABLES[name]} AS SELECT * FROM '{sf_small}/{TABLES[name]}.parquet'")
    want = con.execute(Q.SQL[name])
    assert [c[0] for c in want.description] == df.columns
    assert got == sorted(want.fetchall()) and len(got) > 2


@pytest.mark.parametrize("policy", ["strict", "closed"])
def test_policies_tell_the_rows_their_features_mark(spark, sf_tiny, policy):
    before = _read(spark)
    got = Q.QUERIES[f"features_{policy}"](spark, sf_tiny).collect()
    assert _read(spark) > before
    con = duckdb.connect()
    for t in ("nation", "region", "customer", "supplier", "part", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_tiny}/{t}.parquet'")
    for r in got:
        assert r["rows"] == con.execute(f"{Q.D} SELECT count(*) FROM denorm WHERE {r['feature']}").fetchone()[0]
