"""Registered queries against DuckDB. UPKEEP_ALL=1 runs all of them."""

import glob
import os

import duckdb
import pytest

from sample_upkeep.queries import ORACLES, QUERIES, entry

SOME = ["q_cand_log_lineitem", "q_naive_full", "q_array_sorted", "q_nomem_refresh", "q_deletes", "q_cost_online_by_period", "q_gf_cost", "q_est_cube"]
SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM read_parquet('{p}')")
    return con


@pytest.mark.parametrize("name", sorted(ORACLES) if os.environ.get("UPKEEP_ALL") else SOME)
def test_same_rows(spark, con, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    cursor = con.execute(ORACLES[name])
    names = [c[0] for c in cursor.description]
    assert sorted(names) == columns
    want = sorted(repr(tuple(r[names.index(c)] for c in columns)) for r in cursor.fetchall())
    assert sorted(repr(tuple(r[c] for c in columns)) for r in df.collect()) == want


def test_every_query_with_sql_is_registered():
    assert set(ORACLES) <= set(QUERIES)


def test_entry(spark):
    assert entry(spark, "/root/testdata/sf0.001").count() == 50


def test_scan_reads_only_what_it_needs(spark):
    plan = QUERIES["q_doc_sample"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<doc_id:bigint,lang:string,n_chars:bigint>" in plan


@pytest.mark.parametrize("name", ["q_inclusion_counts", "q_seed_reservoir", "q_seed_bottom_k"])
def test_whole_tables_are_sampled(spark, con, name):
    test_same_rows(spark, con, name)
    rows = QUERIES[name](spark, SF).collect()
    if name == "q_inclusion_counts":
        # 50 of all events in each of 200 runs; an expected 1,000 in each tenth of the table
        assert sorted(r.decile for r in rows) == list(range(10)) and sum(r.hits for r in rows) == 200 * 50
        assert all(850 < r.hits < 1150 for r in rows)
    else:
        n = spark.read.parquet(f"{SF}/orders.parquet").count()
        assert len(rows) == 500 and max(r.pos for r in rows) > 0.9 * n > 1000


@pytest.mark.parametrize("name", ["q_cost_total_by_period", "q_cost_online_by_period", "q_cost_total_by_size", "q_cost_online_by_size"])
def test_sweeps_hold_every_point(spark, con, name):
    n = spark.read.parquet(f"{SF}/lineitem.parquet").count()
    want = {10, 100, 1000, 10_000, n} if name.endswith("period") else {1, 5, 10, 50, 100, 200, 500}
    got = QUERIES[name](spark, SF).toPandas()
    assert set(got["setting"]) == want
    if name == "q_cost_total_by_size":
        ms = got.pivot(index="setting", columns="method", values="total_ms")
        # with a really large sample both logs cost about the same
        assert ms.loc[500, "full"] / ms.loc[500, "candidate"] < 1.5
    test_same_rows(spark, con, name)
