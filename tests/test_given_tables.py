"""Queries that made their data up before: their results are those of a given table."""

import duckdb
import pytest

from sample_upkeep.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.01"
NAMES = [
    "q_paper_total_by_period",
    "q_paper_total",
    "q_paper_online_by_size",
    "q_paper_online_by_period",
    "q_paper_online",
    "q_nomem_plan",
    "q_nomem_early_stop",
    "q_memory_model",
    "q_hybrid_choice",
    "q_gf_cost",
    "q_expected_final",
    "q_cpu_draws",
]


@pytest.mark.parametrize("name", NAMES)
def test_results_follow_the_table(spark, tmp_path, name):
    whole = spark.read.parquet(f"{SF}/orders.parquet")
    whole.where("o_orderkey < 9000").coalesce(1).write.parquet(str(tmp_path / "orders.parquet"))
    found = []
    for folder, files in ((SF, f"{SF}/orders.parquet"), (tmp_path, f"{tmp_path}/orders.parquet/*.parquet")):
        con = duckdb.connect()
        con.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{files}')")
        df = QUERIES[name](spark, str(folder))
        columns = sorted(df.columns)
        cursor = con.execute(ORACLES[name])
        names = [c[0] for c in cursor.description]
        want = sorted(repr(tuple(r[names.index(c)] for c in columns)) for r in cursor.fetchall())
        found.append(sorted(repr(tuple(r[c] for c in columns)) for r in df.collect()))
        assert sorted(names) == columns and found[-1] == want
    assert found[0] != found[1]
