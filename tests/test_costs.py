"""Costs: published constants, closed forms and the orderings that the experiments report."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sample_upkeep.plans import cost, geomfile, workloads


def test_device():
    assert (cost.DISK.seq, cost.DISK.rand_read, cost.DISK.rand_write) == (0.094, 8.45, 5.5) and cost.ELEMENTS == 128


def test_published_setting_derived_numbers():
    s = geomfile.Setting(1_000_000, 1_000_000, 100_000_000)
    assert geomfile.total_candidates(s) == pytest.approx(4_615_121, rel=1e-6)
    assert geomfile.total_candidates(s) * 5.5 / 1000 == pytest.approx(25_383, rel=1e-4)
    found = {(p, m): x for p, m, x in geomfile.compare(s, [1.0, 2.0, 3.0, 4.0, 8.0, 10.0])}
    # small buffers lose to both logs; larger ones pass the full log first, then the candidate log
    assert found[1.0, "file_read_write"] > found[1.0, "full"] > found[1.0, "candidate"]
    assert found[4.0, "full"] > found[4.0, "file_read_write"] > found[4.0, "candidate"]
    assert found[10.0, "file_read_write"] < found[10.0, "candidate"] < found[10.0, "full"]
    assert found[2.0, "file_read_write"] > found[2.0, "file_write"]


def test_flushes_follow_the_expectation():
    assert geomfile.flush_points([1, 1, 2, 3, 3, 2, 1], 2) == [3, 6]
    rng = np.random.default_rng(1)
    points = geomfile.flush_points(rng.integers(0, 10_000, 60_000).tolist(), 500)
    assert np.diff(points).mean() == pytest.approx(geomfile.per_flush(10_000, 500), rel=0.02)


def test_online_orderings(spark):
    n, m = 60_000, 600
    got = workloads.online_over_time(spark, m, m, n, 7).toPandas().pivot(index="checkpoint", columns="method", values="ms")
    last = got.iloc[-1]
    assert last["cand_log"] < last["full_log"] < last["immediate"] and last["immediate"] > 100 * last["cand_log"]
    assert (got["cand_log"] <= got["full_log"]).all()  # the full log bounds the candidate log
    sizes = workloads.online_costs(workloads.online_counts(spark, [(s, s, 6000, n) for s in (60, 600, 6000)], n, 7), restarts=False).toPandas().pivot(index="setting", columns="method", values="ms")
    assert sizes["full_log"].nunique() == 1 and sizes["cand_log"].is_monotonic_increasing and sizes["immediate"].is_monotonic_increasing
    periods = workloads.online_costs(workloads.online_counts(spark, [(p, m, m, p) for p in (100, 1000, 10_000)], n, 7)).toPandas().pivot(index="setting", columns="method", values="ms")
    assert periods["immediate"].nunique() == 1 and periods["cand_log"].is_monotonic_decreasing and periods["full_log"].is_monotonic_decreasing
    assert (periods["cand_log"] < periods["full_log"]).all()


def test_total_orderings(spark):
    n = 30_000
    costs = workloads.total_costs(spark, [(s, s, 3000, 3000) for s in (300, 600, 1200, 2400)], n, 7).toPandas().pivot(index="setting", columns="strategy", values="total_ms")
    assert (costs["candidate"] <= costs["full"]).all() and (costs["full"] < costs["immediate"]).all()
    assert (costs["candidate"] < costs["naive_candidate"]).all() and (costs["full"] < costs["naive_full"]).all()
    assert costs["candidate"].is_monotonic_increasing


def test_counts_and_switches(spark):
    traffic = spark.createDataFrame([(1, 1000, 300, 250, 3, 8, 5)], "epoch int, n long, c long, survivors long, cand_blocks long, full_blocks long, slot_blocks long")
    got = {r.method: r for r in cost.io_counts(traffic, ("epoch",)).collect()}
    assert got["immediate"].rand_write == 300 and got["full_log"].seq_write == 8 and got["cand_log"].seq_write == 3 and got["cand_log"].rand_write == 1
    assert got["naive_cand"].seq_read == 3 and got["planned_full"].seq_read == 8 and got["planned_cand"].seq_write == 5 and got["array_unsorted"].rand_read == 250
    more = {r.method: r for r in cost.io_counts(traffic, ("epoch",), rmw=True, imm_read=True).collect()}
    assert more["immediate"].rand_read == 300 and more["planned_cand"].seq_read == 8 and more["naive_full"].rand_read == 300
    assert cost.phase_costs(cost.io_counts(traffic, ("epoch",))).count() == 8 + 8 + 1
    fast = cost.speedup(cost.strategy_costs(cost.io_counts(traffic, ("epoch",)), ("epoch",)), "epoch").toPandas().set_index("strategy")["times"]
    assert fast["candidate"] == 1 and fast["immediate"] > 50


def test_models(spark):
    counts = spark.createDataFrame([(100_000,), (2_500_000,)], "n_cand long")
    memory = {(r.n_cand, r.method): r.bytes for r in cost.memory_model(counts, 1_000_000).collect()}
    assert memory[100_000, "array"] == memory[2_500_000, "array"] == 4e6 and memory[100_000, "stack"] < memory[2_500_000, "stack"] <= 4e6
    assert memory[100_000, "geometric_file"] / 32e6 == pytest.approx(0.095, abs=0.01)
    draws = {(r.n_cand, r.method): r.draws for r in cost.cpu_model(counts, 1_000_000).collect()}
    assert draws[100_000, "stack"] < draws[100_000, "array"] < draws[100_000, "nomem"] < draws[2_500_000, "array"]
    p = counts.select(cost.survival_probability(F.lit(5), F.lit(11), F.lit(11)), cost.expected_blocks(F.lit(1280.0), F.lit(10**6))).first()
    assert p[0] == 1 and p[1] == pytest.approx(10)
