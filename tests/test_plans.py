"""Parallel plans: equal to each other, whatever the blocks and partitions."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sample_upkeep.functions.blocks import indexed, running_sum, smallest, spread
from sample_upkeep.functions import draws
from sample_upkeep.operators import logging_phase, refresh, seeding
from sample_upkeep.plans import checks, cost, geomfile, precompute
from sample_upkeep.sources import feeds


def rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*columns).collect())


def test_stack_equals_nomem_for_any_block(spark):
    counts = precompute.one_epoch(spark, 700)
    want = rows(precompute.plan_stack(counts, 300, 7), "rank", "idx")
    assert [r for r, _ in want] == list(range(1, len(want) + 1))
    assert [i for _, i in want] == sorted(i for _, i in want) and want[-1][1] == 700
    for plan in (precompute.plan_stack, precompute.plan_nomem):
        assert rows(plan(counts, 300, 7, block=37), "rank", "idx") == want
    assert rows(precompute.plan_nomem(counts, 300, 7, early_stop=True), "rank", "idx") == want


@pytest.mark.parametrize("n,size,survivors", [(0, 5, 0), (1, 5, 1), (9, 1, 1)])
def test_edges(spark, n, size, survivors):
    counts = precompute.one_epoch(spark, n)
    for plan in (precompute.plan_stack, precompute.plan_nomem):
        assert plan(counts, size, 7).count() == survivors
    assert precompute.plan_array(counts, size, 7).count() == survivors


def test_sorted_array_keeps_sets(spark):
    counts = precompute.one_epoch(spark, 150)
    plain = rows(precompute.plan_array(counts, 100, 7, sort=False), "slot", "idx")
    paired = rows(precompute.plan_array(counts, 100, 7, block=16), "slot", "idx")
    assert {s for s, _ in plain} == {s for s, _ in paired} and {i for _, i in plain} == {i for _, i in paired}
    assert [i for _, i in paired] == sorted(i for _, i in paired)


def test_survivor_counts_follow_the_closed_form(spark):
    counts = spark.range(300).select(F.col("id").cast("int").alias("epoch"), F.lit(150).cast("long").alias("n_cand"))
    final = precompute.plan_stack(counts, 100, 7).groupBy("epoch").agg(F.first("n_final").alias("f")).toPandas()["f"]
    assert abs(final.mean() - 100 * (1 - 0.99**150)) < 0.8 and final.max() <= 100
    # displaced slots are uniform
    quota = counts.select("epoch", F.lit(40).cast("long").alias("quota"))
    hits = checks.slot_frequency(precompute.pick_slots(quota, 100, 7)).toPandas()["hits"]
    assert hits.sum() == 300 * 40 and np.abs(hits / 300 - 0.4).max() < 0.12


def test_block_order_helpers(spark):
    df = spark.range(0, 1000, 3).withColumn("v", F.col("id") % 7)
    got = running_sum(indexed(df, "id", "i", block=50), "id", "v", "s", block=64).orderBy("id").toPandas()
    assert got["i"].tolist() == list(range(1, len(got) + 1)) and got["s"].tolist() == got["v"].cumsum().tolist()
    back = running_sum(df, "id", "v", "s", block=64, newest_first=True).orderBy(F.desc("id")).toPandas()
    assert back["s"].tolist() == back["v"].cumsum().tolist()
    assert [r[0] for r in spread(spark.range(1), F.lit(10), "k", first=2, block=3).select("k").collect()] == list(range(2, 10))
    drawn = spark.range(500).select(F.lit(1).alias("g"), "id", (F.col("id") % 50 / 50.0).alias("u"))
    quota = spark.range(1).select(F.lit(1).alias("g"), F.lit(33).alias("quota"))
    kept = smallest(drawn, quota, "u", "id", ("g",), bins=16).toPandas()
    assert sorted(zip(kept.u, kept.id, strict=True)) == sorted((r.u, r.id) for r in drawn.collect())[:33]


def test_immediate_naive_and_array_agree(spark):
    feed = spark.range(1, 4001).withColumnRenamed("id", "pos").withColumn("key", F.col("pos") * 3)
    want = rows(refresh.immediate(feed, 100, 7, ["key"]), "slot", "pos", "key")
    base = seeding.seed_reservoir(feed.where("pos <= 400"), 100, 7, ["key"]).withColumn("epoch", F.lit(0))
    assert rows(refresh.refresh_naive_full(base, feed, 100, 400, 7, ["key"]), "slot", "pos", "key") == want
    for period in (None, 900):
        log = logging_phase.candidate_log(feed, 100, 400, 7, period)
        assert rows(refresh.refresh_naive_cand(base, log, ["key"]), "slot", "pos", "key") == want
    log = logging_phase.candidate_log(feed, 100, 400, 7)
    assert rows(refresh.refresh(base, log, 100, 7, ["key"], "array_unsorted"), "slot", "pos", "key") == want
    planned = rows(refresh.refresh(base, log, 100, 7, ["key"], "nomem"), "slot", "pos", "key")
    assert rows(refresh.refresh_full_log(base, feed, 100, 400, 7, ["key"]), "slot", "pos", "key") == planned
    assert len(planned) == 100 and all(k == 3 * p for _, p, k in planned)
    # partitions and order of the input do not matter
    other = feed.repartition(7, "key").orderBy(F.desc("pos"))
    assert rows(refresh.refresh(base, logging_phase.candidate_log(other, 100, 400, 7), 100, 7, ["key"], "nomem"), "slot", "pos", "key") == planned


def test_log_length_and_skips_follow_expectation(spark):
    feed = spark.range(1, 200_001).withColumnRenamed("id", "pos")
    n = logging_phase.candidate_log(feed, 1000, 2000, 7).count()
    expected = cost.expected_candidates(feed.where("pos > 2000"), 1000).first()[0]
    assert abs(n - expected) < 4 * expected**0.5
    assert logging_phase.ignored(feed, logging_phase.candidate_log(feed, 1000, 2000, 7)).count() == 200_000 - 2000 - n + 2000
    skips = logging_phase.candidate_positions(spark, 2001, 200_000, 1000, 7, block=30_000).toPandas()["pos"]
    assert abs(len(skips) - expected) < 4 * expected**0.5 and skips.is_unique and skips.between(2001, 200_000).all()
    # a refresh from the full log by skips
    base = seeding.seed_reservoir(feed.where("pos <= 2000"), 1000, 7, []).withColumn("epoch", F.lit(0))
    done = refresh.refresh_full_log(base, feed, 1000, 2000, 7, [], skips_to=200_000)
    n, slots, low, high = checks.invariants(done).first()
    assert (n, slots, low, high) == (1000, 1000, 1, 1000) and done.where("epoch = 1").count() > 900


@pytest.mark.parametrize("how", [logging_phase.skip_kernel, logging_phase.skip_by_inversion, logging_phase.skip_by_thinning])
@pytest.mark.parametrize("t,size", [(3, 5), (40, 5), (4, 5), (1000, 50)])
def test_skips_have_one_law(how, t, size):
    rng = np.random.default_rng(5)
    got = np.array([how(t, size, rng) for _ in range(4000)])
    if t + 1 <= size:
        assert (got == 0).all()
        return
    for s in (0, 3, 20):
        missed = np.prod([max(0.0, 1 - size / (t + j)) for j in range(1, s + 2)])
        assert abs((got > s).mean() - missed) < 4 * (missed * (1 - missed) / 4000) ** 0.5 + 1e-3


def test_numbers_are_dealt_to_many_tasks(spark):
    for df in (spread(spark.range(1), F.lit(1_000_000), "k", block=1 << 14), precompute._chain(precompute.one_epoch(spark, 10**6), 900_000, 7, "xxhash64", ("epoch",), 1 << 14)):
        sizes = [r[1] for r in df.groupBy(F.spark_partition_id()).count().collect()]
        assert len(sizes) > 2 and max(sizes) < 0.8 * sum(sizes)
    plan = precompute.walk_stack(precompute.one_epoch(spark, 10**6), 900_000, 7)._jdf.queryExecution().executedPlan().toString()
    # numbers are dealt once, by block; sums and windows stay where they are
    assert plan.count("REPARTITION_BY_NUM") >= 1 and "RoundRobin" not in plan


def test_array_stack_and_nomem_move_as_much(spark):
    """C4: the plans touch the same number of blocks in law."""
    counts = spark.range(200).select(F.col("id").cast("int").alias("epoch"), F.lit(300).cast("long").alias("n_cand"))
    means = []
    for plan in (lambda c: precompute.plan_array(c, 400, 7, F.col("epoch") * 300).select("epoch", "idx"), lambda c: precompute.plan_stack(c, 400, 7), lambda c: precompute.plan_nomem(c, 400, 7)):
        each = plan(counts).groupBy("epoch").agg(F.count("*").alias("n"), F.countDistinct(F.floor((F.col("idx") - 1) / 16)).alias("b"))
        means.append(each.agg(F.avg("n"), F.avg("b")).first())
    for n, b in means[1:]:
        assert abs(n - means[0][0]) < 2.5 and abs(b - means[0][1]) < 0.5


def test_uniform_after_deletes(spark):
    rows = cost.repeat(spark.range(1, 61).withColumnRenamed("id", "pos"), 2000)
    members = checks.members_after_deletes(rows, 10, 30, F.col("pos") % 3 == 0)
    hits = members.groupBy("pos").agg(F.count("*").alias("hits")).toPandas()
    left = [p for p in range(1, 61) if p > 30 or p % 3]
    assert sorted(hits["pos"]) == left
    expected = hits["hits"].sum() / len(left)
    chi = ((hits["hits"] - expected) ** 2 / (expected * (1 - 1 / len(left)))).sum()
    assert chi < len(left) + 4 * (2 * len(left)) ** 0.5
    late = hits[hits["pos"] > 30]["hits"].sum() / 30
    assert abs(late / expected - 1) < 0.05


def test_flushes_of_a_table(spark):
    rng = np.random.default_rng(3)
    slots = rng.integers(1, 60, 900).tolist()
    table = spark.createDataFrame([(i, s) for i, s in enumerate(slots, 1)], "g long, slot long")
    got = geomfile.flush_table(table, [3, 17, 70]).orderBy("buffer", "flush").collect()
    assert [(r.buffer, r.g) for r in got] == [(b, g) for b in (3, 17, 70) for g in geomfile.flush_points(slots, b)]
    geomfile.assert_flush([5, 9], 9)
    with pytest.raises(ValueError):
        geomfile.assert_flush([5, 9], 7)


def test_sparse_keys_have_few_blocks(spark):
    df = spark.range(2000).select((F.col("id") * 4_000_000_000_000 - 10**15).alias("k"))
    got = feeds.by_order(df, ["k"]).orderBy("k").toPandas()
    assert got["pos"].tolist() == list(range(1, 2001))


def test_inclusion_is_uniform(spark):
    members = checks.members_by_seed(cost.repeat(spark.range(1, 201).withColumnRenamed("id", "pos"), 150), 20)
    chi, degrees = checks.inclusion_test(members, 150, 20, 200).first()
    assert abs(chi - degrees) < 5 * (2 * degrees) ** 0.5


def test_occupancy_is_the_immediate_sample(spark):
    feed = spark.range(1, 3001).withColumnRenamed("id", "pos")
    then = refresh.as_of(refresh.occupancy(seeding.candidates(feed, 50, 7)), 1234)
    assert rows(then, "slot", "pos") == rows(refresh.immediate(feed.where("pos <= 1234"), 50, 7, []), "slot", "pos")


def test_plans_stay_in_the_engine(spark):
    """No Python in planning or logging; every window over rows is partitioned by a block."""
    feed = spark.range(1, 100_001).withColumnRenamed("id", "pos")
    for df in (precompute.plan_stack(precompute.one_epoch(spark, 50_000), 40_000, 7), logging_phase.candidate_log(feed, 1000, 2000, 7)):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan
        over_rows = [line for line in plan.splitlines() if "row_number()" in line]
        assert all("_block" in line for line in over_rows)


def test_repeated_rows_are_dealt_to_all_tasks(spark):
    """A small file is read by one task; its rows times the seeds are not left there."""
    rows = cost.repeat(spark.range(1, 1001, 1, 1).withColumnRenamed("id", "pos"), 20)
    sizes = [r[1] for r in rows.groupBy(F.spark_partition_id()).count().collect()]
    assert len(sizes) >= 4 and sum(sizes) == 20_000 and max(sizes) < 0.5 * sum(sizes)


@pytest.mark.parametrize("algo", ["md5", "xxhash64"])
def test_cheap_draws_pass_over_no_accepted_row(spark, algo):
    rows = cost.repeat(spark.range(1, 30_001).withColumnRenamed("id", "pos"), 5)
    draw = (F.col("seed"), "acc", F.lit(1), F.col("pos"))
    near = draws.may_be_below(3, F.col("pos"), *draw, algo=algo)
    taken = draws.uniform(*draw, algo=algo) < 3 / F.col("pos")
    lost, few, both = rows.select(F.count_if(taken & ~near), F.count_if(near), F.count_if(taken & near)).first()
    assert lost == 0 and both > 100 and few < 30 * both
