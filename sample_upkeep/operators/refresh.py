"""The refresh phase (R1-R4, P5, P7, P9, P11): naive, immediate and planned refreshes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.blocks import BLOCK, indexed
from ..functions.draws import slot_of
from ..plans.precompute import local, pick_slots, plan_array, survivors, walk_nomem, walk_stack
from .logging_phase import candidate_batch, candidate_log, candidate_positions, full_log
from .seeding import candidates, last_in_slot, seed_reservoir


def overlay(sample: DataFrame, writes: DataFrame, payload: list[str]) -> DataFrame:
    """``sample`` with the written slots replaced; slots without a write keep their row."""
    new = writes.select(F.col("slot"), F.struct("pos", "epoch", *payload).alias("_new"))
    joined = sample.join(new, "slot", "left")
    return joined.select("slot", *[F.when(F.col("_new").isNotNull(), F.col("_new")[c]).otherwise(F.col(c)).alias(c) for c in ("pos", "epoch", *payload)])


def immediate(feed: DataFrame, size: int, seed: int, payload: list[str], algo: str = "xxhash64") -> DataFrame:
    """The sample if each candidate had replaced a row at once: the last of each slot."""
    return last_in_slot(candidates(feed, size, seed, algo), payload)


def refresh_naive_full(sample: DataFrame, feed: DataFrame, size: int, base_rows: int, seed: int, payload: list[str], algo: str = "xxhash64") -> DataFrame:
    """R2: run the reservoir over the full log; later rows overwrite earlier ones."""
    accepted = candidate_log(feed, size, base_rows, seed, algo=algo).select("pos", "slot", "epoch")
    log = full_log(feed, base_rows).drop("epoch").join(accepted, "pos")
    writes = log.groupBy("slot").agg(F.max("pos").alias("pos"), F.max_by("epoch", "pos").alias("epoch"), *[F.max_by(c, "pos").alias(c) for c in payload])
    return overlay(sample, writes, payload)


def refresh_naive_cand(sample: DataFrame, log: DataFrame, payload: list[str]) -> DataFrame:
    """Write each logged candidate to its slot in order."""
    writes = log.groupBy("slot").agg(F.max_by("pos", "g").alias("pos"), F.max_by("epoch", "g").alias("epoch"), *[F.max_by(c, "g").alias(c) for c in payload])
    return overlay(sample, writes, payload)


def overwritten(log: DataFrame) -> DataFrame:
    """Candidates, survivors and wasted writes of each epoch."""
    last = log.groupBy("epoch", "slot").agg(F.count(F.lit(1)).alias("n"))
    return last.groupBy("epoch").agg(F.sum("n").alias("candidates"), F.count(F.lit(1)).alias("survivors")).withColumn("wasted", F.col("candidates") - F.col("survivors"))


def occupancy(cands: DataFrame) -> DataFrame:
    """From which arrival to which each candidate held its slot (null: to this day)."""
    nxt = F.lead("pos").over(Window.partitionBy("slot").orderBy("pos"))
    return cands.withColumn("valid_from", F.col("pos")).withColumn("valid_to", nxt - 1)


def as_of(occupied: DataFrame, pos: int) -> DataFrame:
    """The immediate sample as it was after arrival ``pos``."""
    return occupied.where((F.col("valid_from") <= pos) & (F.col("valid_to").isNull() | (F.col("valid_to") >= pos)))


def planned_writes(log: DataFrame, size: int | Column, seed: int | Column, plan: str = "nomem", algo: str = "xxhash64", block: int = BLOCK, by: tuple[str, ...] = ("epoch",), payload: list[str] | None = None) -> DataFrame:
    """The writes of a planned refresh of each epoch of a candidate log: slot, idx, then the log's
    columns. Numbers are planned first; the log is read for survivors alone."""
    counts = local(log.groupBy(*by).agg(F.count(F.lit(1)).alias("n_cand"), F.min("g").alias("_g1")))
    if plan in ("array", "array_unsorted"):
        slots = plan_array(counts, size, seed, F.col("_g1") - 1, plan == "array", algo, by, block)
    else:
        walk = {"stack": walk_stack, "nomem": walk_nomem}[plan](counts.drop("_g1"), size, seed, algo, by, block)
        chain, final = survivors(walk, by)
        slots = pick_slots(final.withColumnRenamed("n_final", "quota"), size, seed, algo, by, block).join(chain, [*by, "rank"])
    columns = log.columns if payload is None else [*by, "idx", "pos", *payload]
    return slots.select(*by, "idx", F.col("slot").alias("_slot")).join(log.select(*columns).drop("slot"), [*by, "idx"]).withColumnRenamed("_slot", "slot")


def refresh(sample: DataFrame, log: DataFrame, size: int, seed: int, payload: list[str], plan: str = "nomem", algo: str = "xxhash64") -> DataFrame:
    """One planned refresh of ``sample`` (slot, pos, epoch, payload) from its candidate log."""
    return overlay(sample, planned_writes(log, size, seed, plan, algo, payload=payload), payload)


def replayed_log(positions: DataFrame, size: int, seed: int, algo: str = "xxhash64", g0: int = 0, generation: int = 0) -> DataFrame:
    """P5: the candidate log of a full log as numbers alone, by drawing the acceptances of its own
    positions again; ``g0`` candidates came before."""
    return candidate_batch(positions.select("pos"), size, g0, seed, algo, generation).withColumn("epoch", F.lit(1))


def skipped_log(spark: SparkSession, first: int, last: int, size: int, seed: int, algo: str = "xxhash64", g0: int = 0, block: int = 1 << 22) -> DataFrame:
    """P5 by skips: the candidates of positions ``first`` to ``last`` without a test of each row. The
    draws are keyed by block, so a second pass finds the same positions."""
    log = indexed(candidate_positions(spark, first, last, size, seed, block), "pos", "idx").withColumn("g", F.col("idx") + F.lit(g0))
    return log.withColumn("slot", slot_of(F.col("g"), F.lit(size), seed, algo)).withColumn("epoch", F.lit(1))


def refresh_full_log(
    sample: DataFrame, feed: DataFrame, size: int, base_rows: int, seed: int, payload: list[str], plan: str = "nomem", algo: str = "xxhash64",
    g0: int = 0, generation: int = 0, skips_to: int | None = None,
) -> DataFrame:
    """P5: refresh from the full log after ``base_rows``: count its candidates, plan, find the
    survivors' positions (the acceptances are drawn again), and fetch only those rows. With
    ``skips_to``, the last position, candidates are found by skips."""
    log = feed.where(F.col("pos") > base_rows)
    if skips_to is None:
        replayed = replayed_log(log, size, seed, algo, g0, generation)
    else:
        replayed = skipped_log(feed.sparkSession, base_rows + 1, skips_to, size, seed, algo, g0)
    writes = planned_writes(replayed, size, seed, plan, algo)
    rows = full_log(feed, base_rows).select("pos", *payload).join(writes.select("epoch", "slot", "pos"), "pos")
    return overlay(sample, rows, payload)


def history(feed: DataFrame, size: int, base_rows: int, period: int, seed: int, plan: str = "stack", algo: str = "xxhash64", payload: list[str] | None = None) -> DataFrame:
    """The sample after refreshes every ``period`` rows, all epochs in one plan: slot, pos,
    epoch (0: from the base) and payload."""
    payload = payload or []
    base = seed_reservoir(feed.where(F.col("pos") <= base_rows), size, seed, payload, algo).withColumn("epoch", F.lit(0))
    log = candidate_log(feed, size, base_rows, seed, period, algo)
    writes = planned_writes(log, size, seed, plan, algo, payload=payload)
    every = base.select("slot", "pos", "epoch", *payload).unionByName(writes.select("slot", "pos", "epoch", *payload))
    return every.groupBy("slot").agg(F.max_by("pos", "epoch").alias("pos"), F.max("epoch").alias("epoch"), *[F.max_by(c, "epoch").alias(c) for c in payload])
