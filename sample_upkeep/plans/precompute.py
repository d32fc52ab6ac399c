"""Precomputing a refresh (P1-P8): which candidates survive, and which slots they take.

All plans work on numbers alone; no log or sample row is read. ``counts`` has one row for each
epoch: epoch, n_cand. So one plan serves a single refresh and a whole history.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.blocks import BLOCK, indexed, running_sum, smallest, spread
from ..functions.draws import gap, slot_of, uniform

KEYS = ("epoch",)


def one_epoch(spark: SparkSession, n_cand: int, epoch: int = 1) -> DataFrame:
    return spark.range(1).select(F.lit(epoch).alias("epoch"), F.lit(n_cand).cast("long").alias("n_cand"))


def local(df: DataFrame) -> DataFrame:
    """A table of one row for each epoch, worked out once and held by the driver: what is planned
    from it does not go back to the rows it was counted from."""
    return df.sparkSession.createDataFrame(df.collect(), df.schema)


def _size(size: int | Column) -> Column:
    return size if isinstance(size, Column) else F.lit(size)


def plan_array(counts: DataFrame, size: int | Column, seed: int | Column, g0: int | Column = 0, sort: bool = True, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK) -> DataFrame:
    """Throw the candidates' numbers at slots and keep the last of each: (epoch, slot, idx).

    ``g0``: candidates before the epoch. Sorted, the r-th smallest survivor takes the r-th
    smallest displaced slot; empty slots never move.
    """
    m, before = _size(size), g0 if isinstance(g0, Column) else F.lit(g0)
    kept = [c for c in counts.columns if c not in (*by, "n_cand")]
    thrown = spread(counts, F.col("n_cand") + 1, "idx", first=1, block=block, by=by).withColumn("slot", slot_of(F.col("idx") + before, m, seed, algo))
    last = thrown.groupBy(*by, *kept, "slot").agg(F.max("idx").alias("idx"))
    if not sort:
        return last.select(*by, "slot", "idx")
    by_slot = indexed(last.select(*by, "slot"), "slot", "rank", by, block)
    by_idx = indexed(last.select(*by, "idx"), "idx", "rank", by, block)
    return by_slot.join(by_idx, [*by, "rank"]).select(*by, "slot", "idx")


def _chain(counts: DataFrame, size: int | Column, seed: int | Column, algo: str, by: tuple[str, ...], block: int, limit: Column | None = None) -> DataFrame:
    """k = 0, 1, ... of each epoch with ``step``: how far survivor k lies behind survivor k - 1."""
    m = _size(size)
    upto = F.least(m, F.col("n_cand")) if limit is None else F.least(m, F.col("n_cand"), limit)
    ks = spread(counts, upto, "k", block=block, by=by)
    return ks.withColumn("step", F.when(F.col("k") > 0, gap(F.col("k"), m, seed, F.col("epoch"), algo) + 1).otherwise(F.lit(0)).cast("long"))


def survivors(chain: DataFrame, by: tuple[str, ...] = KEYS) -> tuple[DataFrame, DataFrame]:
    """Survivors with their ascending rank, which follows from k, so nothing is sorted; and their
    number in each epoch (P4)."""
    alive = chain.where(F.col("idx") >= 1)
    final = local(alive.groupBy(*by).agg(F.count(F.lit(1)).alias("n_final")))
    return alive.join(final, list(by)).select(*by, (F.col("n_final") - F.col("k")).alias("rank"), "idx", "n_final"), final


def walk_stack(counts: DataFrame, size: int | Column, seed: int | Column, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK) -> DataFrame:
    """Walk back from the newest candidate by geometric gaps: (epoch, k, idx), below 1 too.

    The walk is a running sum of independent steps, taken block by block.
    """
    walked = running_sum(_chain(counts, size, seed, algo, by, block), "k", "step", "behind", by, block)
    return walked.withColumn("idx", F.col("n_cand") - F.col("behind"))


def plan_stack(counts: DataFrame, size: int | Column, seed: int | Column, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK) -> DataFrame:
    """The survivors of the walk: (epoch, rank, idx, n_final)."""
    return survivors(walk_stack(counts, size, seed, algo, by, block), by)[0]


def walk_nomem(counts: DataFrame, size: int | Column, seed: int | Column, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK, early_stop: bool = False) -> DataFrame:
    """Total the steps, then draw the same steps again and walk forward from the oldest.

    The first pass leaves one number for each block of steps; the second draws again what the
    first has drawn, so no plan is kept anywhere. ``early_stop`` (P3b) draws only as many steps as
    survivors can be expected with six standard deviations to spare; where that is too few, the
    chain is drawn to its end.
    """
    m = _size(size)
    limit = None
    if early_stop:
        mean = expected_final(m, F.col("n_cand"))
        limit = F.ceil(mean + 6 * F.sqrt(mean) + 10).cast("long")
    chain = _chain(counts, size, seed, algo, by, block, limit)
    if early_stop:
        end = F.least(m, F.col("n_cand"))
        reach = chain.groupBy(*by).agg(F.sum("step").alias("_sum"), F.count(F.lit(1)).alias("_n"), F.first("n_cand").alias("_c"), F.first(end).alias("_end"))
        short = reach.where((F.col("_sum") < F.col("_c")) & (F.col("_n") < F.col("_end"))).select(*by)
        whole = _chain(counts.join(short, list(by), "left_semi"), size, seed, algo, by, block)
        chain = chain.join(short, list(by), "left_anti").unionByName(whole)
    total = chain.groupBy(*by).agg(F.sum("step").alias("total"))
    walked = running_sum(chain, "k", "step", "ahead", by, block, newest_first=True).join(total, list(by))
    # the start, then all steps older than this one
    return walked.withColumn("idx", F.col("n_cand") - F.col("total") + F.col("ahead") - F.col("step"))


def plan_nomem(counts: DataFrame, size: int | Column, seed: int | Column, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK, early_stop: bool = False) -> DataFrame:
    """The survivors of the replayed walk: (epoch, rank, idx, n_final)."""
    return survivors(walk_nomem(counts, size, seed, algo, by, block, early_stop), by)[0]


def pick_slots(quota: DataFrame, size: int | Column, seed: int | Column, algo: str = "xxhash64", by: tuple[str, ...] = KEYS, block: int = BLOCK) -> DataFrame:
    """For each epoch the ``quota`` slots of the smallest draws: (epoch, rank, slot), ranked
    by slot. Uniform over all sets of that many slots."""
    slots = spread(quota, _size(size) + 1, "slot", first=1, block=block, by=by)
    drawn = slots.withColumn("u", uniform(seed, "pick", "epoch", "slot", algo=algo)).drop("quota", "_block")
    kept = smallest(drawn, quota.select(*by, "quota"), "u", "slot", by)
    return indexed(kept.select(*by, "slot"), "slot", "rank", by, block)


def split_picks(k: int, block_sizes: list[int], seed: int) -> list[int]:
    """How many of ``k`` picks fall into each block of slots; one number for each block."""
    return np.random.default_rng([seed, k]).multivariate_hypergeometric(block_sizes, k, method="marginals").tolist()


def scan_block(first: int, n: int, k: int, rng: np.random.Generator) -> list[int]:
    """Walk the slots; each is taken with probability (picks left) / (slots left)."""
    taken = []
    for j, u in zip(range(n), rng.random(n), strict=True):
        if u * (n - j) < k:
            taken.append(first + j)
            k -= 1
    return taken


def skip_block(first: int, n: int, k: int, rng: np.random.Generator) -> list[int]:
    """Jump from pick to pick. The number of slots passed over is found by going through its
    distribution until it exceeds one draw."""
    taken, at = [], 0
    while k:
        left, u, s = n - at, rng.random(), 0
        miss = (left - k) / left
        while miss > u:
            s += 1
            miss *= (left - k - s) / (left - s)
        taken.append(first + at + s)
        at += s + 1
        k -= 1
    return taken


def pick_slots_by_walk(spark: SparkSession, k: int, size: int, seed: int, how: str = "scan", block: int = 1 << 16) -> DataFrame:
    """P6a and P6c in parallel: picks are split over blocks of slots, then each block is walked."""
    walk = {"scan": scan_block, "skip": skip_block}[how]
    sizes = [min(block, size - b * block) for b in range(-(-size // block))]
    shares = split_picks(k, sizes, seed)
    rows = spark.createDataFrame([(b, n, s) for b, (n, s) in enumerate(zip(sizes, shares, strict=True))], "b long, n long, s long")

    def run(frames):
        import pandas as pd

        for pdf in frames:
            for b, n, s in pdf.itertuples(index=False):
                yield pd.DataFrame({"slot": walk(int(b) * block + 1, int(n), int(s), np.random.default_rng([seed, int(b)]))}, dtype="int64")

    return indexed(rows.repartition(min(len(sizes), 4096)).mapInPandas(run, "slot long"), "slot", "rank")


def expected_final(size: Column, n_cand: Column) -> Column:
    """M1: the expected number of survivors."""
    return size * (1 - F.pow(1 - 1 / size.cast("double"), n_cand))


def choose_plan(n_cand: int, size: int, cutoff: int = 4000) -> str:
    """The stack plan while few survivors are expected, the replayed plan beyond."""
    final = size * -math.expm1(n_cand * math.log1p(-1 / size)) if size > 1 else float(n_cand > 0)
    return "stack" if final < cutoff else "nomem"


def choice_column(size: Column, n_cand: Column, cutoff: int = 4000) -> Column:
    return F.when(expected_final(size, n_cand) < cutoff, F.lit("stack")).otherwise(F.lit("nomem"))
