"""The log phase (LG1-LG7): what is written while rows arrive."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import accepts_biased, uniform
from .seeding import candidates


def epoch_of(base_rows: int, period: int | None) -> Column:
    """The refresh period of a position: 1, 2, ... after the base; one period if None."""
    if period is None:
        return F.lit(1)
    return (F.floor((F.col("pos") - 1 - base_rows) / period) + 1).cast("int")


def full_log(feed: DataFrame, base_rows: int, period: int | None = None) -> DataFrame:
    """LG1: every insertion after the base, with its epoch."""
    return feed.where(F.col("pos") > base_rows).withColumn("epoch", epoch_of(base_rows, period))


def candidate_log(feed: DataFrame, size: int, base_rows: int, seed: int, period: int | None = None, algo: str = "xxhash64") -> DataFrame:
    """LG2: the accepted insertions after the base: epoch, idx (1-based in the epoch), g, slot.

    ``feed`` holds the base too, from which only the number of earlier candidates is taken. When
    the store has that number, ``candidate_batch`` reads the batch alone.
    """
    cands = candidates(feed, size, seed, algo).withColumn("epoch", F.when(F.col("pos") > base_rows, epoch_of(base_rows, period)).otherwise(F.lit(0)))
    log = cands.where(F.col("epoch") > 0)
    firsts = log.groupBy("epoch").agg((F.min("g") - 1).alias("_g0"))
    return log.join(firsts, "epoch").withColumn("idx", F.col("g") - F.col("_g0")).drop("_g0")


def candidate_batch(batch: DataFrame, size: int, g0: int, seed: int, algo: str = "xxhash64", generation: int = 0) -> DataFrame:
    """LG2 for one batch, ``g0`` candidates being known before: pos, idx, g, slot and the payload."""
    from ..functions.blocks import indexed
    from ..functions.draws import accepts, slot_of

    taken = indexed(batch.where(accepts(F.col("pos"), F.lit(size), seed, algo, generation)), "pos", "idx")
    taken = taken.withColumn("g", F.col("idx") + F.lit(g0))
    return taken.withColumn("slot", slot_of(F.col("g"), F.lit(size), seed, algo))


def biased_log(feed: DataFrame, base_rows: int, rate: float, seed: int, algo: str = "xxhash64") -> DataFrame:
    """LG2c: candidates by a constant probability."""
    return feed.where((F.col("pos") > base_rows) & accepts_biased(F.col("pos"), rate, seed, algo))


def candidate_counts(feed: DataFrame, sizes: list[int], base_rows: int, seed: int, algo: str = "xxhash64") -> DataFrame:
    """LG7: the candidates of several sample sizes in one pass: (size, pos). One draw a row serves
    all sizes, so a smaller sample's candidates are a part of a larger one's."""
    drawn = feed.where(F.col("pos") > base_rows).withColumn("u", uniform(seed, "acc", "pos", algo=algo))
    return drawn.withColumn("size", F.explode(F.array(*[F.lit(s) for s in sizes]))).where(F.col("u") < F.col("size") / F.col("pos"))


def ignored(feed: DataFrame, log: DataFrame) -> DataFrame:
    """LG3: the rows that were not logged."""
    return feed.join(log.select("pos"), "pos", "left_anti")


def skip_positions(first: int, last: int, size: int, rng: np.random.Generator) -> Iterator[np.ndarray]:
    """Accepted positions in [first, last] by skips, exact by thinning: proposals come at the
    largest rate of the stretch, size / first, and one at ``pos`` stays with probability
    first / pos. A stretch is at most as long as its first position, so half of them stay."""
    at = first
    while at <= last:
        stop = min(last, 2 * at)
        rate = min(1.0, size / at)
        if rate >= 1:
            stop = min(last, size)
            yield np.arange(at, stop + 1)
        else:
            room = stop - at + 1
            n = rng.binomial(room, rate)
            proposed = np.sort(rng.choice(room, n, replace=False)) + at if n else np.empty(0, np.int64)
            yield proposed[rng.random(len(proposed)) < at / proposed]
        at = stop + 1


def skip_kernel(t: int, size: int, rng: np.random.Generator) -> int:
    """D5, search form: rows passed over after position ``t`` before the next acceptance."""
    u, s, miss = rng.random(), 0, 1.0
    while True:
        miss *= max(0.0, 1 - size / (t + s + 1))
        if miss <= u:
            return s
        s += 1


def skip_by_inversion(t: int, size: int, rng: np.random.Generator) -> int:
    """D5, inversion form: the least s at which the chance of more than s misses falls to the draw,
    by bisection over log-gamma. Digits are lost for very large t, where thinning is used."""
    if t + 1 <= size:
        return 0
    goal = math.log(max(rng.random(), 1e-300))

    def missed(s: int) -> float:  # log of the chance that s + 1 rows in a row are passed over
        return math.lgamma(t + 2 + s - size) - math.lgamma(t + 1 - size) + math.lgamma(t + 1) - math.lgamma(t + 2 + s)

    if missed(0) <= goal:
        return 0
    low, high = 0, 1
    while missed(high) > goal:
        low, high = high, 2 * high
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (mid, high) if missed(mid) > goal else (low, mid)
    return high


def skip_by_thinning(t: int, size: int, rng: np.random.Generator) -> int:
    """D5, thinning form: jumps at the rate of the first row, each landing kept by the ratio of the
    rates; a constant number of draws whatever t."""
    if t + 1 <= size:
        return 0
    at, rate = t, size / (t + 1)
    while True:
        at += int(rng.geometric(rate))
        if rng.random() * at < t + 1:
            return at - t - 1


def candidate_positions(spark, first: int, last: int, size: int, seed: int, block: int = 1 << 22) -> DataFrame:
    """LG2b: candidate positions drawn by skips, independently for blocks of positions.

    The work is the number of candidates, not of rows. Equal in law to ``candidate_log``, not
    equal row by row, as other draws are made.
    """
    n = (last - first) // block + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in batch.column(0).to_pylist():
                rng = np.random.default_rng([seed, b])
                for part in skip_positions(first + b * block, min(last, first + (b + 1) * block - 1), size, rng):
                    for i in range(0, len(part), 100_000):
                        yield pa.RecordBatch.from_arrays([pa.array(part[i : i + 100_000], pa.int64())], names=["pos"])

    return spark.range(0, n, 1, min(n, 4096)).mapInArrow(run, "pos bigint")
