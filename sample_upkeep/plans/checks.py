"""Accuracy checks (M11-M13): inclusion, slots, invariants."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.blocks import indexed
from ..functions.draws import may_be_below, slot_of, uniform
from ..operators.refresh import planned_writes
from ..sources.store import written


def members_by_seed(positions: DataFrame, size: int, algo: str = "xxhash64") -> DataFrame:
    """(seed, pos) of the immediate sample of each seed; ``positions`` has seed and pos."""
    taken = positions.where(uniform(F.col("seed"), "acc", "pos", algo=algo) < F.lit(size) / F.col("pos"))
    filling = taken.where(F.col("pos") <= size).select("seed", "pos", F.col("pos").alias("slot"))
    later = indexed(taken.where(F.col("pos") > size), "pos", "g", ("seed",))
    later = later.select("seed", "pos", slot_of(F.col("g"), F.lit(size), F.col("seed"), algo).alias("slot"))
    return filling.union(later).groupBy("seed", "slot").agg(F.max("pos").alias("pos"))


def inclusion_test(members: DataFrame, runs: int, size: int, n: int) -> DataFrame:
    """Chi-square of the inclusion counts of n positions against size / n, from whole-number
    sums; positions that are in no sample count too."""
    hits = members.groupBy("pos").agg(F.count(F.lit(1)).alias("hits"))
    expected, spare = runs * size / n, 1 - size / n
    seen = hits.agg(F.sum("hits").alias("s"), F.sum(F.col("hits") * F.col("hits")).alias("q"))
    chi = (F.col("q") - F.lit(2 * expected) * F.col("s") + F.lit(n * expected * expected)) / F.lit(expected * spare)
    return seen.select(chi.alias("chi_square"), F.lit(n - 1).cast("long").alias("degrees"))


def pair_counts(members: DataFrame) -> DataFrame:
    """M11, pairwise: (hits, pairs), how many pairs of positions are together in so many samples. A
    sample's own pairs are made, so it is for small samples."""
    a, b = members.select("seed", F.col("pos").alias("a")), members.select("seed", F.col("pos").alias("b"))
    pairs = a.join(b, "seed").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("hits"))
    return pairs.groupBy("hits").agg(F.count(F.lit(1)).alias("pairs"))


def members_after_deletes(positions: DataFrame, size: int, base_rows: int, gone: Column, algo: str = "xxhash64") -> DataFrame:
    """(seed, pos) of each seed's sample after its base's rows ``gone`` were deleted and the rows
    after the base were taken in by a refresh. The seeds are a dimension of one plan.

    Every row is drawn once for each seed: few draws come near a sample's size over the row's place,
    and the rows that are accepted are written, as the plan reads them several times."""
    base = positions.where(F.col("pos") <= base_rows)
    kept = members_by_seed(base, size, algo).where(~gone)
    sizes = kept.groupBy("seed").agg(F.count(F.lit(1)).alias("m"))
    left = base.select("pos").distinct().where(~gone).count()
    place = F.col("pos") - F.lit(base_rows - left)
    draw = (F.col("seed"), "acc", F.lit(1), place)
    near = positions.where(F.col("pos") > base_rows).where(may_be_below(size, place, *draw, algo=algo))
    log = near.join(F.broadcast(sizes), "seed").where(uniform(*draw, algo=algo) < F.col("m") / place).withColumn("epoch", F.lit(1))
    log = written(log, "accepted")
    by = ("seed", "m", "epoch")
    log = indexed(log, "pos", "g", by).withColumn("idx", F.col("g")).withColumn("slot", F.lit(0).cast("long"))
    writes = planned_writes(log, F.col("m"), F.col("seed"), "stack", algo, by=by, payload=[])
    held = indexed(kept.select("seed", F.col("pos").alias("_p")), "_p", "slot", ("seed",))
    out = held.join(writes.select("seed", "slot", "pos"), ["seed", "slot"], "left")
    return out.select("seed", F.coalesce("pos", "_p").alias("pos"))


def invariants(sample: DataFrame) -> DataFrame:
    """Rows, distinct slots, lowest and highest slot."""
    return sample.agg(F.count(F.lit(1)).alias("rows"), F.countDistinct("slot").alias("slots"), F.min("slot").alias("low"), F.max("slot").alias("high"))


def slot_frequency(writes: DataFrame) -> DataFrame:
    """In how many epochs each slot was displaced."""
    return writes.groupBy("slot").agg(F.count(F.lit(1)).alias("hits"))
