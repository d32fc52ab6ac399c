"""Creating the first sample (S1): replayed reservoir, or the rows of the smallest draws."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.blocks import indexed, smallest
from ..functions.draws import accepts, slot_of, uniform


def candidates(feed: DataFrame, size: int, seed: int, algo: str = "xxhash64", block: int = 1 << 17) -> DataFrame:
    """All rows that the reservoir accepts over its whole life, with ``g`` and ``slot``.

    The first ``size`` rows fill the slots in order (g = 0); later candidates are numbered by
    arrival, and each is thrown at the slot of its number, whenever a refresh takes place.
    """
    taken = feed.where(accepts(F.col("pos"), F.lit(size), seed, algo))
    filling = taken.where(F.col("pos") <= size).withColumns({"g": F.lit(0).cast("long"), "slot": F.col("pos").cast("long")})
    later = indexed(taken.where(F.col("pos") > size), "pos", "g", block=block)
    return filling.unionByName(later.withColumn("slot", slot_of(F.col("g"), F.lit(size), seed, algo)))


def last_in_slot(cands: DataFrame, payload: list[str]) -> DataFrame:
    """slot, pos and the payload of the last candidate of each slot."""
    return cands.groupBy("slot").agg(F.max("pos").alias("pos"), *[F.max_by(c, "pos").alias(c) for c in payload])


def seed_reservoir(base: DataFrame, size: int, seed: int, payload: list[str], algo: str = "xxhash64") -> DataFrame:
    """The reservoir's state after ``base``: slot, pos, payload."""
    return last_in_slot(candidates(base, size, seed, algo), payload)


def seed_bottom_k(base: DataFrame, size: int, seed: int, payload: list[str], algo: str = "xxhash64") -> DataFrame:
    """The ``size`` rows of the smallest draws; the slot is the rank. The selection is by bins of
    the draw, so no task sorts the base."""
    drawn = base.withColumn("u", uniform(seed, "init", "pos", algo=algo)).withColumn("_all", F.lit(1))
    quota = base.sparkSession.range(1).select(F.lit(1).alias("_all"), F.lit(size).cast("long").alias("quota"))
    kept = smallest(drawn, quota, "u", "pos", ("_all",))
    ranked = indexed(kept.withColumn("_order", F.floor(F.col("u") * F.lit(float(1 << 52)))), "_order", "slot", block=1 << 42)
    return ranked.select("slot", "pos", *payload)


def seed_sample(base: DataFrame, size: int, seed: int, payload: list[str], how: str = "reservoir", algo: str = "xxhash64") -> DataFrame:
    if size < 1:
        raise ValueError("a sample has at least one row")
    makers = {"reservoir": seed_reservoir, "bottom_k": seed_bottom_k}
    if how not in makers:
        raise ValueError(f"unknown way to seed a sample: {how!r}")
    return makers[how](base, size, seed, payload, algo)


def strata_samples(feed: DataFrame, stratum: str, key: str, size: int, seed: int, payload: list[str], algo: str = "xxhash64", block: int = 1 << 17) -> DataFrame:
    """A sample of ``size`` rows of each stratum: stratum, slot and payload. Rows are numbered by
    ``key`` within their stratum, by blocks, so a stratum may hold any share of the rows."""
    own = indexed(feed, key, "pos", (stratum,), block)
    taken = own.where(accepts(F.col("pos"), F.lit(size), seed, algo))
    filling = taken.where(F.col("pos") <= size).withColumns({"g": F.lit(0).cast("long"), "slot": F.col("pos").cast("long")})
    later = indexed(taken.where(F.col("pos") > size), "pos", "g", (stratum,), block)
    cands = filling.unionByName(later.withColumn("slot", slot_of(F.col("g"), F.lit(size), seed, algo)))
    return cands.groupBy(stratum, "slot").agg(*[F.max_by(c, "pos").alias(c) for c in payload])


def subsample(sample: DataFrame, m: int, seed: int, algo: str = "xxhash64") -> DataFrame:
    """``m`` rows of a sample, uniformly: by draws, as slots are correlated with age."""
    drawn = sample.withColumn("_u", uniform(seed, "sub", "slot", algo=algo)).withColumn("_all", F.lit(1))
    quota = sample.sparkSession.range(1).select(F.lit(1).alias("_all"), F.lit(m).cast("long").alias("quota"))
    return smallest(drawn, quota, "_u", "slot", ("_all",)).drop("_u", "_all")


def as_column(value: int | Column) -> Column:
    return value if isinstance(value, Column) else F.lit(value)
