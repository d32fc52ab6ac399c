"""Estimates from a uniform sample, with standard errors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Z95 = 1.959964


def est_total(sample: DataFrame, value: Column, rows_seen: int) -> DataFrame:
    """estimate, se, low, high of the total of ``value`` (a decimal: sums are exact in any order)."""
    own = sample.select(value.alias("v"))
    sums = own.agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum("v").cast("double").alias("s"), F.sum(F.col("v") * F.col("v")).cast("double").alias("q"))
    mean = F.col("s") / F.col("n")
    spread = (F.col("q") - F.col("n") * mean * mean) / (F.col("n") - 1)
    se = F.lit(float(rows_seen)) * F.sqrt(spread / F.col("n") * (1 - F.col("n") / F.lit(float(rows_seen))))
    out = sums.select((F.lit(float(rows_seen)) * mean).alias("estimate"), se.alias("se"))
    return out.select("estimate", "se", (F.col("estimate") - Z95 * F.col("se")).alias("low"), (F.col("estimate") + Z95 * F.col("se")).alias("high"))


def est_groups(sample: DataFrame, keys: list[str], size: int, rows_seen: int, how: str = "cube") -> DataFrame:
    """Estimated counts by grouping: cube, rollup, or each key alone (grouping sets)."""
    if how == "sets":
        grouped = sample.groupingSets([[k] for k in keys], *keys)
    else:
        grouped = getattr(sample, how)(*keys)
    return grouped.agg((F.count(F.lit(1)) * F.lit(rows_seen) / F.lit(size)).alias("estimate"))


def est_distinct(sample: DataFrame, key: str, rows_seen: int) -> DataFrame:
    """Distinct values: those seen once are scaled by the root of the sampling ratio."""
    often = sample.groupBy(key).agg(F.count(F.lit(1)).alias("f"))
    sums = often.agg(F.sum(F.when(F.col("f") == 1, 1).otherwise(0)).alias("once"), F.sum(F.when(F.col("f") > 1, 1).otherwise(0)).alias("more"), F.sum("f").alias("n"))
    return sums.select((F.sqrt(F.lit(float(rows_seen)) / F.col("n")) * F.col("once") + F.col("more")).alias("estimate"))


def est_count(sample: DataFrame, hit: Column, rows_seen: int) -> DataFrame:
    """estimate, se, low, high of the number of rows that satisfy ``hit``."""
    return est_total(sample, F.coalesce(hit.cast("int"), F.lit(0)).cast("decimal(9,0)"), rows_seen)


def est_avg(sample: DataFrame, value: Column, rows_seen: int) -> DataFrame:
    """estimate, se, low, high of the mean of ``value`` over all rows."""
    return est_total(sample, value, rows_seen).select(*[(F.col(c) / F.lit(float(rows_seen))).alias(c) for c in ("estimate", "se", "low", "high")])


def heavy_items(sample: DataFrame, key: str, share: float, rows_seen: int) -> DataFrame:
    """(key, hits, estimate, low): values whose share of all rows is at least ``share`` as estimated,
    with the lower end of the interval of their count."""
    counts = sample.groupBy(key).agg(F.count(F.lit(1)).alias("hits"))
    n = sample.agg(F.count(F.lit(1)).cast("double").alias("_n"))  # one row
    p = F.col("hits") / F.col("_n")
    low = F.greatest(F.lit(0.0), p - Z95 * F.sqrt(p * (1 - p) / F.col("_n")))
    joined = counts.join(F.broadcast(n)).where(p >= share)
    return joined.select(key, "hits", (p * F.lit(float(rows_seen))).alias("estimate"), (low * F.lit(float(rows_seen))).alias("low"))


def est_quantile(sample: DataFrame, column: str, q: float) -> DataFrame:
    """estimate, low, high of a quantile: order statistics of the sample whose ranks lie 1.96 binomial
    deviations around the rank of ``q``."""
    sums = sample.agg(F.count(column).alias("n"), F.sort_array(F.collect_list(column)).alias("v"))  # a sample of a sample's size
    n = F.col("n").cast("double")
    wide = Z95 * F.sqrt(n * q * (1 - q))

    def at(rank: Column) -> Column:
        return F.element_at("v", F.greatest(F.lit(1), F.least(F.col("n"), F.ceil(rank))).cast("int"))

    out = [at(n * q).alias("estimate"), at(n * q - wide).alias("low"), at(n * q + wide + 1).alias("high")]
    return sums.where(F.col("n") > 0).select(*out)


def top_rows(sample: DataFrame, column: str, tie: str, k: int = 10) -> DataFrame:
    return sample.orderBy(F.desc(column), tie).limit(k)
