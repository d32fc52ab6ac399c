"""Operator 1: mix sources to target weights by systematic sampling.

Every document of a source is expected in the mix ``target / source size`` times. The documents
of a source stand in one order (by size, then by a digest of their id); the prefix sum of their
expected copies, shifted by one random offset for the source, crosses whole numbers, and a
document is emitted once for each that falls into its stretch. As neighbours have like sizes, the
words taken stay within about one document of the target.

The position of a document in its source is found without gathering a source in one task: from
the histogram of sizes (aggregated before the shuffle), and within one size, where that is
frequent, from the counts of slices of the digest, as many as keep a slice small.

Defined cases: a null text has size 0; a null source is a source of its own, the last; rows that
repeat each count; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, stage_table

#: Documents of one source and size beyond which their order is found by slices of about so many.
FREQUENT = 256


def words_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _source_key(source: Column) -> Column:
    return F.when(source.isNull(), F.lit("n")).otherwise(F.concat(F.lit("s"), source.cast("string")))


def source_targets(totals: DataFrame, weights: tuple[int, ...], share: float, cap: float) -> DataFrame:
    """(key, source_size) to (key, source_size, target): one row for each source.

    Sources take ``weights`` in turn, by code point, null last. Targets fill up like water: with
    sources by ``cap * size / weight``, those that reach their cap come first, and the others share
    what is left by weight. One task sees one row for each source here, never documents.
    """
    every = Window.orderBy(F.col("key") == "n", "key")
    totals = totals.withColumn("turn", F.row_number().over(every)).withColumn(
        "weight", F.element_at(F.array(*map(F.lit, weights)), ((F.col("turn") - 1) % len(weights) + 1).cast("int")).cast("double")
    )
    totals = totals.withColumn("most", F.lit(float(cap)) * F.col("source_size"))
    level = Window.orderBy(F.col("most") / F.col("weight"), "turn")
    up_to = level.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    onward = level.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    whole = Window.partitionBy(F.lit(1))
    totals = totals.select(
        "*",
        F.row_number().over(level).alias("place"),
        (F.lit(float(share)) * F.sum("source_size").over(whole)).alias("budget"),
        (F.sum("most").over(up_to) - F.col("most")).alias("spent"),
        F.sum("weight").over(onward).alias("rest"),
    ).withColumn("water", (F.col("budget") - F.col("spent")) / F.col("rest"))
    free = F.min(F.when(F.col("most") > F.col("weight") * F.col("water"), F.struct("place", "water"))).over(whole)
    totals = totals.withColumn("free", free)
    capped = F.col("free").isNull() | (F.col("place") < F.col("free.place"))
    return totals.select("key", "source_size", F.when(capped, F.col("most")).otherwise(F.col("weight") * F.col("free.water")).alias("target"))


def offset(key: Column, seed: int) -> Column:
    """A number in (0, 1) for each source, of 20 bits, so that sums with it stay exact."""
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit("mix"), key))
    return (F.conv(F.substring(digest, 1, 5), 16, 10).cast("double") + F.lit(0.5)) / F.lit(1048576.0)


def mix_plan(
    docs: DataFrame,
    weights: tuple[int, ...] = (3, 1, 2),
    share: float = 1.5,
    cap: float = 2.0,
    seed: int = 7,
    doc_id: str = "doc_id",
    text: str = "text",
    source: str = "source",
) -> DataFrame:
    """One row for each document: doc_id, source, size, source_size, target, copies, taken."""
    sized = stage_table(docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), words_of(F.col(text)).alias("size")), "mix")
    sized = sized.withColumn("key", _source_key(F.col("source"))).withColumn("digest", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    histogram = sized.groupBy("key", "size").agg(F.count(F.lit(1)).alias("alike"))
    targets = source_targets(histogram.groupBy("key").agg(F.sum(F.col("size") * F.col("alike")).alias("source_size")), weights, share, cap)
    before = Window.partitionBy("key").orderBy("size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    histogram = histogram.withColumn("start", F.sum("alike").over(before) - F.col("alike"))
    placed = sized.join(histogram, ["key", "size"]).withColumn("slice", F.when(F.col("alike") > FREQUENT, F.expr(f"substring(digest, 1, CAST(ceil(log(16, alike / {FREQUENT})) AS INT))")).otherwise(F.lit("")))
    slices = placed.where(F.col("alike") > FREQUENT).groupBy("key", "size", "slice").agg(F.count(F.lit(1)).alias("in_slice"))
    earlier = Window.partitionBy("key", "size").orderBy("slice").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    slices = slices.select("key", "size", "slice", (F.sum("in_slice").over(earlier) - F.col("in_slice")).alias("ahead"))
    place = F.row_number().over(Window.partitionBy("key", "size", "slice").orderBy("digest", "doc_id"))
    ranked = placed.withColumn("place", place).join(slices, ["key", "size", "slice"], "left").join(targets, "key")
    rank = (F.col("start") + F.coalesce(F.col("ahead"), F.lit(0)) + F.col("place")).cast("double")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    ranked = ranked.withColumn("rank", rank).withColumn("rate", rate).withColumn("shift", offset(F.col("key"), seed))
    crossed = F.floor(F.col("rate") * F.col("rank") + F.col("shift")) - F.floor(F.col("rate") * (F.col("rank") - 1) + F.col("shift"))
    copies = F.least(crossed, F.ceil("rate")).cast("long")
    return ranked.select("doc_id", "source", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def mix_sources(docs: DataFrame, doc_id: str = "doc_id", **options) -> DataFrame:
    """The mix itself: the rows of ``docs``, each as often as its plan says.

    Rows that share an id get the mean number of their copies, rounded.
    """
    plan = mix_plan(docs, doc_id=doc_id, **options)
    plan = plan.groupBy(F.col("doc_id").alias("__mix_id")).agg(F.floor(F.avg("copies") + 0.5).cast("int").alias("__mix_n")).where(F.col("__mix_n") > 0)
    joined = docs.join(plan, F.col(doc_id).eqNullSafe(F.col("__mix_id")))
    return joined.withColumn("__mix_copy", F.explode(F.sequence(F.lit(1), F.col("__mix_n")))).select(*[docs[c] for c in docs.columns])


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, source, CASE WHEN source IS NULL THEN 'n' ELSE 's' || source END AS k,
         coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size
  FROM documents),
totals AS (SELECT k, sum(size)::BIGINT AS source_size FROM sized GROUP BY k),
turns AS (SELECT *, row_number() OVER (ORDER BY k = 'n', k) AS turn FROM totals),
weighted AS (SELECT *, ([3.0, 1.0, 2.0])[((turn - 1) % 3 + 1)::INT]::DOUBLE AS w, 2.0::DOUBLE * source_size AS most FROM turns),
levels AS (
  SELECT *, row_number() OVER lv AS place, 1.5::DOUBLE * (sum(source_size) OVER ())::BIGINT AS budget,
         sum(most) OVER (lv ROWS UNBOUNDED PRECEDING) - most AS spent,
         sum(w) OVER (lv ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest
  FROM weighted WINDOW lv AS (ORDER BY most / w, turn)),
waters AS (SELECT *, (budget - spent) / rest AS water FROM levels),
free AS (SELECT place AS free_place, water AS free_water FROM waters WHERE most > w * water ORDER BY place LIMIT 1),
targets AS (
  SELECT k, source_size, CASE WHEN free_place IS NULL OR place < free_place THEN most ELSE w * free_water END AS target
  FROM waters LEFT JOIN free ON true),
ranked AS (
  SELECT doc_id, source, size, source_size, target,
         (row_number() OVER (PARTITION BY s.k ORDER BY size, md5(doc_id::VARCHAR), doc_id))::DOUBLE AS r,
         CASE WHEN source_size > 0 THEN target / source_size ELSE 0.0::DOUBLE END AS rate,
         (('0x' || substr(md5('7:mix:' || s.k), 1, 5))::BIGINT::DOUBLE + 0.5::DOUBLE) / 1048576.0::DOUBLE AS u
  FROM sized s JOIN targets t ON s.k = t.k),
drawn AS (SELECT *, least(floor(rate * r + u) - floor(rate * (r - 1) + u), ceil(rate))::BIGINT AS copies FROM ranked)
SELECT doc_id, source, size, source_size, target, copies, copies * size AS taken FROM drawn
"""
