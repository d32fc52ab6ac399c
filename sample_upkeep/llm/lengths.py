"""Operator 7: exact token counts from the histogram of encoded lengths.

Documents are counted by length before the shuffle; suffix sums over the lengths then answer, for
every context limit, the documents that reach it, their tokens, the tokens left when each document
is cut at the limit, and quantiles. The sums run in two steps (bands of lengths, then within a
band), so no task sees more rows than a band has lengths or the histogram has bands.

Defined cases: a null text has no token; repeated rows each count; an empty table gives no row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stage_table
from .tokenise import encoded

BAND = 1024


def length_histogram(docs: DataFrame, path: str, **columns) -> DataFrame:
    """(n_tokens, n_docs): exact; written once, so texts are encoded once however often it is read."""
    counted = encoded(docs, path, ids=False, **columns).groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n_docs"))
    return stage_table(counted, "histogram")


def suffix_sums(histogram: DataFrame) -> DataFrame:
    """For each length L: docs_reaching and tokens_reaching (documents of L or more tokens),
    truncated_total (tokens if each document is cut at L), docs_within (the cumulative count of
    documents up to L, from which quantiles are read), total_docs and total_tokens."""
    histogram = histogram.withColumn("band", F.floor(F.col("n_tokens") / BAND))
    bands = histogram.groupBy("band").agg(F.sum("n_docs").alias("d"), F.sum(F.col("n_docs") * F.col("n_tokens")).alias("t"))
    later = Window.orderBy(F.desc("band")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    every = Window.partitionBy(F.lit(1))
    bands = bands.select(
        "band", (F.sum("d").over(later) - F.col("d")).alias("d_after"), (F.sum("t").over(later) - F.col("t")).alias("t_after"),
        F.sum("d").over(every).alias("total_docs"), F.sum("t").over(every).alias("total_tokens"),
    )
    within = Window.partitionBy("band").orderBy(F.desc("n_tokens")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    reach = histogram.join(bands, "band").select(
        "n_tokens", "n_docs", "total_docs", "total_tokens",
        (F.sum("n_docs").over(within) + F.col("d_after")).alias("docs_reaching"),
        (F.sum(F.col("n_docs") * F.col("n_tokens")).over(within) + F.col("t_after")).alias("tokens_reaching"),
    )
    return reach.select(
        "n_tokens", "n_docs", "docs_reaching", "tokens_reaching",
        (F.col("total_tokens") - F.col("tokens_reaching") + F.col("n_tokens") * F.col("docs_reaching")).alias("truncated_total"),
        (F.col("total_docs") - F.col("docs_reaching") + F.col("n_docs")).alias("docs_within"),
        "total_docs", "total_tokens",
    )


def quantile(sums: DataFrame, q: float) -> DataFrame:
    """The least length that at least the share ``q`` of all documents does not exceed."""
    return sums.where(F.col("docs_within") >= F.lit(q) * F.col("total_docs")).agg(F.min("n_tokens").alias("n_tokens"))


def truncated_totals(sums: DataFrame, limits: list[int]) -> DataFrame:
    """(limit, truncated_total) for a list of context limits, in one pass over the sums.

    Below the next length that occurs, each document that reaches it gives ``limit`` tokens;
    beyond the longest, all tokens remain.
    """
    answers = []
    for limit in limits:
        row = F.min_by(F.struct("n_tokens", "docs_reaching", "truncated_total"), F.when(F.col("n_tokens") >= limit, F.col("n_tokens")))
        cut = row["truncated_total"] - (row["n_tokens"] - F.lit(limit)) * row["docs_reaching"]
        answers.append(F.struct(F.lit(limit).cast("long").alias("limit"), F.coalesce(cut, F.max("total_tokens"), F.lit(0)).alias("truncated_total")))
    return sums.agg(F.array(*answers).alias("answers")).select(F.inline("answers"))
