"""Updates and deletions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.blocks import indexed
from .refresh import refresh_full_log


def apply_updates(sample: DataFrame, updates: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """After the refresh, the last update of each key (by ``seq``) changes ``columns``; updates
    of rows that are not in the sample vanish."""
    last = updates.groupBy(key).agg(F.max_by(F.struct(*columns), "seq").alias("_change"))
    joined = sample.join(last, key, "left")
    return joined.select(*[F.when(F.col("_change").isNotNull(), F.col("_change")[c]).otherwise(F.col(c)).alias(c) if c in columns else F.col(c) for c in sample.columns])


def violations(inserts: DataFrame, deletes: DataFrame, key: str) -> DataFrame:
    """Keys that are both inserted and deleted in one period."""
    return inserts.select(key).intersect(deletes.select(key))


def assert_disjoint(inserts: DataFrame, deletes: DataFrame, key: str) -> None:
    if violations(inserts, deletes, key).take(1):
        raise ValueError("rows are inserted and deleted in one period; net the changes first")


def net_changes(log: DataFrame, key: str) -> DataFrame:
    """The net effect of a full log (key, op I/D, seq): an insert that is deleted later in the
    period vanishes, as does its delete; else the last operation holds."""
    order = Window.partitionBy(key).orderBy("seq")
    whole = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    marked = log.withColumns({"_first": F.first("op").over(whole), "_last": F.last("op").over(whole), "_place": F.row_number().over(Window.partitionBy(key).orderBy(F.desc("seq")))})
    return marked.where((F.col("_place") == 1) & ~((F.col("_first") == "I") & (F.col("_last") == "D"))).drop("_first", "_last", "_place")


def after_deletes(sample: DataFrame, deletes: DataFrame, key: str) -> DataFrame:
    """The sample without deleted rows, its slots numbered anew without holes."""
    left = sample.join(deletes.select(key), key, "left_anti")
    return indexed(left.withColumnRenamed("slot", "_old"), "_old", "slot").drop("_old")


def apply_deletes_then_refresh(sample: DataFrame, feed: DataFrame, deletes: DataFrame, key: str, base_rows: int, n_deleted: int, seed: int, payload: list[str], plan: str = "nomem", algo: str = "xxhash64", generation: int = 1) -> DataFrame:
    """Deletions first, then the full log with the smaller sample. The insertions continue the
    numbering of the rows that are left, ``base_rows - n_deleted``, with the draws of a new
    ``generation``: their positions have been given out before. The sample does not grow back (U4).

    ``feed``: the insertions after the base, with ``pos`` from the whole numbering. ``deletes``:
    distinct keys of rows that exist; ``n_deleted`` is their number.
    """
    kept = after_deletes(sample, deletes, key)
    size = kept.count()
    if size == 0:
        return kept.select("slot", "pos", "epoch", *payload)
    moved = feed.withColumn("pos", F.col("pos") - F.lit(n_deleted))
    return refresh_full_log(kept.select("slot", "pos", "epoch", *payload), moved, size, base_rows - n_deleted, seed, payload, plan, algo, generation=generation)
