"""Order without a global sort: dense ranks, running sums and selection by blocks of the key.

Rows are cut into blocks of the ordering key. Blocks are counted or summed (combined before the
shuffle), the few block totals are added up, and within a block a window does the rest. No task
sees more than one block, or one row for each block.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Keys of one block. A task that adds up block totals sees one row for each block.
BLOCK = 1 << 17


def task_count(spark: SparkSession) -> int:
    """Tasks that numbers are dealt to."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)


def _cut(df: DataFrame, key: str, block: int) -> DataFrame:
    """``_block`` of the key; numbers that ``spread`` has dealt by block keep theirs, and their places."""
    return df if "_block" in df.columns else df.withColumn("_block", F.floor(F.col(key) / block))


def _offsets(df: DataFrame, value: Column, by: tuple[str, ...], newest_first: bool = False) -> DataFrame:
    totals = df.groupBy(*by, "_block").agg(value.alias("_total"))
    order = F.desc("_block") if newest_first else F.asc("_block")
    before = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return totals.select(*by, "_block", (F.sum("_total").over(before) - F.col("_total")).alias("_before"))


def indexed(df: DataFrame, key: str, name: str, by: tuple[str, ...] = (), block: int = BLOCK) -> DataFrame:
    """Adds the 1-based rank by ``key`` (whole numbers, unique within ``by``) as ``name``."""
    own = _cut(df, key, block)
    place = F.row_number().over(Window.partitionBy(*by, "_block").orderBy(key))
    ranked = own.join(_offsets(own, F.count(F.lit(1)), by), [*by, "_block"])
    return ranked.withColumn(name, (place + F.col("_before")).cast("long")).drop("_block", "_before")


def running_sum(df: DataFrame, key: str, value: str, name: str, by: tuple[str, ...] = (), block: int = BLOCK, newest_first: bool = False) -> DataFrame:
    """Adds the sum of ``value`` over all rows up to and with this one in the order of ``key``
    (from the largest key down if ``newest_first``)."""
    own = _cut(df, key, block)
    order = F.desc(key) if newest_first else F.asc(key)
    within = Window.partitionBy(*by, "_block").orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    summed = own.join(_offsets(own, F.sum(value), by, newest_first), [*by, "_block"])
    return summed.withColumn(name, (F.sum(value).over(within) + F.col("_before")).cast("long")).drop("_block", "_before")


def spread(df: DataFrame, upto: Column, name: str, first: int = 0, block: int = BLOCK, by: tuple[str, ...] | None = None) -> DataFrame:
    """Each row once for each number from ``first`` to ``upto`` (exclusive), in blocks: no array
    is longer than a block, and the blocks are dealt to all tasks before their numbers are made.

    With ``by`` they are dealt by those columns and ``_block``, which stays: sums and windows by
    block then need no other exchange.
    """
    keys = list(by) if by is not None else df.columns
    blocks = df.withColumn("_upto", upto.cast("long")).where(F.col("_upto") > first)
    blocks = blocks.withColumn("_block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("_upto") - 1 - first) / block))))
    blocks = blocks.repartition(task_count(df.sparkSession), *keys, "_block")
    low = F.col("_block") * block + first
    high = F.least(low + block, F.col("_upto")) - 1
    return blocks.withColumn(name, F.explode(F.sequence(low, high))).drop("_upto", *(["_block"] if by is None else []))


def smallest(df: DataFrame, quota: DataFrame, u: str, tie: str, by: tuple[str, ...], bins: int = 4096) -> DataFrame:
    """For each group the ``quota`` rows of the smallest ``u`` in [0, 1): bins below the one where
    the quota is reached are kept whole, and only that bin's rows are ranked."""
    own = df.withColumn("_bin", F.floor(F.col(u) * bins))
    counts = own.groupBy(*by, "_bin").agg(F.count(F.lit(1)).alias("_n"))
    upto = Window.partitionBy(*by).orderBy("_bin").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    room = counts.withColumn("_before", F.sum("_n").over(upto) - F.col("_n")).join(quota, list(by))
    room = room.select(*by, "_bin", (F.col("quota") - F.col("_before")).alias("_room"), "_n").where(F.col("_room") > 0)
    near = own.join(room, [*by, "_bin"])
    place = F.row_number().over(Window.partitionBy(*by, "_bin").orderBy(u, tie))
    whole = near.where(F.col("_n") <= F.col("_room"))
    edge = near.where(F.col("_n") > F.col("_room")).withColumn("_place", place).where(F.col("_place") <= F.col("_room")).drop("_place")
    return whole.unionByName(edge).drop("_bin", "_room", "_n")
