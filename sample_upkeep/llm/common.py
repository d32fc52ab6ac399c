"""Helpers shared by the training-data operators: the shared folder, stage tables, Arrow mapping."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word, as most operators split it: a run of characters other than the ASCII blanks.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that every executor sees: ``spark.checkpoint.dir``.

    Only on a local master (tests) is a temporary folder made and set where the session has none;
    on a cluster its executors would not share it.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="upkeep-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_dir(spark: SparkSession, tag: str) -> str:
    """A new path below the shared folder; it is removed when the driver's JVM ends."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path


def stage_table(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back.

    It cuts the lineage: a lost executor costs no more than the tasks it was running, and
    later steps read only the columns that they need.
    """
    spark, schema = df.sparkSession, df.schema
    path = fresh_dir(spark, tag)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(schema).parquet(path)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def crc_mod(name: str, mod: int) -> Column:
    """crc32 of the id as text, modulo ``mod``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(name).cast("string"), F.lit("")).cast("binary")) % mod


#: Rows of a staged table that are broadcast at most: some tens of MB of numbers.
BROADCAST_ROWS = 200_000


def beside(df: DataFrame, table: DataFrame, on: str | list[str], how: str = "inner") -> DataFrame:
    """``df`` joined with a staged ``table`` of one row for each key. Its rows are counted first (from
    its files' footers): few are broadcast, so no key of ``df`` is gathered in one task; more are
    joined by key, where Spark splits skewed keys."""
    return df.join(F.broadcast(table) if table.count() <= BROADCAST_ROWS else table, on, how)
