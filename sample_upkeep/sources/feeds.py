"""Feeds: any table as a sequence of insertions with global 1-based positions (S3)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, MapType, StructType, VariantType


def open_feed(spark: SparkSession, path: str, kind: str = "parquet", schema=None) -> DataFrame:
    """A batch source; json and csv want a schema, so nothing is inferred."""
    reader = spark.read.format(kind)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def open_stream(spark: SparkSession, path: str, schema, glob: str | None = None) -> DataFrame:
    """A stream of the Parquet files that arrive in a folder."""
    reader = spark.readStream.schema(schema)
    return (reader.option("pathGlobFilter", glob) if glob else reader).parquet(path)


def by_key(df: DataFrame, key: Column, start: int = 0) -> DataFrame:
    """Positions from a key that is contiguous from 0: a row expression, no pass over the data."""
    return df.withColumn("pos", key.cast("long") + 1 + start)


def by_order(df: DataFrame, order: list[str], block: int = 4096, start: int = 0, most: int = 65_536) -> DataFrame:
    """Positions by the order of columns of which the first is a whole number: blocks of that
    number are counted, their offsets added up, and rows are numbered within their block. Blocks
    are widened where the numbers are sparse, so that there are ``most`` at most."""
    low, high = df.agg(F.min(order[0]), F.max(order[0])).first()
    block = max(block, -(-((high or 0) - (low or 0) + 1) // most))
    own = df.withColumn("_block", F.expr(f"({order[0]} - {low or 0}L) div {block}L"))
    totals = own.groupBy("_block").agg(F.count(F.lit(1)).alias("_n"))
    upto = Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # one row for each block
    offsets = totals.select("_block", (F.sum("_n").over(upto) - F.col("_n")).alias("_before"))
    place = F.row_number().over(Window.partitionBy("_block").orderBy(*order))
    return own.join(offsets, "_block").withColumn("pos", (place + F.col("_before") + start).cast("long")).drop("_block", "_before")


def staged_in_order(df: DataFrame, order: list[str], path: str) -> None:
    """Write ``df`` sorted by ``order``, then by all other columns that can be sorted, nulls first. Rows
    get their numbers from their places in the files, so equal rows have fixed numbers too."""
    def sortable(t) -> bool:
        if isinstance(t, StructType):
            return all(sortable(f.dataType) for f in t.fields)
        return sortable(t.elementType) if isinstance(t, ArrayType) else not isinstance(t, (MapType, VariantType))

    other = [f.name for f in df.schema.fields if f.name not in order and sortable(f.dataType)]
    df.orderBy(*[F.asc_nulls_first(F.col(f"`{c}`")) for c in (*order, *other)]).write.mode("overwrite").parquet(path)


def numbered_files(spark: SparkSession, path: str, start: int = 0) -> DataFrame:
    """(pos, row) of written files in the order of files and rows, from the rows' places in their
    files: one count for each file, no sort. ``row`` is the whole row, whatever its columns' names."""
    df = spark.read.parquet(path)
    placed = df.select(F.struct("*").alias("row"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("place"))
    totals = placed.groupBy("file").agg(F.count(F.lit(1)).alias("n"))
    part = F.regexp_extract("file", r"/part-(\d+)[^/]*$", 1)
    upto = Window.orderBy(F.length(part), part, "file").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # one row for each file
    offsets = totals.select("file", (F.sum("n").over(upto) - F.col("n")).alias("before"))
    return placed.join(F.broadcast(offsets), "file").select((F.col("before") + F.col("place") + 1 + start).alias("pos"), "row")


def by_file_order(spark: SparkSession, path: str, start: int = 0) -> DataFrame:
    """The columns of written files, and ``pos`` in the order of files and rows."""
    return numbered_files(spark, path, start).select("row.*", "pos")


def positions(spark: SparkSession, first: int, last: int) -> DataFrame:
    """Positions alone, for cost runs at any size."""
    return spark.range(first, last + 1).withColumnRenamed("id", "pos")


def export(df: DataFrame, path: str, kind: str = "parquet", partition_by: list[str] | None = None, **options) -> None:
    """Write rows (a sample, a log) for other tools: parquet, orc, json or csv; csv has no nested
    columns, so those are written as JSON text."""
    if kind == "csv":
        nested = [f.name for f in df.schema.fields if isinstance(f.dataType, (ArrayType, MapType, StructType))]
        df = df.withColumns({c: F.to_json(c) for c in nested})
        options = {"header": True, **options}
    writer = df.write.mode("overwrite").format(kind).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
