"""Ways to store the fact: columns in row groups, a folder for each column, rows as text; appends and layouts for skipping."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def write_columnar(df: DataFrame, path: str, *, rows_per_file: int | None = None, sort_by: Sequence[str] = (), partition_by: Sequence[str] = (), codec: str = "snappy") -> None:
    """Parquet: columns of a row range lie together. Sorting makes row groups skippable, partitioning makes folders prunable."""
    if sort_by:
        df = df.repartitionByRange(*sort_by).sortWithinPartitions(*sort_by)
    writer = df.write.option("compression", codec)
    if rows_per_file:
        writer = writer.option("maxRecordsPerFile", rows_per_file)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)


def write_column_files(df: DataFrame, path: str) -> None:
    """A folder for each column, whose rows carry the row range and position that belong together. df must read files: a row's place comes from its partition."""
    at = df.select("*", F.monotonically_increasing_id().alias("__at"))
    placed = at.select(*df.columns, F.shiftright("__at", 33).cast("int").alias("chunk_id"), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1)).alias("pos"))
    for c in df.columns:
        placed.select("chunk_id", "pos", c).write.parquet(f"{path}/{c}")


def read_column_files(spark: SparkSession, path: str, schema: T.StructType, columns: Sequence[str]) -> DataFrame:
    """Stitch some columns by row range and position: a shuffle for each column, which a shared row group makes needless."""
    out = None
    for c in columns:
        one = spark.read.schema(f"chunk_id int, pos bigint, {c} {schema[c].dataType.simpleString()}").parquet(f"{path}/{c}")
        out = one if out is None else out.join(one, ["chunk_id", "pos"])
    return out.select(*columns)


def write_rows(df: DataFrame, path: str, fmt: str) -> None:
    """Rows as text (csv, json) or in another columnar format (orc)."""
    writer = df.write.format(fmt)
    if fmt == "csv":
        writer = writer.option("header", "true").option("nullValue", "\\N").option("escape", "\"")
    writer.save(path)


def read_rows(spark: SparkSession, path: str, schema: T.StructType, fmt: str) -> DataFrame:
    reader = spark.read.schema(schema).format(fmt)
    if fmt == "csv":
        reader = reader.option("header", "true").option("nullValue", "\\N").option("escape", "\"").option("enforceSchema", "true")
    return reader.load(path)


def append_facts(df: DataFrame, path: str) -> None:
    """Roll in new facts: more files, old ones untouched."""
    df.write.mode("append").parquet(path)
