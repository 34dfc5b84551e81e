"""Reading and writing items in the formats that Spark knows, batch and stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

FORMATS = ("parquet", "orc", "csv", "json")


def read_items(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None) -> DataFrame:
    """A table of any of the formats; text formats need a schema, so that no pass infers one."""
    if kind not in FORMATS:
        raise ValueError(f"no such format: {kind}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError("a text format needs a schema")
    reader = spark.read if schema is None else spark.read.schema(schema)
    return reader.option("header", "true").format(kind).load(path)


def write_items(df: DataFrame, path: str, kind: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """Write a table or a sample; ``by`` partitions the folder."""
    if kind not in FORMATS:
        raise ValueError(f"no such format: {kind}")
    writer = df.write.mode("overwrite").option("header", "true").format(kind)
    (writer.partitionBy(*by) if by else writer).save(path)


def generated(spark: SparkSession, n: int) -> DataFrame:
    """Items ``id`` without a source."""
    return spark.range(n)


def file_stream(spark: SparkSession, path: str, schema: T.StructType | str, kind: str = "parquet", files: int = 100) -> DataFrame:
    """A stream of the files that come into a folder."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("header", "true").format(kind).load(path)


def rate_stream(spark: SparkSession, rows: int = 100) -> DataFrame:
    """A stream of numbered rows, for load tests: event_id, ts, value."""
    source = spark.readStream.format("rate").option("rowsPerSecond", rows).load()
    return source.select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), (F.col("value") % 997 + 1).cast("double").alias("value"))
