"""Readers with explicit schemas, and the events table as a stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def read_table(spark: SparkSession, path: str, kind: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """Parquet and ORC carry a schema; CSV and JSON need one, as inferring reads the data twice."""
    if kind not in ("parquet", "orc", "csv", "json"):
        raise ValueError(f"unknown kind {kind!r}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, lower: int, upper: int, partitions: int, **options) -> DataFrame:
    """A relational table, read in ranges of a numeric column; the driver's jar has to be on the class path."""
    return spark.read.jdbc(url, table, column=column, lowerBound=lower, upperBound=upper, numPartitions=partitions, properties=options)


def events_stream(spark: SparkSession, folder: str, schema: StructType | None = None, files_per_trigger: int = 1) -> DataFrame:
    """Event files as a stream. ts has no time zone in the files; a watermark needs a timestamp, so it is cast."""
    schema = schema or spark.read.parquet(folder).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))
