"""Readers and writers. Parquet is the main source; CSV and JSON take explicit schemas; streams read Parquet folders."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import EVENTS


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def delimited(spark: SparkSession, path: str, schema: str, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).csv(path)


def json_lines(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Events as a stream; the time column becomes a timestamp, which watermarks need."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def write_partitioned(df: DataFrame, path: str, buckets: int = 64, mode: str = "overwrite") -> None:
    """Rows by a hash of their series, so that readers of one series prune to one folder."""
    df.withColumn("series_bucket", F.pmod(F.xxhash64("series_id"), F.lit(buckets)).cast("int")).write.mode(mode).partitionBy("series_bucket").parquet(path)


def read_partitioned(spark: SparkSession, path: str, series_id: str | None = None, buckets: int = 64) -> DataFrame:
    rows = spark.read.parquet(path)
    if series_id is not None:
        # the same hash on the driver's side as a literal: partition pruning
        rows = rows.where((F.col("series_bucket") == F.pmod(F.xxhash64(F.lit(series_id)), F.lit(buckets)).cast("int")) & (F.col("series_id") == series_id))
    return rows.drop("series_bucket")
