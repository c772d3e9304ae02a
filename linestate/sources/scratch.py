"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: spark.checkpoint.dir, or the one set by setCheckpointDir. Never a folder of this machine alone."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        context = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = context.get() if context.isDefined() else None
    if not found and spark.sparkContext.master.startswith("local"):
        # one machine only: driver and executors are one process; its own folder under the warehouse
        found = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    if not found:
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return found


def stored(df: DataFrame) -> DataFrame:
    """The rows written once and read again: cuts lineage and outlives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/linestate/rounds-{uuid.uuid4().hex}"
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)
