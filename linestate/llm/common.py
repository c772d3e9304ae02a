"""Shared plumbing: table access, the shared folder, materialised intermediates, connected components."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: A word is a run of anything but ASCII white space.
SPACE = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: spark.checkpoint.dir, or the one set by setCheckpointDir. Never a folder of this machine alone."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        context = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = context.get() if context.isDefined() else None
    if not found and spark.sparkContext.master.startswith("local"):
        # driver and executors are one process: a folder beside the tables
        found = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"
    if not found:
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return found if ":/" in found else f"file://{found}"


def work_dir(spark: SparkSession, label: str) -> str:
    """A new path under the shared folder that goes when the application ends."""
    path = f"{shared_dir(spark)}/linestate/{label}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    hadoop = jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return path


def stored(df: DataFrame, label: str, batch: int = 1000, free: bool = False) -> DataFrame:
    """The rows written once as Parquet in the shared folder: cuts lineage, survives lost executors.

    batch: rows that go to Python workers at once, which bounds their memory where rows are long. free: the shuffle files behind the
    rows go when these are written, not when the driver happens to collect its garbage."""
    conf = df.sparkSession.conf
    settings = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(batch)} | ({"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"} if free else {})
    path, before = work_dir(df.sparkSession, label), {key: conf.get(key, None) for key in settings}
    for key, value in settings.items():
        conf.set(key, value)
    try:
        df.write.parquet(path)
    finally:
        for key, value in before.items():
            conf.set(key, value) if value else conf.unset(key)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_stored(df: DataFrame) -> None:
    """Frees a stored() table that no later plan reads."""
    jvm, conf = df.sparkSession.sparkContext._jvm, df.sparkSession.sparkContext._jsc.hadoopConfiguration()
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once; a plain reference inside a lambda would be computed for every element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def extended(schema: StructType, fields: str) -> StructType:
    """A new schema with the fields of a DDL string at its end."""
    return StructType([*schema.fields, *StructType.fromDDL(fields).fields])


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


#: Edges that one task contracts at once.
LOCAL_EDGES = 1_000_000


def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(a, b) edges of a partition -> (a, b) with b the smallest node of a's component in this partition, itself left out."""
    parts = [np.stack([b.column("a").to_numpy(), b.column("b").to_numpy()], axis=1) for b in batches]
    if not parts:
        return
    names, index = np.unique(np.concatenate(parts), return_inverse=True)
    index, root = index.reshape(-1, 2), np.arange(len(names))
    while True:
        low = np.minimum(root[index[:, 0]], root[index[:, 1]])
        new = root.copy()
        # roots are lowered too, so that whole trees move
        for side in (0, 1):
            np.minimum.at(new, index[:, side], low)
            np.minimum.at(new, root[index[:, side]], low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    a, b = names, names[root]
    for k in range(0, len(a), 100_000):
        part = slice(k, k + 100_000)
        yield pa.RecordBatch.from_arrays([pa.array(a[part][a[part] != b[part]]), pa.array(b[part][a[part] != b[part]])], names=["a", "b"])


def components(edges: DataFrame, label: str, max_rounds: int = 200, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(node, root): the smallest node reachable over edges (a, b), for every node that has an edge to another.

    Edges are first contracted in parts of local_edges; where one part is all, that is the result. Several parts go on with
    alternating large-star and small-star contraction: each round is two aggregations over the edge table, which
    shrinks to stars; chains contract in a logarithmic number of rounds. Hubs are pre-aggregated by min before the join. Raises if
    max_rounds are not enough, for half-contracted components would pass for whole ones.
    """
    given = stored(edges.select("a", "b").where("a <> b"), f"{label}-edges")
    parts = max(1, -(-given.count() // local_edges))
    now = stored((given.coalesce(1) if parts == 1 else given.repartition(parts)).mapInArrow(forest, "a long, b long"), f"{label}-forest")
    drop_stored(given)
    if parts == 1:
        return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
    now = stored(now.distinct(), f"{label}-edges")
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        new = stored(small, f"{label}-edges")
        before, after = (x.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first() for x in (now, new))
        drop_stored(now)
        now = new
        if before == after:
            break
    else:
        raise RuntimeError(f"components of {label} have not settled in {max_rounds} rounds")
    roots = now.groupBy("a").agg(F.min("b").alias("root"))
    return roots.select(F.col("a").alias("node"), "root").unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
