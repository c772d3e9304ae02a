"""Operator 4: sharding by vector bin packing under the law `bytes` (sizes near equal).

Rows with equal texts form a group. Groups weigh (bytes, tokens, rows). Groups heavier than 1/CELLS of all bytes are
items of their own (at most CELLS of them, by arithmetic); the rest meet in CELLS cells by a hash of their text. A group heavier
than a quarter of a shard is cut into parts by a hash of doc_id, for no shard could hold it evenly. So the driver sees a
number of items that does not depend on the data, and places them largest first: the shard with the highest dot product of
demand and residual capacity (both as shares of the total) wins, ties to the smaller index.

Slots are gapless without a sort of a whole shard: rows are ranked inside (shard, slice) and slices get offsets.
Null texts are a group of their own with no bytes; repeated rows share everything but the slot. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored, table

SHARDS = 24
CELLS = 6144
OVERHEAD = 8
#: Slices of a shard within which rows are ranked.
SLICES = 256


def weighed(docs: DataFrame) -> DataFrame:
    text = F.col("text")
    tokens = F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
    return docs.select("doc_id", (F.coalesce(F.octet_length(text), F.lit(0)) + OVERHEAD).cast("long").alias("size"), tokens.alias("tokens"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"), F.xxhash64(text, F.lit(1)).alias("group"))


def place(demands: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each item; demands are rows of (bytes, tokens, rows)."""
    share = demands / np.maximum(demands.sum(axis=0), 1)
    residual, to = np.full((shards, demands.shape[1]), 1.0 / shards), np.zeros(len(demands), int)
    for i in np.lexsort((np.arange(len(demands)), -share[:, 1:].sum(axis=1), -share[:, 0])):
        # room in bytes is the law; among shards with room the dot product decides
        fits = residual[:, 0] >= share[i, 0]
        score = residual @ share[i]
        if fits.any():
            score = np.where(fits, score, -np.inf)
        else:
            score = residual[:, 0]
        to[i] = int(np.argmax(score))
        residual[to[i]] -= share[i]
    return to


def level(demands: np.ndarray, to: np.ndarray, shards: int, rounds: int = 4000) -> np.ndarray:
    """Moves or swaps single items from the fullest to the emptiest shard while that narrows the spread of bytes."""
    to, size = to.copy(), demands[:, 0].astype(float)
    load = np.bincount(to, size, minlength=shards)
    for _ in range(rounds):
        a, b = int(load.argmax()), int(load.argmin())
        gap, mine, theirs = load[a] - load[b], np.flatnonzero(to == a), np.flatnonzero(to == b)
        moves = size[mine]
        best, pair = (min((abs(gap - 2 * m), i) for m, i in zip(moves, mine, strict=True)) if len(mine) else (gap, -1)), None
        if len(mine) and len(theirs):
            order = theirs[np.argsort(size[theirs])]
            at = np.clip(np.searchsorted(size[order], moves - gap / 2), 0, len(order) - 1)
            off = np.abs(gap - 2 * (moves - size[order[at]]))
            k = int(off.argmin())
            if off[k] < best[0]:
                best, pair = (off[k], mine[k]), order[at[k]]
        if best[0] >= gap * (1 - 1e-9) or gap == 0:
            break
        i = best[1]
        to[i] = b
        load[a] -= size[i]
        load[b] += size[i]
        if pair is not None:
            to[pair] = a
            load[b] -= size[pair]
            load[a] += size[pair]
    return to


def shard(docs: DataFrame, shards: int = SHARDS, cells: int = CELLS) -> DataFrame:
    spark = docs.sparkSession
    rows = stored(weighed(docs), "shard-rows")
    groups = stored(rows.groupBy("group").agg(F.sum("size").alias("bytes"), F.sum("tokens").alias("tokens"), F.count("*").alias("n")), "shard-groups")
    total = groups.agg(F.sum("bytes")).first()[0] or 0
    heavy_from, part_bytes = total / cells, max(1.0, total / shards / 4)
    # a group's bytes are at least total / cells here, so there are at most `cells` of them
    heavy = groups.where((F.col("bytes") > heavy_from) & (F.col("n") >= 1)).select("group", F.when(F.col("bytes") > part_bytes, F.least(F.ceil(F.col("bytes") * 16 / F.lit(part_bytes)), F.col("n"))).otherwise(1).cast("int").alias("parts"))
    part: Column = F.when(F.col("parts") > 1, F.pmod(F.xxhash64("doc_id", F.lit(2)), F.col("parts"))).otherwise(0).cast("int")
    keyed = rows.join(F.broadcast(heavy), "group", "left").select("doc_id", "size", "tokens", "text_crc32", F.when(F.col("parts").isNotNull(), F.col("group")).otherwise(F.pmod("group", F.lit(cells))).alias("item"), F.col("parts").isNotNull().alias("own"), F.when(F.col("parts").isNotNull(), part).otherwise(0).alias("part"))
    items = keyed.groupBy("item", "own", "part").agg(F.sum("size").alias("bytes"), F.sum("tokens").alias("tokens"), F.count("*").alias("n")).orderBy("own", "item", "part").collect()
    demands = np.array([[x.bytes, x.tokens, x.n] for x in items], float).reshape(-1, 3)
    to = level(demands, place(demands, shards), shards) if len(items) else []
    placed = F.broadcast(spark.createDataFrame([(x.item, x.own, x.part, int(s)) for x, s in zip(items, to, strict=True)], "item long, own boolean, part int, shard int"))
    put = keyed.join(placed, ["item", "own", "part"]).select("doc_id", "size", "text_crc32", "shard", F.pmod(F.xxhash64("doc_id", "text_crc32", F.lit(3)), F.lit(SLICES)).cast("int").alias("slice"))
    counts = put.groupBy("shard", "slice").count()
    before = F.broadcast(counts.select("shard", "slice", (F.sum("count").over(Window.partitionBy("shard").orderBy("slice")) - F.col("count")).alias("before")))
    rank = F.row_number().over(Window.partitionBy("shard", "slice").orderBy("doc_id", "text_crc32")) - 1
    return put.withColumn("rank", rank).join(before, ["shard", "slice"]).select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("before") + F.col("rank")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(table(spark, sf_dir, "documents"))
