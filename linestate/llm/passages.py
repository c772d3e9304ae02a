"""Operator 6, the rest: passages of more than 50 words that repeat, after the windows of three lines.

Windows of three lines miss documents of fewer lines and passages of one or two lines between differing neighbours. Here every run
of 51 words is a window, whatever the lines. The first occurrence is the one with the smallest (doc_id, text hash, word number);
every later one covers its 51 words, and covered words go, with what lies between them. Windows are those of the texts as they
come in: what moves together where a passage went is not searched again.

A row for each word would be too many. Of the 44 runs of 8 words in a window the one of smallest hash is its anchor; equal windows have
equal anchors, so only windows around anchors that repeat can repeat, and only these become rows. Texts that several documents share
are searched once: all windows of the later copies have an earlier occurrence, so that these lose all words if they have 51.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import line_dedup
from .common import SPACE, stored, table

RUN, GRAM = 51, 8
WORD = r"[^\x20\x09-\x0D]+"


def hashed_words(text: Column) -> Column:
    return F.transform(F.filter(F.split(text, SPACE), lambda x: x != ""), lambda x: F.xxhash64(x))


def grams(words: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n word hashes."""
    out = np.zeros(len(words) - n + 1, np.uint64)
    for j in range(n):
        out = out * np.uint64(0x9E3779B97F4A7C15) + words[j : j + len(out)]
    out = (out ^ (out >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return out ^ (out >> np.uint64(29))


def anchor_places(hashes: np.ndarray, size: int, block: int = 20_000) -> np.ndarray:
    """Places of the smallest hash, the first of equals, of every `size` consecutive ones."""
    views = np.lib.stride_tricks.sliding_window_view(hashes, size)
    return np.unique(np.concatenate([views[k : k + block].argmin(axis=1) + np.arange(k, min(k + block, len(views))) for k in range(0, len(views), block)]))


def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        rows = []
        for key, words in zip(b.column("key").to_pylist(), b.column("words"), strict=True):
            if len(words.values) >= RUN:
                found = grams(words.values.to_numpy().view(np.uint64), GRAM)
                at = anchor_places(found, RUN - GRAM + 1)
                rows.append((np.full(len(at), key), at, found[at].view(np.int64)))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).astype(np.int64)) for x in zip(*rows, strict=True)], names=["key", "at", "h"])


def windows_around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for key, words, spots in zip(b.column("key").to_pylist(), b.column("words"), b.column("spots"), strict=True):
            found = grams(words.values.to_numpy().view(np.uint64), RUN)
            near = np.zeros(len(found) + 1, np.int64)
            p = spots.values.to_numpy()
            np.add.at(near, np.clip(p - (RUN - GRAM), 0, len(found)), 1)
            np.add.at(near, np.clip(p + 1, 0, len(found)), -1)
            at = np.flatnonzero(near.cumsum()[:-1] > 0)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), key, np.int64)), pa.array(at), pa.array(found[at].view(np.int64))], names=["key", "at", "h"])


def covered(docs: DataFrame) -> DataFrame:
    """(key, owner, covered): for texts that several documents share the first of these; for texts with later windows their starts."""
    keyed = docs.where("text is not null").select("doc_id", F.xxhash64("text").alias("key"), "text")
    place = F.struct(F.col("doc_id").isNotNull().alias("known"), F.col("doc_id"))
    spots = stored(keyed.select("key", hashed_words(F.col("text")).alias("words")).mapInArrow(anchors, "key long, at long, h long"), "passage-anchors")
    # one text under several documents is one; an anchor may also repeat inside a text
    own = spots.select("h", "key", F.struct("key", "at").alias("place")).groupBy("h").agg(F.min("place").alias("a"), F.max("place").alias("b"))
    spots = stored(spots.join(own.where("a <> b").select("h"), "h").groupBy("key").agg(F.collect_set("at").alias("spots")), "passage-spots")
    some = keyed.join(spots, "key").groupBy("key").agg(F.first("text").alias("text"), F.first("spots").alias("spots"), F.min(place).alias("owner"))
    some = stored(some, "passage-texts")
    found = some.select("key", hashed_words(F.col("text")).alias("words"), "spots").mapInArrow(windows_around, "key long, at long, h long")
    found = stored(found.join(some.select("key", "owner"), "key"), "passage-windows")
    where = F.struct("owner", "key", "at")
    firsts = found.groupBy("h").agg(F.min(where).alias("first"), F.count("*").alias("n")).where("n > 1").select("h", "first")
    later = found.join(firsts, "h").where(where != F.col("first")).groupBy("key").agg(F.collect_set("at").alias("covered"))
    shared = keyed.groupBy("key").agg(F.min(place).alias("owner"), F.max(place).alias("last")).where("owner <> last").select("key", "owner")
    return shared.join(later, "key", "full")


def cut(texts: pd.Series, starts: pd.Series, whole: pd.Series) -> pd.DataFrame:
    """Texts without the words of the windows at `starts`, or without any words; n words went."""
    rows = []
    for text, at, all_ in zip(texts, starts, whole, strict=True):
        if text is None:
            rows.append((None, 0))
            continue
        spans = [m.span() for m in re.finditer(WORD, text)]
        gone = np.zeros(len(spans), bool)
        if all_:
            gone[:] = len(spans) >= RUN
        elif at is not None:
            for k in at:
                gone[k : k + RUN] = True
        edges = np.flatnonzero(np.diff(np.concatenate([[False], gone, [False]]).astype(int)))
        parts, done = [], 0
        for a, b in zip(edges[::2], edges[1::2], strict=True):
            parts.append(text[done : spans[a][0]])
            done = spans[b - 1][1]
        rows.append(("".join([*parts, text[done:]]), int(gone.sum())))
    return pd.DataFrame(rows, columns=["text", "n"])


def deduplicated(docs: DataFrame) -> DataFrame:
    """All rows (doc_id, text, and others) with text rewritten and n_words_removed added."""
    cover = stored(covered(docs.select("doc_id", "text")), "passage-cover")
    rows = docs.withColumn("_key", F.xxhash64("text")).join(cover.withColumnRenamed("key", "_key"), "_key", "left")
    here = F.struct(F.col("doc_id").isNotNull().alias("known"), F.col("doc_id"))
    whole = F.col("owner").isNotNull() & ~here.eqNullSafe(F.col("owner"))
    touched = F.col("covered").isNotNull() | whole
    rows = rows.withColumn("_cut", F.pandas_udf(cut, "text string, n int")(F.when(touched, F.col("text")), "covered", whole))
    return rows.select(*(F.coalesce("_cut.text", "text").alias("text") if c == "text" else F.col(c) for c in docs.columns), F.col("_cut.n").cast("long").alias("n_words_removed"))


def op6_passage_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op6_line_dedup, then passages of more than 50 words."""
    lines = line_dedup.deduplicated(table(spark, sf_dir, "documents").select("doc_id", "text"))
    found = deduplicated(stored(lines, "passage-lines"))
    return found.select("doc_id", "n_lines", "n_removed", "n_words_removed", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"))
