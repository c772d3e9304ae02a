"""Pattern correlation between series, and classic measures beside it."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import forecast


def centre_lists(occurred: DataFrame) -> DataFrame:
    """(series_id, state, centres): one sorted array for each pattern."""
    return occurred.groupBy("series_id", "state").agg(F.sort_array(F.collect_list("center")).alias("centres"))


def model_occurrences(models: DataFrame) -> DataFrame:
    """Centres of the segments of each state on the training part of model rows."""
    cut = F.posexplode(F.arrays_zip("cuts", "path"))
    rows = models.select("series_id", "cuts", cut.alias("i", "s"))
    begin = F.when(F.col("i") > 0, F.element_at("cuts", F.col("i"))).otherwise(F.lit(0)) + 1
    return rows.select("series_id", F.col("s.path").alias("state"), ((begin + F.col("s.cuts")) / 2).alias("center"))


#: Patterns of a reference that are sent to every task; more of them meet the others in a shuffle.
SENT = 10_000


def gap_measure(delay: str = "printed"):
    """Least mean squared gap of two arrays of centres, as a column function."""

    def match(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([forecast.gap_match(np.array(x), np.array(y), delay) for x, y in zip(a, b, strict=True)])

    return F.pandas_udf(match, "double")


def own_pairs(lists: DataFrame, delay: str = "printed") -> DataFrame:
    """f, g and GC for every pair of patterns of one series."""
    a = lists.select("series_id", F.col("state").alias("s1"), F.col("centres").alias("c1"))
    b = lists.select("series_id", F.col("state").alias("s2"), F.col("centres").alias("c2"))
    m1, m2 = F.size("c1"), F.size("c2")
    rows = a.join(b, "series_id").where("s1 < s2").withColumn("m1", m1).withColumn("m2", m2).withColumn("f", F.least(m1, m2) / F.greatest(m1, m2)).withColumn("g", gap_measure(delay)("c1", "c2"))
    return rows.select("series_id", "s1", "s2", "m1", "m2", "f", "g", (F.col("g") / F.col("f")).alias("gc"))


def pattern_pairs(lists: DataFrame, ref_id: str, delay: str = "printed") -> DataFrame:
    """f, g and GC for every pair of a pattern of the reference and one of another series. Up to SENT patterns of the reference are sent
    along; more are dealt by a salt, every other pattern once for each salt."""
    match = gap_measure(delay)
    ref = lists.where(F.col("series_id") == ref_id).select(F.col("series_id").alias("ref_id"), F.col("state").alias("ref_state"), F.col("centres").alias("c1"))
    other = lists.where(F.col("series_id") != ref_id).select(F.col("series_id").alias("other_id"), F.col("state").alias("other_state"), F.col("centres").alias("c2"))
    m1, m2 = F.size("c1"), F.size("c2")
    if ref.limit(SENT + 1).count() <= SENT:
        met = other.crossJoin(F.broadcast(ref))
    else:
        salts = max(1, int(lists.sparkSession.conf.get("spark.sql.shuffle.partitions", "200")))
        salted = ref.withColumn("_salt", F.pmod(F.xxhash64("ref_state"), F.lit(salts)))
        met = other.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long")))).join(salted, "_salt").drop("_salt")
    rows = met.withColumn("m1", m1).withColumn("m2", m2).withColumn("f", F.least(m1, m2) / F.greatest(m1, m2)).withColumn("g", match("c1", "c2"))
    return rows.select("ref_id", "ref_state", "other_id", "other_state", "m1", "m2", "f", "g", (F.col("g") / F.col("f")).alias("gc"))


def summary(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("ref_id", "other_id").agg(F.min("gc").alias("min_gc"), F.avg("gc").alias("mean_gc"), F.count("*").alias("pairs"))


def pearson(series: DataFrame, ref_id: str) -> DataFrame:
    """Correlation and Euclidean distance of every series with the reference."""
    ref = series.where(F.col("series_id") == ref_id).select("t", F.col("x").alias("x0"))
    both = series.where(F.col("series_id") != ref_id).join(ref, "t")
    return both.groupBy("series_id").agg(F.corr("x", "x0").alias("corr"), F.sqrt(F.sum((F.col("x") - F.col("x0")) ** 2)).alias("distance"), F.count("*").alias("n"))


def lagged_corr(series: DataFrame, ref_id: str, lags: tuple) -> DataFrame:
    ref = series.where(F.col("series_id") == ref_id).select("t", F.col("x").alias("x0")).withColumn("lag", F.explode(F.array(*map(F.lit, lags)))).withColumn("t", F.col("t") + F.col("lag"))
    return series.where(F.col("series_id") != ref_id).join(ref, "t").groupBy("series_id", "lag").agg(F.corr("x", "x0").alias("corr"))


def dtw(series: DataFrame, ref_id: str, band: int = 10) -> DataFrame:
    """Warping distance to the reference; the reference travels with the plan as one row of a bounded array."""
    lists = series.groupBy("series_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "x"))), lambda s: s["x"]).alias("v"))
    ref = F.broadcast(lists.where(F.col("series_id") == ref_id).select(F.col("v").alias("v0")))

    @F.pandas_udf("double")
    def distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([forecast.dtw(x, y, band) for x, y in zip(a, b, strict=True)])

    return lists.where(F.col("series_id") != ref_id).crossJoin(ref).select("series_id", distance("v", "v0").alias("dtw"))


def word_symbols(series: DataFrame, frame: int = 8, letters: int = 4) -> DataFrame:
    """Means of frames of equal length, then a letter by equal-width bins of the series' range."""
    from pyspark.sql import Window

    frames = series.groupBy("series_id", F.floor((F.col("t") - 1) / frame).alias("w")).agg(F.avg("x").alias("mean"))
    w = Window.partitionBy("series_id")
    lo, hi = F.min("mean").over(w), F.max("mean").over(w)
    bin_ = F.least(F.floor((F.col("mean") - lo) / F.nullif(hi - lo, F.lit(0.0)) * letters), F.lit(letters - 1))
    return frames.select("series_id", "w", F.coalesce(bin_, F.lit(0)).cast("int").alias("letter"))


def frequent_words(symbols: DataFrame, k: int = 3, least: int = 2) -> DataFrame:
    from pyspark.sql import Window

    w = Window.partitionBy("series_id").orderBy("w").rowsBetween(0, k - 1)
    words = symbols.select("series_id", F.collect_list(F.col("letter").cast("string")).over(w).alias("word")).where(F.size("word") == k)
    return words.groupBy("series_id", F.array_join("word", "").alias("word")).agg(F.count("*").alias("n")).where(F.col("n") >= least)
