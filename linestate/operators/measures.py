"""How well learned states agree with planted truth, with the theorem of rising scores, and with the Gaussian assumption."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def boundary_recovery(cuts: DataFrame, truth: DataFrame, tolerance: int = 1) -> DataFrame:
    """(series_id, found, true, precision, recall): ends (series_id, t) that lie within `tolerance` ticks of a true one, and the reverse.
    An equi join on every tick within the tolerance; no range join."""

    def near(a: DataFrame, b: DataFrame) -> DataFrame:
        around = b.select("series_id", F.explode(F.sequence(F.col("t") - tolerance, F.col("t") + tolerance)).alias("t")).distinct().withColumn("hit", F.lit(1))
        return a.join(around, ["series_id", "t"], "left").groupBy("series_id").agg(F.count("*").alias("n"), F.avg(F.coalesce("hit", F.lit(0)).cast("double")).alias("share"))

    found, true = near(cuts, truth), near(truth, cuts)
    return found.select("series_id", F.col("n").alias("found"), F.col("share").alias("precision")).join(true.select("series_id", F.col("n").alias("true"), F.col("share").alias("recall")), "series_id")


def label_purity(ticks: DataFrame, truth: DataFrame) -> DataFrame:
    """(series_id, states, purity): the share of ticks (series_id, t, state) that lie in the likeliest true shape of their state."""
    counts = ticks.join(truth.select("series_id", "t", "shape"), ["series_id", "t"]).groupBy("series_id", "state", "shape").agg(F.count("*").alias("n"))
    best = counts.groupBy("series_id", "state").agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    return best.groupBy("series_id").agg(F.count("*").alias("states"), (F.sum("best") / F.sum("n")).alias("purity"))


def ticks_of(assign: DataFrame) -> DataFrame:
    """(series_id, t, state) of every tick of segments."""
    return assign.select("series_id", F.explode(F.sequence("t_start", "t_end")).alias("t"), "state")


def gains(trace: DataFrame) -> DataFrame:
    """Score of each round less that of the round before; never negative without smoothing."""
    w = Window.partitionBy("series_id").orderBy("round")
    return trace.withColumn("gain", F.col("log_score") - F.lag("log_score").over(w)).where("gain is not null").select("series_id", "round", "gain")


def normal_cdf(z: Column) -> Column:
    """Distribution function of the standard normal by a rational approximation (error below 1e-7)."""
    u = F.abs(z)
    k = F.lit(1.0) / (1 + 0.2316419 * u)
    tail = F.exp(-u * u / 2) / 2.5066282746310002 * k * (0.319381530 + k * (-0.356563782 + k * (1.781477937 + k * (-1.821255978 + k * 1.330274429))))
    return F.when(z >= 0, 1 - tail).otherwise(tail)


def gaussian_fit(assign: DataFrame, bins: int = 8) -> DataFrame:
    """For the largest state of each series (the smaller id of equals), how length and slope agree with the fitted normal: n, mean, deviation, skewness, excess
    kurtosis, the largest distance of the distribution functions, and counts in `bins` equal bins over mean +- 3 deviations (outer
    bins are open). Measures are null where all values are equal."""
    sizes = assign.groupBy("series_id", "state").agg(F.count("*").alias("_n"))
    largest = sizes.groupBy("series_id").agg(F.max(F.struct(F.col("_n"), (-F.col("state")).alias("_s"))).alias("_m")).select("series_id", (-F.col("_m._s")).cast("int").alias("state"))
    rows = assign.join(largest, ["series_id", "state"]).select("series_id", "state", F.explode(F.array(F.struct(F.lit("len").alias("what"), F.col("len").cast("double").alias("v")), F.struct(F.lit("slope").alias("what"), F.col("slope").alias("v")))).alias("p")).select("series_id", "state", "p.what", "p.v")
    w = Window.partitionBy("series_id", "what")
    mean, sd = F.avg("v").over(w), F.nullif(F.stddev_pop("v").over(w), F.lit(0.0))
    placed = rows.withColumn("mu", mean).withColumn("sd", sd).withColumn("z", (F.col("v") - F.col("mu")) / F.col("sd"))
    upto, n = F.cume_dist().over(w.orderBy("v")), F.count("*").over(w)
    below = (F.rank().over(w.orderBy("v")) - 1) / n
    cdf = normal_cdf(F.col("z"))
    placed = placed.withColumn("gap", F.greatest(F.abs(upto - cdf), F.abs(below - cdf))).withColumn("bin", F.least(F.greatest(F.floor((F.col("z") + 3) / 6 * bins), F.lit(0)), F.lit(bins - 1)).cast("int"))
    cube = F.pow("z", F.lit(3.0))
    counts = [F.sum((F.col("bin") == k).cast("long")).alias(f"b{k}") for k in range(bins)]
    return placed.groupBy("series_id", "state", "what").agg(F.count("*").alias("n"), F.first("mu").alias("mu"), F.first("sd").alias("sd"), F.avg(cube).alias("skewness"), (F.avg(F.pow("z", F.lit(4.0))) - 3).alias("kurtosis"), F.max("gap").alias("ks"), *counts)
