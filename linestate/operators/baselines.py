"""Value states, moments, as-of and interval joins: what the other methods and reports need beside the model."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def value_states(series: DataFrame, bins: int) -> DataFrame:
    """Single values as states: how uncertain the next bin is, for each bin of a [0, 1] series."""
    w = Window.partitionBy("series_id").orderBy("t")
    binned = series.withColumn("src", F.least(F.greatest(F.floor(F.col("x") * bins), F.lit(0)), F.lit(bins - 1)).cast("int"))
    counts = binned.withColumn("dst", F.lead("src").over(w)).where("dst is not null").groupBy("series_id", "src", "dst").agg(F.count("*").alias("n"))
    p = F.col("n") / F.sum("n").over(Window.partitionBy("series_id", "src"))
    return counts.withColumn("p", p).groupBy("series_id", "src").agg(F.sum("n").alias("n"), F.sum(-F.col("p") * F.ln("p")).alias("entropy"))


def lag_moments(series: DataFrame) -> DataFrame:
    """What the normal equations of a second-order autoregression need."""
    w = Window.partitionBy("series_id").orderBy("t")
    rows = series.withColumn("l1", F.lag("x", 1).over(w)).withColumn("l2", F.lag("x", 2).over(w)).where("l2 is not null")
    return rows.groupBy("series_id").agg(F.covar_pop("x", "l1").alias("c1"), F.covar_pop("x", "l2").alias("c2"), F.covar_pop("l1", "l2").alias("c12"), F.var_pop("l1").alias("v1"))


def gaussian_check(assign: DataFrame) -> DataFrame:
    """Mean, deviation and the count within one deviation of the slopes of each state of more than two lines."""
    w = Window.partitionBy("series_id", "state")
    rows = assign.withColumn("m", F.avg("slope").over(w)).withColumn("s", F.stddev_pop("slope").over(w))
    inside = (F.abs(F.col("slope") - F.col("m")) <= F.col("s")).cast("long")
    return rows.groupBy("series_id", "state").agg(F.count("*").alias("n"), F.avg("slope").alias("mu"), F.stddev_pop("slope").alias("sd"), F.sum(inside).alias("within_one")).where("n > 2")


def as_of(asked: DataFrame, assign: DataFrame) -> DataFrame:
    """The state that holds at each asked tick: a union and a running last value, no range join."""
    facts = assign.select("series_id", F.col("t_start").alias("at"), F.lit(0).alias("kind"), F.struct(F.col("state"), F.col("t_start").alias("since")).alias("fact"), F.lit(None).cast("long").alias("t0"))
    questions = asked.select("series_id", F.col("t0").alias("at"), F.lit(1).alias("kind"), F.lit(None).cast(facts.schema["fact"].dataType).alias("fact"), "t0")
    w = Window.partitionBy("series_id").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0)
    answered = facts.unionByName(questions).withColumn("fact", F.last("fact", True).over(w)).where("kind = 1")
    return answered.select("series_id", "t0", "fact.state", "fact.since")


def followed_by(events: DataFrame, first: str, then: str, seconds: int) -> DataFrame:
    """Events of one type that another type of the same user follows within a time, by day. The next one is a running last value from
    the end; at one instant the follower comes after the event on that way, so that it is not seen."""
    back = Window.partitionBy("user_id").orderBy(F.desc("ts"), F.col("event_type") == then).rowsBetween(Window.unboundedPreceding, 0)
    coming = F.last(F.when(F.col("event_type") == then, F.col("ts")), True).over(back)
    rows = events.select("user_id", "ts", "event_type", coming.alias("next")).where(F.col("event_type") == first)
    # an event at the very same instant does not count
    near = rows.where((F.col("next") > F.col("ts")) & (F.expr("timestampdiff(MICROSECOND, ts, next)") <= seconds * 1_000_000))
    return near.groupBy(F.expr("CAST(floor(timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) / 86400) AS BIGINT)").alias("day")).agg(F.count("*").alias("n"))
