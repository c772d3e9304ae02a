"""Canonical series (series_id, t, x) out of the tables: resample, fill, scale, accumulate.

Ticks come from time arithmetic; the heavy table is aggregated before anything is windowed, and windows are by series_id.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import table

TRAIN = 2000
#: Kinds of the planted cycles: (ticks, step) one after another, 48 ticks in all.
SHAPE_A = ((12, 0.04), (24, -0.02), (12, 0.0))
SHAPE_B = ((24, 0.02), (12, -0.04), (12, 0.0))
PARTNER_A = ((24, 0.02), (12, -0.04), (12, 0.0))
PARTNER_B = ((16, 0.03), (20, -0.024), (12, 0.0))


def tick(ts: str, origin: str, unit: str, width: int) -> Column:
    """0-based number of the interval of `width` units since origin."""
    return F.expr(f"CAST(floor(timestampdiff({unit}, TIMESTAMP_NTZ'{origin}', {ts}) / {width}) AS BIGINT)")


def filled(sparse: DataFrame, ticks: int | None = None) -> DataFrame:
    """Every tick from 1 on of every series, x null where there is none. The end is the last tick of any series, read off the data, or
    `ticks` if the data end before it; no tick is left out. Each row lists the ticks up to the next one of its series, so the
    calendar is neither joined nor sent."""
    w = Window.partitionBy("series_id").orderBy("t")
    last = F.lit(max(sparse.agg(F.max("t")).first()[0] or 0, ticks or 0)).cast("long")  # one number
    rows = sparse.select("series_id", F.col("t").cast("long").alias("t"), "x", F.lag("t").over(w).alias("_before"), F.lead("t").over(w).alias("_next"))
    first = F.when(F.col("_before").isNull(), F.lit(1).cast("long")).otherwise(F.col("t"))
    upto = F.greatest(F.coalesce(F.col("_next") - 1, last).cast("long"), F.col("t"))
    listed = rows.select("series_id", F.col("t").alias("_t"), F.col("x").alias("_x"), F.explode(F.sequence(first, upto)).alias("t"))
    return listed.select("series_id", "t", F.when(F.col("t") == F.col("_t"), F.col("_x")).alias("x"))


def fill_linear(sparse: DataFrame, ticks: int | None = None) -> DataFrame:
    """All ticks of every series; gaps by the line between neighbours, ends by the nearest value. What comes next is a running last
    value from the end, so the work is linear in the ticks."""
    full = filled(sparse, ticks)
    back = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    ahead = Window.partitionBy("series_id").orderBy(F.desc("t")).rowsBetween(Window.unboundedPreceding, 0)
    known = F.when(F.col("x").isNotNull(), F.col("t"))
    full = full.select("series_id", "t", "x", F.last("x", True).over(back).alias("x0"), F.last(known, True).over(back).alias("t0"), F.last("x", True).over(ahead).alias("x1"), F.last(known, True).over(ahead).alias("t1"))
    between = F.col("x0") + (F.col("x1") - F.col("x0")) * (F.col("t") - F.col("t0")) / F.nullif(F.col("t1") - F.col("t0"), F.lit(0))
    return full.select("series_id", "t", F.coalesce("x", between, "x0", "x1").alias("x"))


def fill_zero(sparse: DataFrame, ticks: int | None = None) -> DataFrame:
    return filled(sparse, ticks).select("series_id", "t", F.coalesce("x", F.lit(0.0)).alias("x"))


def fill_previous(sparse: DataFrame, ticks: int | None = None) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return filled(sparse, ticks).select("series_id", "t", F.last("x", True).over(w).alias("x"))


def walk(series: DataFrame, train: int = TRAIN) -> DataFrame:
    """Running sum of deviations from the mean of the training part."""
    w = Window.partitionBy("series_id")
    mean = F.avg(F.when(F.col("t") <= train, F.col("x"))).over(w)
    deviation = series.withColumn("x", F.col("x") - mean)
    return deviation.withColumn("x", F.sum("x").over(w.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)))


def normalise(series: DataFrame, train: int = TRAIN) -> DataFrame:
    """To [0, 1] by the limits of the training part."""
    w = Window.partitionBy("series_id")
    part = F.when(F.col("t") <= train, F.col("x"))
    lo, hi = F.min(part).over(w), F.max(part).over(w)
    return series.withColumn("x", (F.col("x") - lo) / F.nullif(hi - lo, F.lit(0.0)))


def ev15_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select("ts", "value")
    return events.groupBy((tick("ts", "2024-01-01 00:00:00", "SECOND", 900) + 1).alias("t")).agg(F.avg("value").alias("x")).select(F.lit("ev15").alias("series_id"), "t", "x")


def ev15(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fill_linear(ev15_sparse(spark, sf_dir), 2880)


def named(series: DataFrame, name: str) -> DataFrame:
    return series.withColumn("series_id", F.lit(name))


def ev15_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return named(walk(ev15(spark, sf_dir)), "ev15_walk")


def ev60_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select("ts", "value", "event_type")
    hours = events.groupBy(F.concat(F.lit("ev60_"), "event_type").alias("series_id"), (tick("ts", "2024-01-01 00:00:00", "SECOND", 3600) + 1).alias("t")).agg(F.avg("value").alias("x"))
    return fill_linear(hours, 720)


def od_day_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderdate", "o_totalprice")
    days = orders.groupBy((tick("o_orderdate", "1995-01-01 00:00:00", "DAY", 1) + 1).alias("t")).agg(F.sum("o_totalprice").alias("x")).select(F.lit("od_day_walk").alias("series_id"), "t", "x")
    return walk(fill_zero(days, 2405))


def od_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily sums of nations 0 to 11; orders meet customers in a shuffle or a broadcast, as sizes have it."""
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").where("c_nationkey between 0 and 11")
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_totalprice")
    joined = orders.join(customer, orders.o_custkey == customer.c_custkey)
    days = joined.groupBy(F.concat(F.lit("nation_"), F.lpad(F.col("c_nationkey").cast("string"), 2, "0")).alias("series_id"), (tick("o_orderdate", "1995-01-01 00:00:00", "DAY", 1) + 1).alias("t")).agg(F.sum("o_totalprice").alias("x"))
    return fill_zero(days, 2405)


def od_nation_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return walk(od_nation(spark, sf_dir))


def li_ship(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = table(spark, sf_dir, "lineitem").select("l_shipdate", "l_quantity")
    days = items.groupBy((tick("l_shipdate", "1995-01-02 00:00:00", "DAY", 1) + 1).alias("t")).agg(F.sum("l_quantity").alias("x")).select(F.lit("li_ship").alias("series_id"), "t", "x")
    return fill_zero(days, 2499)


def part_saw(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.lit("part_saw").alias("series_id"), (F.col("p_partkey") + 1).alias("t"), F.col("p_retailprice").alias("x"))


def vec64(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").select(F.concat(F.lit("vec_"), F.col("vec_id").cast("string")).alias("series_id"), F.posexplode("embedding").alias("p", "v"))
    return e.select("series_id", (F.col("p") + 1).cast("long").alias("t"), F.col("v").cast("double").alias("x"))


def step_of(p: Column, shape: tuple) -> Column:
    out, at = F.lit(0.0), sum(n for n, _ in shape)
    for n, step in reversed(shape):
        at -= n
        out = F.when(p < at + n, F.lit(step)).otherwise(out)
    return out


def planted(spark: SparkSession, sf_dir: str, name: str = "planted", shapes=(SHAPE_A, SHAPE_B), shift: int = 0) -> DataFrame:
    """2,400 ticks of known cycles with a little noise from ev15; `shift` delays the cycles."""
    c = F.floor((F.col("t") - 1 - shift) / 48).cast("long")
    p = F.pmod(F.col("t") - 1 - shift, F.lit(48))
    first = F.pmod(F.pmod(c * 37, F.lit(101)), F.lit(10)) < 7
    base = ev15(spark, sf_dir).where("t <= 2400")
    step = F.when(F.col("t") <= shift, 0.0).otherwise(F.when(first, step_of(p, shapes[0])).otherwise(step_of(p, shapes[1])))
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    return base.withColumn("step", step).select(F.lit(name).alias("series_id"), "t", (F.sum("step").over(w) + 0.01 * (F.col("x") - 50) / 50).alias("x"))


def planted_partner(spark: SparkSession, sf_dir: str) -> DataFrame:
    return planted(spark, sf_dir, "planted_partner", (PARTNER_A, PARTNER_B), 5)


def lengths_by_turn(spark: SparkSession, sf_dir: str) -> DataFrame:
    talk = table(spark, sf_dir, "conversations")
    return talk.select(F.concat(F.lit("conv_"), F.col("conv_id").cast("string")).alias("series_id"), (F.col("turn") + 1).alias("t"), F.length("text").cast("double").alias("x"))


def document_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("source").orderBy("doc_id")
    return table(spark, sf_dir, "documents").select(F.concat(F.lit("doc_"), "source").alias("series_id"), F.row_number().over(w).cast("long").alias("t"), F.col("n_chars").cast("double").alias("x"))


CANONICAL = {"ev15": ev15, "ev15_walk": ev15_walk, "ev60_type": ev60_type, "od_day_walk": od_day_walk, "od_nation_walk": od_nation_walk, "li_ship": li_ship, "part_saw": part_saw, "vec64": vec64, "planted": planted, "planted_partner": planted_partner}
