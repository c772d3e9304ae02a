"""Clusters, model tables and scores as aggregates: the set-at-a-time side of the model, equal to the worker's arithmetic."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.clusters import SLOPE_FLOOR
from ..functions.hmm import VAR_LEN_FLOOR, VAR_SLOPE_FLOOR


def in_order() -> Window:
    return Window.partitionBy("series_id").orderBy("t_start")


def rule_states(segments: DataFrame, short: int = 16, flat: float = 0.005) -> DataFrame:
    """A fixed labelling (sign of slope by length class) that any engine repeats: state 0 to 5."""
    sign = F.when(F.col("slope") > flat, 2).when(F.col("slope") < -flat, 0).otherwise(1)
    return segments.withColumn("state", (sign * 2 + F.when(F.col("len") > short, 1).otherwise(0)).cast("int"))


def spread() -> Column:
    length, slope = F.col("len").cast("double"), F.col("slope")
    return F.var_pop(length) / F.pow(F.avg(length), F.lit(2.0)) + F.var_pop(slope) / F.pow(F.greatest(F.abs(F.avg(slope)), F.lit(SLOPE_FLOOR)), F.lit(2.0))


def relative_error(assign: DataFrame) -> DataFrame:
    return assign.groupBy("series_id", "state").agg(F.count("*").alias("n"), spread().alias("r"))


def successors(assign: DataFrame) -> DataFrame:
    """(series_id, src, dst, cnt, p): how often one state follows another."""
    pairs = assign.select("series_id", F.col("state").alias("src"), F.lead("state").over(in_order()).alias("dst")).where("dst is not null")
    counts = pairs.groupBy("series_id", "src", "dst").agg(F.count("*").alias("cnt"))
    return counts.withColumn("p", F.col("cnt") / F.sum("cnt").over(Window.partitionBy("series_id", "src")))


def successor_entropy(assign: DataFrame) -> DataFrame:
    return successors(assign).groupBy("series_id", "src").agg(F.sum(-F.col("p") * F.ln("p")).alias("i")).withColumnRenamed("src", "state")


def objective(assign: DataFrame, alpha: float, normalised: bool = False) -> DataFrame:
    """(series_id, r, i, f): the sum of each cluster's spread times its size, the mean successor entropy, and their mix. `normalised`
    divides r by the number of lines, so that alpha weighs the same on series of any length (an option of ours)."""
    both = relative_error(assign).join(successor_entropy(assign), ["series_id", "state"], "left")
    share = F.col("n") / F.sum("n").over(Window.partitionBy("series_id"))
    weight = F.col("w") if normalised else F.col("n")
    parts = both.withColumn("w", share).groupBy("series_id").agg(F.sum(weight * F.col("r")).alias("r"), F.sum(F.col("w") * F.coalesce("i", F.lit(0.0))).alias("i"))
    return parts.withColumn("f", alpha * F.col("r") + (1 - alpha) * F.col("i"))


def cluster_sums(assign: DataFrame) -> DataFrame:
    length = F.col("len").cast("double")
    return assign.groupBy("series_id", "state").agg(F.count("*").alias("n"), F.sum(length).alias("s_len"), F.sum(length * length).alias("s_len2"), F.sum("slope").alias("s_slope"), F.sum(F.col("slope") * F.col("slope")).alias("s_slope2"))


def partners(assign: DataFrame, eps_c: float) -> DataFrame:
    """One step of the greedy clustering: for each cluster the one it forms the tightest union with, if that keeps to eps_c.

    The self join is over clusters of one series, a few thousand at most by the micro-cluster rule."""
    sums = cluster_sums(assign)
    a, b = sums.alias("a"), sums.alias("b")
    both = a.join(b, F.col("a.series_id") == F.col("b.series_id")).where("a.state <> b.state")
    s = {k: F.col(f"a.{k}") + F.col(f"b.{k}") for k in ("n", "s_len", "s_len2", "s_slope", "s_slope2")}
    mu_l, mu_s = s["s_len"] / s["n"], s["s_slope"] / s["n"]
    r = F.greatest(s["s_len2"] / s["n"] - mu_l * mu_l, F.lit(0.0)) / (mu_l * mu_l) + F.greatest(s["s_slope2"] / s["n"] - mu_s * mu_s, F.lit(0.0)) / F.pow(F.greatest(F.abs(mu_s), F.lit(SLOPE_FLOOR)), F.lit(2.0))
    priced = both.select(F.col("a.series_id").alias("series_id"), F.col("a.state").alias("state"), F.col("b.state").alias("partner"), r.alias("r"))
    best = priced.groupBy("series_id", "state").agg(F.min(F.struct("r", "partner")).alias("best"))
    return best.where(F.col("best.r") <= eps_c).select("series_id", "state", "best.partner", "best.r")


def micro_clusters(segments: DataFrame, len_step: float = 0.2, slope_step: float = 0.01) -> DataFrame:
    """Five sums of the lines that fall into one cell of a grid over length (logarithmic) and slope, and the cells that follow: all that the
    greedy clustering needs (see `training.cluster_cells`)."""
    length = F.col("len").cast("double")
    cells = segments.withColumn("len_cell", F.floor(F.ln(F.col("len").cast("double")) / len_step)).withColumn("slope_cell", F.floor(F.col("slope") / slope_step))
    w = in_order()
    cells = cells.withColumn("next_len_cell", F.lead("len_cell").over(w)).withColumn("next_slope_cell", F.lead("slope_cell").over(w))
    key = ["series_id", "len_cell", "slope_cell"]
    sums = [F.count("*").alias("n"), F.sum(length).alias("s_len"), F.sum(length * length).alias("s_len2"), F.sum("slope").alias("s_slope"), F.sum(F.col("slope") * F.col("slope")).alias("s_slope2")]
    follow = cells.where("next_len_cell is not null").groupBy(*key, "next_len_cell", "next_slope_cell").agg(F.count("*").alias("cnt")).groupBy(*key).agg(F.sort_array(F.collect_list(F.struct("next_len_cell", "next_slope_cell", "cnt"))).alias("follow"))
    return cells.groupBy(*key).agg(*sums).join(follow, key, "left")


def model_states(assign: DataFrame) -> DataFrame:
    """Gaussians of each state, and the share of series' first lines that it has."""
    first = F.row_number().over(in_order()) == 1
    length = F.col("len").cast("double")
    return assign.withColumn("first", first).groupBy("series_id", "state").agg(F.count("*").alias("n"), F.avg(length).alias("mu_len"), F.greatest(F.var_pop(length), F.lit(VAR_LEN_FLOOR)).alias("var_len"), F.avg("slope").alias("mu_slope"), F.greatest(F.var_pop("slope"), F.lit(VAR_SLOPE_FLOOR)).alias("var_slope"), F.avg(F.col("first").cast("double")).alias("first_share"), F.max(F.col("first").cast("double")).alias("pi"))


def gaussian(v: Column, mu: Column, var: Column) -> Column:
    return -0.5 * ((v - mu) * (v - mu) / var + F.ln(2 * F.pi() * var))


def emission_logp(assign: DataFrame, states: DataFrame) -> DataFrame:
    """Log density of every line under its own state; states are a few rows a series, so their side is small."""
    joined = assign.join(states.select("series_id", "state", "mu_len", "var_len", "mu_slope", "var_slope"), ["series_id", "state"])
    return joined.withColumn("logp", gaussian(F.col("len").cast("double"), F.col("mu_len"), F.col("var_len")) + gaussian(F.col("slope"), F.col("mu_slope"), F.col("var_slope")))


def score_parts(assign: DataFrame) -> DataFrame:
    """(series_id, emitted, moved, log_score) under the model estimated from the assignment itself."""
    emitted = emission_logp(assign, model_states(assign)).groupBy("series_id").agg(F.sum("logp").alias("emitted"))
    moved = successors(assign).groupBy("series_id").agg(F.sum(F.col("cnt") * F.ln("p")).alias("moved"))
    both = emitted.join(moved, "series_id", "left").withColumn("moved", F.coalesce("moved", F.lit(0.0)))
    return both.withColumn("log_score", F.col("emitted") + F.col("moved"))


def residuals(series: DataFrame, assign: DataFrame) -> DataFrame:
    """Mean squared distance per point from each state's mean slope laid through the segment's centre.

    Points find their segment by the block trick: a segment is listed under every block of ticks it touches."""
    block = 64
    blocks = F.sequence(F.floor(F.col("t_start") / block), F.floor(F.col("t_end") / block))
    side = assign.join(model_states(assign).select("series_id", "state", "mu_slope"), ["series_id", "state"]).select("series_id", "t_start", "t_end", "mu_slope", F.explode(blocks).alias("block"))
    inside = series.withColumn("block", F.floor(F.col("t") / block)).join(side, ["series_id", "block"]).where("t between t_start and t_end")
    w = Window.partitionBy("series_id", "t_start")
    r = F.col("x") - F.avg("x").over(w) - F.col("mu_slope") * (F.col("t") - (F.col("t_start") + F.col("t_end")) / 2)
    return inside.withColumn("r", r).groupBy("series_id").agg(F.avg(F.col("r") * F.col("r")).alias("residual"), F.count("*").alias("points"))


def occurrences(assign: DataFrame) -> DataFrame:
    k = F.row_number().over(Window.partitionBy("series_id", "state").orderBy("t_start")).cast("int")
    return assign.select("series_id", "state", k.alias("k"), ((F.col("t_start") + F.col("t_end")) / 2).alias("center"))


def remaining_time(assign: DataFrame) -> DataFrame:
    """For every line, how much longer than it the mean line of its state lasts, one point at least."""
    return assign.join(model_states(assign).select("series_id", "state", "mu_len"), ["series_id", "state"]).select("series_id", "t_start", "state", F.greatest(F.col("mu_len") - F.col("len"), F.lit(1.0)).alias("remaining"))


def freq_ratio(occurred: DataFrame) -> DataFrame:
    """f of every pair of states of one series."""
    m = occurred.groupBy("series_id", "state").agg(F.count("*").alias("m"))
    a, b = m.alias("a"), m.alias("b")
    return a.join(b, F.col("a.series_id") == F.col("b.series_id")).where("a.state < b.state").select("a.series_id", F.col("a.state").alias("s1"), F.col("b.state").alias("s2"), F.col("a.m").alias("m1"), F.col("b.m").alias("m2"), (F.least("a.m", "b.m") / F.greatest("a.m", "b.m")).alias("f"))


def lagged_rule(x_occ: DataFrame, y_occ: DataFrame, max_lag: int, pairs: DataFrame | None = None) -> DataFrame:
    """Share of occurrences of a pattern that another pattern follows within max_lag.

    pairs: (x_id, y_id) of the series to compare; by default a series with itself. Only these meet, in an equi join on both series and
    on blocks of max_lag ticks, so one popular block does not bring all series together."""
    if pairs is None:
        pairs = x_occ.select(F.col("series_id").alias("x_id"), F.col("series_id").alias("y_id")).distinct()
    x = x_occ.select(F.col("series_id").alias("x_id"), F.col("state").alias("x_state"), F.col("k").alias("x_k"), F.col("center").alias("cx"))
    x = x.join(pairs, "x_id").withColumn("block", F.explode(F.array(F.floor(F.col("cx") / max_lag), F.floor(F.col("cx") / max_lag) + 1)))
    y = y_occ.select(F.col("series_id").alias("y_id"), F.col("state").alias("y_state"), F.col("center").alias("cy")).withColumn("block", F.floor(F.col("cy") / max_lag))
    met = x.join(y, ["y_id", "block"]).where((F.col("cy") > F.col("cx")) & (F.col("cy") <= F.col("cx") + max_lag))
    hits = met.groupBy("x_id", "x_state", "x_k", "y_id", "y_state").agg(F.lit(1).alias("hit")).groupBy("x_id", "x_state", "y_id", "y_state").agg(F.count("*").alias("hits"))
    total = x_occ.groupBy(F.col("series_id").alias("x_id"), F.col("state").alias("x_state")).agg(F.count("*").alias("total"))
    return hits.join(total, ["x_id", "x_state"]).select("x_id", "x_state", "y_id", "y_state", "hits", "total", (F.col("hits") / F.col("total")).alias("confidence"))
