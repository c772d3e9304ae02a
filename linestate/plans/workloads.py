"""The experiments, each a function of a table folder that returns its result table."""

from __future__ import annotations

import uuid
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import hmm
from ..functions.clusters import objective
from ..operators import correlation as C
from ..operators import measures as M
from ..operators import prediction as P
from ..operators import series as R
from ..operators import surface
from ..operators import training as T
from ..sources.scratch import shared_dir, stored
from ..sources.tables import event_stream, table
from ..streaming.monitor import OUT, online

#: (eps_r, eps_c, eps_r sweep) by series.
PARAMETERS = {"planted": (0.05, 0.1, (0.002, 0.01, 0.05, 0.2, 1.0)), "ev15_walk": (0.01, 0.3, (0.002, 0.005, 0.01, 0.02, 0.05)), "od_day_walk": (0.005, 0.3, (0.001, 0.002, 0.005, 0.01, 0.02))}
EPS_C = (0.05, 0.1, 0.2, 0.4, 0.8)
SELECTS = (0.05, 0.1, 0.5, 1.0)


EPS_R, EPS_CLUSTER = {k: v[0] for k, v in PARAMETERS.items()}, {k: v[1] for k, v in PARAMETERS.items()}


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def three(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three series in one table, built once."""
    return stored(union([R.CANONICAL[name](spark, sf_dir) for name in PARAMETERS]))


def train_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """States of the refined model of the planted series."""
    return T.states_of(T.train(R.planted(spark, sf_dir), *PARAMETERS["planted"][:2]))


def refine_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.trace(three(spark, sf_dir), EPS_R, EPS_CLUSTER)


def round_gains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gain of each round of refinement; none is negative."""
    return M.gains(refine_trace(spark, sf_dir))


def decode_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = R.planted(spark, sf_dir)
    return T.decode(s, stored(T.train(s, *PARAMETERS["planted"][:2])), PARAMETERS["planted"][0])


def decode_in_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """decode_planted with no worker holding more than 480 points: seams at whole cycles."""
    s = R.planted(spark, sf_dir)
    return T.decode_chunked(s, T.train(s, *PARAMETERS["planted"][:2]), PARAMETERS["planted"][0], 480)


def w1_runtime(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds and work of training by share of candidates and pruning, on the event walk and on the planted series; factored, and at
    the smaller shares as printed too."""
    names = ("ev15_walk", "planted")
    series = union([R.CANONICAL[x](spark, sf_dir) for x in names])
    choices = [(n, p, True) for n in SELECTS for p in ("none", "reach", "reach+bound")] + [(n, p, False) for n in SELECTS[:2] for p in ("none", "reach")]
    return T.costs(series, EPS_R, EPS_CLUSTER, choices)


def tab1_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w1_runtime as one row for each series and pruning, with seconds and line fits by share of candidates."""
    rows = w1_runtime(spark, sf_dir).where("factored").withColumn("share", F.concat(F.lit("n"), F.regexp_replace(F.format_number("n_select", 2), r"\.", "_")))
    return rows.groupBy("series_id", "prune").pivot("share", [f"n{x:.2f}".replace(".", "_") for x in SELECTS]).agg(F.first("seconds").alias("seconds"), F.first("line_fits").alias("line_fits"))


def sweep(series: DataFrame, choices: dict[str, list[tuple[float, float, float]]], train_points: int = 2000) -> DataFrame:
    """Score, residual, entropy, lines and states of training for each (eps_r, eps_c, n_select) of a series; a task for each choice.
    Series travel as arrays, one row a choice."""
    settings = F.broadcast(series.sparkSession.createDataFrame([(k, *map(float, c)) for k, v in choices.items() for c in v], "series_id string, eps_r double, eps_c double, n_select double"))  # a literal

    def run(frames):
        for pdf in frames:
            rows = []
            for _, r in pdf.iterrows():
                x = np.asarray(r["values"], float)
                found = hmm.train(x, r["eps_r"], r["eps_c"], r["n_select"])
                length, slope, _, _ = hmm.lines_of(x, found.cuts)
                _, entropy, _ = objective(length, slope, found.states, 0.5)
                rows.append({"series_id": r["series_id"], "eps_r": r["eps_r"], "eps_c": r["eps_c"], "n_select": r["n_select"], "log_score": found.trace[-1]["log_score"], "residual": hmm.residual_per_point(x, found.cuts, found.states, found.model), "entropy": entropy, "m": len(found.cuts), "k": found.model.k})
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in SWEPT.split(", ")])

    return T.dealt(T.arrays(series, train_points).join(settings, "series_id"), "series_id", "eps_r", "eps_c", "n_select").mapInPandas(run, SWEPT)


SWEPT = "series_id string, eps_r double, eps_c double, n_select double, log_score double, residual double, entropy double, m int, k int"


def w2_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score by share of candidates."""
    return sweep(three(spark, sf_dir), {k: [(*v[:2], n) for n in (0.02, 0.05, 0.1, 0.2, 0.5, 1.0)] for k, v in PARAMETERS.items()})


def w3_eps_r(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Residual and entropy by the bound of a line's error."""
    return sweep(three(spark, sf_dir), {k: [(e, v[1], 0.1) for e in v[2]] for k, v in PARAMETERS.items()})


def w4_eps_c(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Residual and entropy by the bound of a cluster's spread."""
    return sweep(three(spark, sf_dir), {k: [(v[0], e, 0.1) for e in EPS_C] for k, v in PARAMETERS.items()})


def both_models(series: DataFrame, what: str, eps_r=None, eps_c=None) -> DataFrame:
    """Predictions of the refined and the cluster-only model of one training."""
    return P.forecasts(series, T.train(series, eps_r or EPS_R, eps_c or EPS_CLUSTER, refined=None), eps_r or EPS_R, what)


def w5_trend(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Relative trend error by gap, refined against cluster-only."""
    return P.errors(both_models(three(spark, sf_dir), "trend"), "trend")


def w6_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of up or down, against window regression and chance; with the sawtooth, whose long ramps suit the regression (its test
    part is empty below 2,160 parts)."""
    eps_r, eps_c = EPS_R | {"part_saw": 0.01}, EPS_CLUSTER | {"part_saw": 0.3}
    s = stored(three(spark, sf_dir).unionByName(R.part_saw(spark, sf_dir)))
    return P.errors(union([both_models(s, "direction", eps_r, eps_c), P.regression_direction(s), P.random_direction(s)]), "direction")


def w7_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Relative error of values by horizon, against window regression, a regression tree, a regression for each horizon, autoregression and persistence."""
    s = three(spark, sf_dir)
    rows = [both_models(s, "values")]
    for name in PARAMETERS:
        scaled = stored(R.normalise(s.where(F.col("series_id") == name)))
        rows += [P.lr_values(scaled), P.persistence_values(scaled), P.ar_predictions(scaled), P.tree_values(scaled), P.direct_values(scaled)]
    return P.errors(union(rows))


def state_recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How well both models of the planted series find its true ends (within a tick) and shapes."""
    t = F.col("t")
    c, p = F.floor((t - 1) / 48), F.pmod(t - 1, F.lit(48))
    first = F.pmod(F.pmod(c * 37, F.lit(101)), F.lit(10)) < 7
    shape = F.when(first, F.when(p < 12, 0).when(p < 36, 1).otherwise(4)).otherwise(F.when(p < 24, 2).when(p < 36, 3).otherwise(4))
    end = (p == 47) | (p == 35) | (p == F.when(first, 11).otherwise(23))
    truth = spark.range(1, R.TRAIN + 1).select(F.lit("planted").alias("series_id"), F.col("id").alias("t")).withColumn("shape", shape).withColumn("end", end)
    series = stored(R.planted(spark, sf_dir))
    models = stored(T.train(series, *PARAMETERS["planted"][:2], refined=None))
    out = []
    for method in ("refined", "cluster_only"):
        found = stored(T.trained_lines(series, models.where(F.col("method") == method)))
        # the end of the training part is given, not found
        ends, true = (x.where(F.col("t") < R.TRAIN) for x in (found.select("series_id", F.col("t_end").alias("t")), truth.where("end").select("series_id", "t")))
        out.append(M.boundary_recovery(ends, true).join(M.label_purity(M.ticks_of(found), truth), "series_id").withColumn("method", F.lit(method)))
    return union(out)


def w9_distribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length and slope of the largest learned cluster of both walks against the fitted normal."""
    s = three(spark, sf_dir).where("series_id <> 'planted'")
    return M.gaussian_fit(T.trained_lines(s, T.train(s, EPS_R, EPS_CLUSTER, refined=False)))


def rt_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return P.tree_values(R.normalise(R.planted(spark, sf_dir)))


def direct_lr_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return P.direct_values(stored(R.normalise(R.planted(spark, sf_dir))))


def state_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From each state of the planted model the states that follow over 40 ticks, by the table function in SQL."""
    surface.register(spark)
    T.train(R.planted(spark, sf_dir), *PARAMETERS["planted"][:2]).createOrReplaceTempView("linestate_models")
    starts = "(SELECT struct(*) AS model, explode(sequence(0, size(mu_len) - 1)) AS origin FROM linestate_models)"
    return spark.sql(f"SELECT m.model.series_id, m.origin, w.* FROM {starts} m, LATERAL walk_states(m.model, m.origin, 0D, 40) w")


def ar_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return P.ar_predictions(R.normalise(R.planted(spark, sf_dir)))


def w8_correlation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Least and mean GC of nation 0 against 1 to 5, of clicks against the other events, and of the planted series against its partner and
    the nations."""
    nations = R.od_nation_walk(spark, sf_dir).where("series_id <= 'nation_05'")
    models = T.train(nations, 0.01, 0.3).unionByName(T.train(R.ev60_type(spark, sf_dir), 0.5, 0.3)).unionByName(T.train(union([R.planted(spark, sf_dir), R.planted_partner(spark, sf_dir)]), 0.05, 0.1))
    lists = stored(C.centre_lists(C.model_occurrences(models)))
    of = lambda text, ref: C.summary(C.pattern_pairs(lists.where(text), ref))
    return union([of("series_id like 'nation%'", "nation_00"), of("series_id like 'ev60%'", "ev60_click"), of("series_id <> 'nation_00' and series_id not like 'ev60%'", "planted")])


def w12_short_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Split, clustering and refinement of every vector's short series; the vectors are arrays already, so nothing is exploded."""
    vectors = T.spread_out(table(spark, sf_dir, "embeddings").select(F.concat(F.lit("vec_"), F.col("vec_id").cast("string")).alias("series_id"), F.transform("embedding", lambda v: v.cast("double")).alias("values")))
    return T.train_arrays(vectors, 0.05, 0.3, n_select=0.5).select("series_id", "m", "k")


def online_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All events as a stream, through closed ticks and the model of the training part, to a state at each tick."""
    models = stored(T.train(R.ev15(spark, sf_dir), 0.05, 0.3))
    folder = f"{shared_dir(spark)}/linestate/online-{uuid.uuid4().hex}"
    # all files in one micro-batch: the order of files is not that of events
    online(event_stream(spark, f"{sf_dir}/events.parquet*", 2**31 - 1), models, 0.05, folder)
    return spark.read.schema(OUT).parquet(f"{folder}/states")


def dtw_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Warping distance of every nation to nation 0 over all days."""
    return C.dtw(R.normalise(R.od_nation(spark, sf_dir)), "nation_00")


ALL = [train_model, refine_trace, round_gains, decode_planted, decode_in_chunks, w1_runtime, tab1_rollup, state_recovery, w9_distribution, w2_ratio, w3_eps_r, w4_eps_c, w5_trend, w6_direction, w7_values, rt_values, direct_lr_values, state_walk, ar_values, w8_correlation, w12_short_series, online_states, dtw_nations]
