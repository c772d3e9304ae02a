"""Forecasts at test points by the models and by the baselines, and their errors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import forecast
from ..schemas import PREDICTIONS
from .training import dealt, model_of, own

HORIZONS, GAPS, SPAN, POINTS, INPUTS = (1, 5, 10, 20, 30, 40), (10, 20, 30, 40, 50), 20, 50, 20


def test_points(n_test: int, k: int = POINTS) -> list[int]:
    """Offsets inside the test part: 40 + (k * 37 mod (n_test - 110))."""
    room = n_test - 110
    return sorted({40 + (i * 37) % room for i in range(k)}) if room > 0 else []


def forecasts(series: DataFrame, models: DataFrame, eps_r, what: str = "values", method: str | None = None, train_points: int = 2000) -> DataFrame:
    """Predictions of 'values', 'direction' (sign of the change) or 'trend' (slope of a future piece), in scaled units, by every model
    row of a series; `method` names them (by default as the rows do). eps_r holds for all series, or is a dict by series_id.

    States come from one forward pass over the test part, so a prediction at t0 sees nothing after t0."""

    def of(row, x: np.ndarray) -> list[tuple]:
        m, test, rows = model_of(row), x[train_points:], []
        if len(test) < 2:
            return rows
        ends, state, _, elapsed, _, level = forecast.current_states(test, m, own(eps_r, row["series_id"]))
        at = {int(e): i for i, e in enumerate(ends)}
        for t0 in test_points(len(test)):
            i = at[t0]
            if state[i] < 0:
                continue
            if what == "values":
                for h, v in zip(HORIZONS, forecast.walk(m, state[i], elapsed[i], level[i], HORIZONS), strict=True):
                    rows.append((t0, h, v, test[t0 + h - 1]))
            elif what == "direction":
                for h, v in zip(GAPS, forecast.direction(m, state[i], elapsed[i], GAPS), strict=True):
                    rows.append((t0, h, float(v), float(np.sign(test[t0 + h - 1] - test[t0 - 1]))))
            else:
                for g in GAPS:
                    piece = test[t0 + g : t0 + g + SPAN]
                    truth = float(np.polyfit(np.arange(len(piece)), piece, 1)[0])
                    rows.append((t0, g, forecast.trend(m, state[i], elapsed[i], g, SPAN), truth))
        return rows

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        names, found = ["series_id", "method", "t0", "h", "yhat", "y"], []
        if len(left):
            values = left.sort_values("t")["x"].to_numpy()
            for _, row in right.iterrows():
                x = (values - row["lo"]) / ((row["hi"] - row["lo"]) or 1.0)
                found += [(row["series_id"], method or row["method"], *r) for r in of(row, x)]
        return pd.DataFrame(found, columns=names)

    return dealt(series.select("series_id", "t", "x"), "series_id").groupBy("series_id").cogroup(dealt(models, "series_id").groupBy("series_id")).applyInPandas(run, PREDICTIONS)


def errors(predictions: DataFrame, what: str = "values") -> DataFrame:
    """Accuracy of signs, or signed mean, absolute mean and median of relative errors; truths near 0 are left out and counted."""
    if what == "direction":
        return predictions.groupBy("series_id", "method", "h").agg(F.count("*").alias("n"), F.avg((F.col("yhat") == F.col("y")).cast("double")).alias("accuracy"))
    fits = F.abs("y") >= 1e-6
    error = F.when(fits, (F.col("yhat") - F.col("y")) / F.col("y"))
    return predictions.groupBy("series_id", "method", "h").agg(F.count("*").alias("n"), F.sum((~fits).cast("long")).alias("left_out"), F.avg(error).alias("mean"), F.avg(F.abs(error)).alias("abs_mean"), F.expr("median(abs(CASE WHEN abs(y) >= 1e-6 THEN (yhat - y) / y END))").alias("abs_median"))


def test_part(series: DataFrame, train_points: int = 2000) -> DataFrame:
    """The test part with its own offsets t, and n_test."""
    w = Window.partitionBy("series_id")
    return series.where(F.col("t") > train_points).withColumn("t", F.col("t") - train_points).withColumn("n_test", F.max("t").over(w))


def is_test_point() -> Column:
    """Whether t is one of the test points: t - 40 = k * 37 mod room for a k below POINTS."""
    room = F.col("n_test") - 110
    ks = F.sequence(F.lit(0), F.lit(POINTS - 1))
    return F.when(room > 0, F.exists(ks, lambda k: F.pmod(k * 37, room) == F.col("t") - 40)).otherwise(False)


def window_lines(test: DataFrame, window: int = INPUTS) -> DataFrame:
    """Regression line over the last values at every tick, as a window aggregate."""
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(1 - window, 0)
    t = F.col("t").cast("double")
    return test.withColumn("slope", F.regr_slope("x", t).over(w)).withColumn("intercept", F.regr_intercept("x", t).over(w))


def with_truth(points: DataFrame, test: DataFrame, horizons: tuple) -> DataFrame:
    """One row for each test point and horizon with the value that came."""
    truth = test.select("series_id", F.col("t").alias("_t"), F.col("x").alias("y"))
    rows = points.withColumn("h", F.explode(F.array(*map(F.lit, horizons)))).withColumn("_t", F.col("t") + F.col("h"))
    return rows.join(truth, ["series_id", "_t"]).drop("_t")


def lr_values(series: DataFrame, train_points: int = 2000) -> DataFrame:
    test = test_part(series, train_points)
    rows = with_truth(window_lines(test).where(is_test_point()), test, HORIZONS)
    return rows.select("series_id", F.lit("window_regression").alias("method"), F.col("t").alias("t0"), "h", (F.col("intercept") + F.col("slope") * (F.col("t") + F.col("h"))).alias("yhat"), "y")


def persistence_values(series: DataFrame, train_points: int = 2000) -> DataFrame:
    test = test_part(series, train_points)
    rows = with_truth(test.where(is_test_point()), test, HORIZONS)
    return rows.select("series_id", F.lit("persistence").alias("method"), F.col("t").alias("t0"), "h", F.col("x").alias("yhat"), "y")


def regression_direction(series: DataFrame, train_points: int = 2000) -> DataFrame:
    test = test_part(series, train_points)
    rows = with_truth(window_lines(test).where(is_test_point()), test, GAPS)
    return rows.select("series_id", F.lit("window_regression").alias("method"), F.col("t").alias("t0"), "h", F.signum("slope").alias("yhat"), F.signum(F.col("y") - F.col("x")).alias("y"))


def random_direction(series: DataFrame, train_points: int = 2000) -> DataFrame:
    """Up or down by an arithmetic hash of point and horizon, the same on every run."""
    test = test_part(series, train_points)
    rows = with_truth(test.where(is_test_point()), test, GAPS)
    up = F.pmod(F.pmod(F.col("t") * 7919 + F.col("h") * 104729, F.lit(65537)) * 31, F.lit(257)) >= 128
    return rows.select("series_id", F.lit("random").alias("method"), F.col("t").alias("t0"), "h", F.when(up, 1.0).otherwise(-1.0).alias("yhat"), F.signum(F.col("y") - F.col("x")).alias("y"))


def lag_matrix(series: DataFrame, lags: int = INPUTS, lead: int = 1) -> DataFrame:
    """features: the last `lags` values, newest last; y: the value `lead` ticks on."""
    w = Window.partitionBy("series_id").orderBy("t")
    rows = series.select("series_id", "t", F.collect_list("x").over(w.rowsBetween(1 - lags, 0)).alias("features"), F.lead("x", lead).over(w).alias("y"))
    return rows.where(F.size("features") == lags)


def trend_truth(series: DataFrame, train_points: int = 2000) -> DataFrame:
    """(series_id, t0, h, y): slope of the best line over the SPAN ticks that begin h ticks after each test point; an equi join on every tick."""
    test = test_part(series, train_points)
    points = test.where(is_test_point()).select("series_id", F.col("t").alias("t0"), F.explode(F.array(*map(F.lit, GAPS))).alias("h"))
    ticks = points.withColumn("t", F.explode(F.sequence(F.col("t0") + F.col("h") + 1, F.col("t0") + F.col("h") + SPAN)))
    return ticks.join(test.select("series_id", "t", "x"), ["series_id", "t"]).groupBy("series_id", "t0", "h").agg(F.regr_slope("x", F.col("t").cast("double")).alias("y"))


def tree_values(series: DataFrame, train_points: int = 2000, max_depth: int = 6) -> DataFrame:
    """Regression tree on 20 lags, fed with its own output. The tree is exported once as arrays; the recursion is in the workers."""
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.regression import DecisionTreeRegressor

    rows = lag_matrix(series.where(F.col("t") <= train_points)).where("y is not null").withColumn("v", array_to_vector("features"))
    tree = DecisionTreeRegressor(featuresCol="v", labelCol="y", maxDepth=max_depth, seed=1).fit(rows)
    nodes: list[tuple[int, float, int, int]] = []

    def visit(node) -> int:
        at = len(nodes)
        nodes.append((-1, float(node.prediction()), -1, -1))
        if node.numDescendants():
            left, right = visit(node.leftChild()), visit(node.rightChild())
            nodes[at] = (int(node.split().featureIndex()), float(node.split().threshold()), left, right)
        return at

    visit(tree._call_java("rootNode"))

    def predict(features: pd.Series, h: pd.Series) -> pd.Series:
        out = []
        for values, far in zip(features, h, strict=True):
            last = list(values)
            for _ in range(far):
                at = 0
                while nodes[at][0] >= 0:
                    feature, threshold, left, right = nodes[at]
                    at = left if last[feature] <= threshold else right
                last = [*last[1:], nodes[at][1]]
            out.append(last[-1])
        return pd.Series(out)

    walked = F.pandas_udf(predict, "double")
    test = test_part(series, train_points)
    points = lag_matrix(test).drop("y").join(test.where(is_test_point()).select("series_id", "t"), ["series_id", "t"])
    return with_truth(points, test, HORIZONS).select("series_id", F.lit("regression_tree").alias("method"), F.col("t").alias("t0"), "h", walked("features", "h").alias("yhat"), "y")


def direct_values(series: DataFrame, horizons: tuple[int, ...] = HORIZONS, train_points: int = 2000) -> DataFrame:
    """A linear regression of its own for each horizon. The fits are one for each horizon given, whatever the number of series."""
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.regression import LinearRegression

    test = test_part(series, train_points)
    points = test.where(is_test_point()).select("series_id", "t")

    def one(h: int) -> DataFrame:
        rows = lag_matrix(series, lead=h).where("y is not null").withColumn("v", array_to_vector("features"))
        fitted = LinearRegression(featuresCol="v", labelCol="y", predictionCol="yhat").fit(rows.where(F.col("t") <= train_points - h))
        asked = rows.where(F.col("t") > train_points).withColumn("t", F.col("t") - train_points).join(points, ["series_id", "t"])
        return fitted.transform(asked).select("series_id", F.lit("direct_regression").alias("method"), F.col("t").alias("t0"), F.lit(h).alias("h"), "yhat", "y")

    out = one(horizons[0])
    for h in horizons[1:]:
        out = out.unionByName(one(h))
    return out


def ar_predictions(series: DataFrame, p: int = 4, train_points: int = 2000) -> DataFrame:
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf.sort_values("t")["x"].to_numpy()
        w, test = forecast.ar_fit(x[:train_points], p), x[train_points:]
        rows = [(t0, h, v, test[t0 + h - 1]) for t0 in test_points(len(test)) for h, v in zip(HORIZONS, forecast.ar_values(test[:t0], p, HORIZONS, w), strict=True)]
        return pd.DataFrame(rows, columns=["t0", "h", "yhat", "y"]).assign(series_id=pdf["series_id"].iloc[0], method="autoregression")[["series_id", "method", "t0", "h", "yhat", "y"]]

    return series.groupBy("series_id").applyInPandas(run, PREDICTIONS)
