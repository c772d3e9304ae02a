"""Training and decoding by series: one exchange on series_id, the whole of both phases inside the worker."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions import hmm, lines
from ..functions.hmm import LineStateModel
from ..schemas import ASSIGN, COST, MODEL, STATES, TRACE
from ..sources.scratch import stored
from .segments import segment_rows

ASSIGN_NAMES = [c.split()[0] for c in ASSIGN.split(", ")]


def scaled(pdf: pd.DataFrame, train: int) -> tuple[np.ndarray, float, float]:
    """Values in [0, 1] by the limits of the training part, and the limits."""
    x = pdf.sort_values("t")["x"].to_numpy()
    part = x[:train]
    lo, hi = float(part.min()), float(part.max())
    return (x - lo) / (hi - lo if hi > lo else 1.0), lo, hi


def model_row(series_id: str, lo: float, hi: float, m: LineStateModel, cuts: list[int], path: np.ndarray, method: str = "refined", clustering: str = "lines") -> dict:
    return {"series_id": series_id, "lo": lo, "hi": hi, "mu_len": m.mu_len, "var_len": m.var_len, "mu_slope": m.mu_slope, "var_slope": m.var_slope, "trans": m.trans.tolist(), "pi": m.pi, "freq": m.freq, "cuts": np.asarray(cuts, "int64"), "path": np.asarray(path, "int32"), "method": method, "clustering": clustering}


def own(setting, series_id: str):
    """A setting that holds for all series, or its value for this one in a dict by series_id."""
    return setting[series_id] if isinstance(setting, dict) else setting


def dealt(df: DataFrame, *keys: str) -> DataFrame:
    """Rows dealt by key to as many partitions as may run at once at least. The number is explicit, so that adaptive execution does not
    unite small partitions: what a group costs here is not told by its bytes. A grouping on the keys needs no further exchange."""
    spark = df.sparkSession
    return df.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), spark.sparkContext.defaultParallelism), *keys)


def model_of(row) -> LineStateModel:
    """The model in a row of a model table (a Row, or a dict)."""
    return LineStateModel(*(np.array(row[k], float) for k in ("mu_len", "var_len", "mu_slope", "var_slope")), np.array([list(x) for x in row["trans"]], float), np.array(row["pi"], float), np.array(row["freq"], float))


def train(series: DataFrame, eps_r, eps_c, n_select: float | int = 0.1, prune: str = "reach", refined: bool | None = True, train_points: int = 2000, criteria: str = "both", max_rounds: int = 20, max_lines: int = hmm.MAX_LINES, micro: bool = False) -> DataFrame:
    """One model row for each series, from its first train_points values scaled to [0, 1]; with refined=None two rows, 'refined' and
    'cluster_only', of one training. eps_r and eps_c hold for all series, or are dicts by series_id. A worker holds one series'
    training part; a series of more lines than max_lines raises unless `micro` is allowed (see `clustering` in the row)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        series_id = pdf["series_id"].iloc[0]
        x, lo, hi = scaled(pdf, train_points)
        found = hmm.train(x[:train_points], own(eps_r, series_id), own(eps_c, series_id), n_select, prune, refined is not False, criteria, max_rounds, max_lines=max_lines, micro=micro)
        rows = []
        if refined is not False:
            rows.append(model_row(series_id, lo, hi, found.model, found.cuts, found.states, "refined", found.clustering))
        if refined is not True:
            rows.append(model_row(series_id, lo, hi, found.first, found.first_cuts, found.first_states, "cluster_only", found.clustering))
        return pd.DataFrame(rows)

    return dealt(series.select("series_id", "t", "x"), "series_id").groupBy("series_id").applyInPandas(run, MODEL)


def train_arrays(vectors: DataFrame, eps_r: float, eps_c: float, n_select: float | int = 0.1) -> DataFrame:
    """Models of short series that are arrays already, rows (series_id, values): no explode, no exchange. Values must be finite."""

    def run(batches):
        for batch in batches:
            rows = []
            for series_id, values in zip(batch.column("series_id").to_pylist(), batch.column("values"), strict=True):
                x = np.asarray(values.values.to_numpy(zero_copy_only=False), float)
                lo, hi = float(x.min()), float(x.max())
                found = hmm.train((x - lo) / (hi - lo if hi > lo else 1.0), eps_r, eps_c, n_select)
                rows.append((series_id, len(found.cuts), found.model.k, found.trace[-1]["log_score"]))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 4, (pa.string(), pa.int32(), pa.int32(), pa.float64()), strict=True)], names=["series_id", "m", "k", "log_score"])

    return vectors.select("series_id", "values").mapInArrow(run, "series_id string, m int, k int, log_score double")


def spread_out(df: DataFrame) -> DataFrame:
    """The table in as many partitions as may run at once, if a scan of a small file gives fewer."""
    at_once = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= at_once else df.repartition(at_once)


def trace(series: DataFrame, eps_r, eps_c, n_select: float | int = 0.1, prune: str = "reach", train_points: int = 2000) -> DataFrame:
    """Score, lines and states after each round of refinement."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        series_id = pdf["series_id"].iloc[0]
        x, _, _ = scaled(pdf, train_points)
        rows = hmm.train(x[:train_points], own(eps_r, series_id), own(eps_c, series_id), n_select, prune).trace
        return pd.DataFrame([{"series_id": series_id, **{k: r[k] for k in ("round", "log_score", "m", "k")}} for r in rows])

    return dealt(series.select("series_id", "t", "x"), "series_id").groupBy("series_id").applyInPandas(run, TRACE)


def trained_lines(series: DataFrame, models: DataFrame) -> DataFrame:
    """Segments with states of the training parts, as the models' own cuts and path have them, in scaled units."""

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame(columns=ASSIGN_NAMES)
        row = right.iloc[0]
        x = (left.sort_values("t")["x"].to_numpy()[: int(row["cuts"][-1])] - row["lo"]) / ((row["hi"] - row["lo"]) or 1.0)
        return segment_rows(row["series_id"], x, [int(c) for c in row["cuts"]], int(left["t"].min())).assign(state=np.asarray(row["path"], "int32"))

    return series.groupBy("series_id").cogroup(models.groupBy("series_id")).applyInPandas(run, ASSIGN)


def viterbi_states(assign: DataFrame) -> DataFrame:
    """The likeliest states of given lines under the model estimated from their labels: (series_id, t_start, state)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start")
        names, states = np.unique(pdf["state"].to_numpy(), return_inverse=True)
        length, slope = pdf["len"].to_numpy(float), pdf["slope"].to_numpy()
        path, _ = hmm.viterbi(hmm.fit_model(length, slope, states), length, slope)
        return pd.DataFrame({"series_id": pdf["series_id"], "t_start": pdf["t_start"], "state": names[path].astype("int32")})

    return assign.groupBy("series_id").applyInPandas(run, "series_id string, t_start long, state int")


def decode_with(series: DataFrame, model: LineStateModel, eps_r: float, prune: str = "reach", prior: str = "freq") -> DataFrame:
    """Segments with states of every series under one given model; series without a feasible split give no rows."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        found = hmm.decode(pdf["x"].to_numpy(), model, eps_r, None, prune, prior=prior)
        if not found.feasible:
            return pd.DataFrame(columns=ASSIGN_NAMES)
        return segment_rows(pdf["series_id"].iloc[0], pdf["x"].to_numpy(), found.cuts, int(pdf["t"].iloc[0])).assign(state=found.states.astype("int32"))

    return dealt(series.select("series_id", "t", "x"), "series_id").groupBy("series_id").applyInPandas(run, ASSIGN)


def reach(series: DataFrame, eps_r: float) -> DataFrame:
    """(series_id, t, t_first): the earliest tick from which a line to t keeps to eps_r."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        first = int(pdf["t"].iloc[0])
        pairs = lines.reach(pdf["x"].to_numpy(), eps_r)
        return pd.DataFrame({"series_id": pdf["series_id"].iloc[0], "t": [q + first - 1 for q, _ in pairs], "t_first": [p + first for _, p in pairs]})

    return dealt(series.select("series_id", "t", "x"), "series_id").groupBy("series_id").applyInPandas(run, "series_id string, t long, t_first long")


def states_of(models: DataFrame) -> DataFrame:
    """Model rows -> one row for each state."""
    k = F.posexplode(F.arrays_zip("mu_len", "var_len", "mu_slope", "var_slope", "pi"))
    n = F.size(F.filter("path", lambda s: s == F.col("state"))).cast("long")
    return models.select("series_id", "path", k.alias("state", "s")).select("series_id", F.lit(0).alias("round"), "state", n.alias("n"), *(F.col(f"s.{c}").alias(c) for c in ("mu_len", "var_len", "mu_slope", "var_slope", "pi"))).to(StructType.fromDDL(STATES))


def transitions_of(models: DataFrame) -> DataFrame:
    rows = models.select("series_id", F.posexplode("trans").alias("src", "row")).select("series_id", "src", F.posexplode("row").alias("dst", "p"))
    return rows.where("p > 0")


def decode(series: DataFrame, models: DataFrame, eps_r: float, prune: str = "reach", factored: bool = True, prior: str = "freq") -> DataFrame:
    """Segments with states of new series under their models; co-grouped on series_id. An impossible split gives no rows."""

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        empty = pd.DataFrame(columns=ASSIGN_NAMES)
        if not len(left) or not len(right):
            return empty
        row = right.iloc[0]
        x = (left.sort_values("t")["x"].to_numpy() - row["lo"]) / ((row["hi"] - row["lo"]) or 1.0)
        found = hmm.decode(x, model_of(row), eps_r, None, prune, factored, prior)
        if not found.feasible:
            return empty
        return segment_rows(row["series_id"], x, found.cuts, int(left["t"].min())).assign(state=found.states.astype("int32"))

    return series.groupBy("series_id").cogroup(models.groupBy("series_id")).applyInPandas(run, ASSIGN)


def decode_chunked(series: DataFrame, models: DataFrame, eps_r: float, chunk: int, prior: str = "freq") -> DataFrame:
    """Segments with states where no worker holds more than about `chunk` points of a series: segments are forced to end at every
    chunk-th tick. Each chunk gives a matrix of best scores from state to state, whose max-plus product (a few numbers a chunk, one
    worker a series) fixes the states at the seams; then every chunk is decoded between its states. Equals the whole decode where that
    has ends at the seams; elsewhere its score is the best among splits that do. A last chunk of one tick joins the one before."""
    # limits by aggregation, not by a window, which would bring a whole series into one task
    limits = series.groupBy("series_id").agg(F.min("t").alias("_first"), F.count("*").alias("_n"))
    part = F.least(F.floor((F.col("t") - F.col("_first")) / chunk), F.greatest(F.floor((F.col("_n") - 2) / chunk), F.lit(0))).cast("int")
    held = models.select("series_id", F.struct(*[c for c in models.columns if c != "series_id"]).alias("model"))
    points = series.join(limits, "series_id").withColumn("chunk", part).groupBy("series_id", "chunk").agg(F.array_sort(F.collect_list(F.struct("t", "x"))).alias("points"))  # at most chunk + 1 each
    points = stored(points.join(held, "series_id"))

    def values(row) -> tuple[np.ndarray, LineStateModel, int]:
        m = row["model"]
        x = np.array([p["x"] for p in row["points"]], float)
        return (x - m["lo"]) / ((m["hi"] - m["lo"]) or 1.0), model_of(m), int(row["points"][0]["t"])

    def matrices(frames):
        for pdf in frames:
            rows = []
            for _, row in pdf.iterrows():
                x, model, _ = values(row)
                rows.append((row["series_id"], row["chunk"], hmm.seam_matrix(x, model, eps_r, row["chunk"] == 0, prior).tolist()))
            yield pd.DataFrame(rows, columns=["series_id", "chunk", "matrix"])

    def chosen(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("chunk")
        states, _ = hmm.seam_states([np.array([list(r) for r in m], float) for m in pdf["matrix"]])
        if not states:
            return pd.DataFrame(columns=["series_id", "chunk", "before", "last"])
        return pd.DataFrame({"series_id": pdf["series_id"], "chunk": pdf["chunk"], "before": [-1, *states[:-1]], "last": states})

    def decoded(frames):
        for pdf in frames:
            found = [pd.DataFrame(columns=ASSIGN_NAMES)]
            for _, row in pdf.iterrows():
                x, model, first = values(row)
                d = hmm.decode(x, hmm.entered(model, None if row["before"] < 0 else int(row["before"]), prior), eps_r, last_state=int(row["last"]))
                found.append(segment_rows(row["series_id"], x, d.cuts, first).assign(state=d.states.astype("int32")))
            yield pd.concat(found[1:] or found)[ASSIGN_NAMES]

    seams = points.mapInPandas(matrices, "series_id string, chunk int, matrix array<array<double>>").groupBy("series_id").applyInPandas(chosen, "series_id string, chunk int, before int, last int")
    out = points.join(stored(seams), ["series_id", "chunk"]).mapInPandas(decoded, ASSIGN)
    order = Window.partitionBy("series_id").orderBy("t_start")
    return out.withColumn("seg_id", F.row_number().over(order).cast("int"))


def costs(series: DataFrame, eps_r, eps_c, choices: list[tuple[float, str, bool]], train_points: int = 2000) -> DataFrame:
    """Seconds and work of training for every choice (share of candidates, pruning, factored), summed over the rounds of refinement;
    the choices run as separate tasks. Series travel as arrays, one row a choice."""
    settings = F.array(*(F.struct(F.lit(float(n)).alias("n_select"), F.lit(p).alias("prune"), F.lit(f).alias("factored")) for n, p, f in choices))

    def run(frames):
        for pdf in frames:
            rows = []
            for _, r in pdf.iterrows():
                began = time.perf_counter()
                x = np.asarray(r["values"], float)
                trained = hmm.train(x, own(eps_r, r["series_id"]), own(eps_c, r["series_id"]), r["n_select"], r["prune"], factored=bool(r["factored"]))
                spent = [t["cost"] for t in trained.trace[1:]]
                rows.append({"series_id": r["series_id"], "prune": r["prune"], "n_select": r["n_select"], "factored": bool(r["factored"]), "rounds": len(spent), "n_cand": spent[0].points if spent else 0, "points": len(x), "line_fits": sum(c.line_fits for c in spent), "delta_evals": sum(c.delta_evals for c in spent), "list_scans": sum(c.list_scans for c in spent), "seconds": time.perf_counter() - began})
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in COST.split(", ")])

    rows = arrays(series, train_points).withColumn("s", F.explode(settings)).select("series_id", "values", "s.*")
    return dealt(rows, "series_id", "n_select", "prune", "factored").mapInPandas(run, COST)


def arrays(series: DataFrame, train_points: int = 2000) -> DataFrame:
    """(series_id, values): the training part of each series as one array, scaled to [0, 1]."""
    part = series.where(F.col("t") <= train_points).groupBy("series_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "x"))), lambda s: s["x"]).alias("v"))
    lo, hi = F.array_min("v"), F.array_max("v")
    return part.select("series_id", F.transform("v", lambda x: (x - lo) / F.when(hi > lo, hi - lo).otherwise(1.0)).alias("values"))


def save(models: DataFrame, path: str) -> None:
    models.write.mode("overwrite").parquet(path)


def load(spark, path: str) -> DataFrame:
    return spark.read.schema(MODEL).parquet(path)
