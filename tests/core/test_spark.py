import datetime
import json
import os
import subprocess
import sys
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

import linestate.plans.queries as plans
from linestate.functions import forecast, hmm
from linestate.operators import correlation, prediction, segments, surface, training
from linestate.operators.series import fill_linear, normalise
from linestate.sources.scratch import stored
from linestate.sources.tables import event_stream, read_partitioned, write_partitioned
from linestate.streaming import monitor

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="module")
def waves(spark):
    rng = np.random.default_rng(1)
    rows = []
    for s in range(3):
        step = np.tile(np.concatenate([np.full(12, 0.04), np.full(24, -0.02), np.zeros(12)]), 10)
        rows += [(f"s{s}", t + 1, float(v)) for t, v in enumerate(step.cumsum() + rng.normal(size=len(step)) * 0.004)]
    return spark.createDataFrame(rows, "series_id string, t long, x double").cache()


def values(df, series_id):
    return np.array([r.x for r in df.where(F.col("series_id") == series_id).orderBy("t").collect()])


def test_rounds_equal_the_heap(waves):
    key = lambda df: sorted((r.series_id, r.t_start, r.t_end) for r in df.collect())
    assert key(segments.bottom_up_rounds(waves, 0.01, store=stored)) == key(segments.bottom_up(waves, 0.01))


def test_rounds_end_on_plateaus(spark):
    rng = np.random.default_rng(2)
    shapes = {"zeros": np.zeros(600), "steps": np.repeat(rng.integers(0, 3, 12), 40), "saw": np.tile([0.0, 1.0, 3.0, 0.0], 100), "gaps": np.concatenate([rng.normal(size=50), np.zeros(301), rng.normal(size=50)])}
    df = spark.createDataFrame([(s, t + 1, float(v)) for s, x in shapes.items() for t, v in enumerate(x)], "series_id string, t long, x double")
    rounds = []

    def counted(df):
        rounds.append(1)
        return stored(df)

    key = lambda df: sorted((r.series_id, r.t_start, r.t_end) for r in df.collect())
    got = key(segments.bottom_up_rounds(df, 0.5, store=counted))
    assert got == key(segments.bottom_up(df, 0.5)) and [r for r in got if r[0] == "zeros"] == [("zeros", 1, 600)]
    assert len(rounds) < 30


def test_splits_at_any_ticks(spark, monkeypatch):
    monkeypatch.setattr(segments, "ROUNDS", 2)
    rng = np.random.default_rng(5)
    shapes = {"ramp": np.linspace(0, 1, 800) ** 3, "walk": rng.normal(size=301).cumsum() / 10}
    key = lambda df, first: sorted((r.series_id, r.t_start - first, r.t_end - first) for r in df.collect())
    expect = None
    for first in (1, 2001, 100_000_000):
        df = spark.createDataFrame([(s, t + first, float(v)) for s, x in shapes.items() for t, v in enumerate(x)], "series_id string, t long, x double")
        assert segments.pair_lines(df).where("series_id = 'ramp'").count() == 400 and segments.pair_lines(df).where("series_id = 'walk'").count() == 150
        got = key(segments.bottom_up_rounds(df, 1e-4), first)
        expect = expect or got
        assert got == expect == key(segments.bottom_up(df, 1e-4), first)
    assert expect == key(segments.bottom_up(df, 1e-4, max_points=350), first)


def test_gaps_fill_in_linear_time(spark):
    n = 200_000
    sparse = spark.range(0, n, 2).select(F.lit("s").alias("series_id"), (F.col("id") + 1).alias("t"), F.col("id").cast("double").alias("x"))
    began = time.perf_counter()
    full = fill_linear(sparse, n + 5)
    assert full.agg(F.count("*"), F.max("t"), F.max(F.abs(F.col("x") - F.least(F.col("t") - 1, F.lit(n - 2))))).first()[:] == (n + 5, n + 5, 0.0)
    # ticks beyond the asked end stay
    assert fill_linear(sparse, 10).agg(F.max("t")).first()[0] == n - 1
    assert time.perf_counter() - began < 90


def test_chunked_decode_equals_the_function(spark, waves):
    models = training.train(waves, 0.02, 0.1, train_points=480).cache()
    got = training.decode_chunked(waves, models, 0.02, 100).orderBy("series_id", "t_start").collect()
    for r in models.collect():
        x = (values(waves, r.series_id) - r.lo) / (r.hi - r.lo)
        whole = hmm.decode_chunked(x, training.model_of(r), 0.02, [100, 200, 300, 400], "freq")
        mine = [g for g in got if g.series_id == r.series_id]
        assert [g.t_end for g in mine] == whole.cuts and [g.state for g in mine] == list(whole.states) and [g.seg_id for g in mine] == list(range(1, len(mine) + 1))


def test_both_models_come_from_one_training(waves):
    rows = training.train(waves, 0.02, 0.1, train_points=400, refined=None).collect()
    assert sorted((r.series_id, r.method) for r in rows) == [(f"s{k}", m) for k in range(3) for m in ("cluster_only", "refined")]


def test_states_of_planted_cycles_are_recovered(spark):
    found = {r.method: r for r in plans.QUERIES["state_recovery"](spark, "/root/testdata/sf0.01").collect()}
    assert all(r.precision > 0.9 and r.recall > 0.9 and r.purity > 0.85 for r in found.values())
    assert all(r.gain >= -1e-9 for r in plans.QUERIES["round_gains"](spark, "/root/testdata/sf0.001").collect())


def test_whole_splits_cover_the_series(spark):
    key = lambda df: sorted((r.t_start, r.t_end) for r in df.collect())
    got = key(plans.QUERIES["bottom_up_segments"](spark, "/root/testdata/sf0.001"))
    assert got == key(plans.QUERIES["bottom_up_rounds"](spark, "/root/testdata/sf0.001"))
    assert got[0][0] == 1 and got[-1][1] == 2400 and all(a[1] + 1 == b[0] for a, b in zip(got, got[1:], strict=False))


def test_segment_lines_agree_with_worker(waves):
    split = segments.bottom_up(waves, 0.01)
    again = segments.segments_from_cuts(waves, split.select("series_id", F.col("t_end").alias("t")))
    both = again.alias("a").join(split.alias("b"), ["series_id", "t_start"]).select(F.max(F.abs(F.col("a.slope") - F.col("b.slope"))).alias("s"), F.max(F.abs(F.col("a.err") - F.col("b.err"))).alias("e"), F.count("*").alias("n")).first()
    assert both.n == split.count() and both.s < 1e-9 and both.e < 1e-9


def test_training_is_the_function_by_series_and_uses_one_exchange(waves):
    models = training.train(waves, 0.02, 0.1, train_points=400)
    assert models._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") == 1
    for r in models.collect():
        x = values(waves, r.series_id)
        lo, hi = x[:400].min(), x[:400].max()
        found = hmm.train((x[:400] - lo) / (hi - lo), 0.02, 0.1)
        assert list(r.cuts) == found.cuts and np.allclose(r.mu_slope, found.model.mu_slope)
    states = training.states_of(models).collect()
    assert sum(s.n for s in states if s.series_id == "s0") == len(models.where("series_id = 's0'").first().cuts)
    lines = training.trace(waves, 0.02, 0.1, train_points=400).orderBy("series_id", "round").collect()
    assert all(b.log_score >= a.log_score - 1e-9 for a, b in zip(lines, lines[1:], strict=False) if a.series_id == b.series_id)


def test_models_survive_storage(spark, waves, tmp_path):
    models = training.train(waves, 0.02, 0.1, train_points=400)
    training.save(models, str(tmp_path / "models"))
    loaded = training.load(spark, str(tmp_path / "models"))
    assert training.decode(waves, loaded, 0.02).count() == training.decode(waves, models, 0.02).count() > 0
    write_partitioned(waves, str(tmp_path / "series"), 4)
    assert read_partitioned(spark, str(tmp_path / "series"), "s1", 4).count() == 480


def test_forecasts_beat_window_regression_on_known_cycles(spark):
    step = np.tile(np.concatenate([np.full(12, 0.04), np.full(24, -0.02), np.zeros(12)]), 52)[:2400]
    noise = np.random.default_rng(3).normal(size=2400) * 0.003
    df = spark.createDataFrame([("w", t + 1, float(v)) for t, v in enumerate(step.cumsum() + noise)], "series_id string, t long, x double")
    models = training.train(df, 0.05, 0.1)
    mine = prediction.errors(prediction.forecasts(df, models, 0.05, "values")).agg(F.avg("abs_median")).first()[0]
    theirs = prediction.errors(prediction.lr_values(normalise(df))).agg(F.avg("abs_median")).first()[0]
    assert mine < theirs
    up = prediction.errors(prediction.forecasts(df, models, 0.05, "direction"), "direction").agg(F.avg("accuracy")).first()[0]
    chance = prediction.errors(prediction.random_direction(df), "direction").agg(F.avg("accuracy")).first()[0]
    assert up > chance


def test_partner_has_the_least_gap(spark):
    rows = [("a", 0, float(c)) for c in (10, 50, 90, 130)] + [("b", 0, float(c)) for c in (15, 55, 75, 95, 135)] + [("c", 0, float(c)) for c in (30, 31, 110, 111)]
    lists = correlation.centre_lists(spark.createDataFrame(rows, "series_id string, state int, center double"))
    got = {r.other_id: r.min_gc for r in correlation.summary(correlation.pattern_pairs(lists, "a")).collect()}
    assert got["b"] == 31.25 and got["b"] < got["c"]


def plain_dtw(a, b, band):
    best = {(-1, -1): 0.0}
    for i in range(len(a)):
        for j in range(max(0, i - band), min(len(b), i + band + 1)):
            best[i, j] = (a[i] - b[j]) ** 2 + min(best.get(p, np.inf) for p in ((i - 1, j), (i, j - 1), (i - 1, j - 1)))
    return best[len(a) - 1, len(b) - 1]


def test_all_nations_over_all_days(spark):
    folder = "/root/testdata/sf0.001"
    days = plans.R.normalise(plans.R.od_nation(spark, folder))
    lists = {s: np.array([r.x for r in days.where(F.col("series_id") == s).orderBy("t").collect()]) for s in ("nation_00", "nation_10")}
    others = {r.series_id for r in days.select("series_id").distinct().collect()} - {"nation_00"}
    got = {r.series_id: r.dtw for r in plans.QUERIES["dtw_nations"](spark, folder).collect()}
    assert set(got) == others and len(others) > 5
    assert np.isclose(got["nation_10"], plain_dtw(lists["nation_10"], lists["nation_00"], 10))
    pairs = {r.series_id: r.n for r in plans.QUERIES["pearson_pairs"](spark, folder).collect()}
    assert set(pairs) == others


def test_stream_equals_replay(spark, waves, tmp_path):
    model = hmm.train(values(waves, "s0"), 0.02, 0.1).model
    rows = waves.where("series_id = 's0' and t not in (50, 51, 200)").orderBy("t").collect()
    folder = tmp_path / "in"
    for k in range(4):
        part = rows[k * 120 : (k + 1) * 120]
        spark.createDataFrame(part, waves.schema).coalesce(1).write.parquet(f"{folder}/{k}")
    stream = spark.readStream.schema(waves.schema).option("recursiveFileLookup", "true").parquet(str(folder))
    q = monitor.monitor(stream, {"s0": (model, 0.0, 1.0)}, 0.02).writeStream.format("memory").queryName("states").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).outputMode("append").start()
    q.awaitTermination(120)
    got = {r.t: (r.state, r.cut) for r in spark.sql("select * from states").collect()}
    known = {r.t: r.x for r in rows}
    ticks = sorted(known)
    x = np.interp(range(1, ticks[-1] + 1), ticks, [known[t] for t in ticks])
    assert got == {r["t"]: (r["state"], r["cut"]) for r in monitor.replay(x, model, 0.02)}


def test_events_to_states(spark, waves, tmp_path):
    at = lambda t, k: datetime.datetime(2024, 3, 1) + datetime.timedelta(minutes=15 * t + k)
    x = values(waves, "s0")
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    write = lambda rows, k: spark.createDataFrame([(0, ts, 0, "view", v, "{}") for ts, v in rows], schema).coalesce(1).write.parquet(f"{tmp_path}/in/{k}.parquet")
    models = training.train(waves.where("series_id = 's0'").withColumn("series_id", F.lit("ev15")), 0.02, 0.1, train_points=480).cache()
    folder, gone = f"file://{tmp_path}/out", {50, 51, 200}
    stream = lambda: event_stream(spark, f"{tmp_path}/in/*.parquet", 100)
    # two events a tick, of which the state sees the mean
    write([(at(t, k), float(x[t]) + k - 5.5) for t in range(240) if t not in gone for k in (5, 6)], 0)
    assert monitor.online(stream(), models, 0.02, folder) == 0
    half = spark.read.parquet(f"{folder}/states").count()
    write([(at(t, k), float(x[t]) + k - 5.5) for t in range(240, 480) for k in (5, 6)] + [(at(t, 0), 99.0) for t in (3, 4, 50)], 1)
    assert monitor.online(stream(), models, 0.02, folder) > 0
    got = {r.t: (r.state, r.cut) for r in spark.read.parquet(f"{folder}/states").collect()}
    assert 230 <= half < 240 < len(got)
    m, first = models.first(), 60 * 96 + 1
    known = [t for t in range(max(got) - first + 1) if t not in gone]
    line = (np.interp(range(known[-1] + 1), known, x[known]) - m.lo) / (m.hi - m.lo)
    assert got == {r["t"] + first - 1: (r["state"], r["cut"] + first - 1) for r in monitor.replay(line, training.model_of(m), 0.02)}


def test_silent_series_lose_their_state(spark, waves, tmp_path):
    models = training.train(waves, 0.02, 0.1, train_points=480).cache()
    waves = waves.withColumn("ts", F.timestamp_seconds(F.col("t") * 900))
    for ttl, begins in ((None, 0), (3_600_000, 300)):
        folder = tmp_path / str(ttl)
        for k, rows in enumerate((waves.where("series_id = 's0' and t <= 200"), waves.where("series_id = 's1' and t <= 300"), waves.where("series_id = 's0' and t > 300"))):
            rows.coalesce(1).write.parquet(f"{folder}/in/{k}.parquet")
            stream = spark.readStream.schema(waves.schema).parquet(f"{folder}/in/*.parquet")
            q = monitor.monitored(stream, models, 0.02, ttl_ms=ttl, watermark="1 hour").writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
            q.awaitTermination(120)
        later = spark.read.parquet(f"{folder}/out").where("series_id = 's0' and t > 200").agg(F.min("cut"), F.min("t")).first()
        # kept state fills the gap from tick 200 on; a new one begins at tick 301
        assert later[1] == (302 if ttl else 201) and (later[0] >= begins if ttl else later[0] < 200)


@pytest.mark.parametrize("times", [["2024-01-02 23:59:59", "2024-01-02 00:00:00", "2024-01-05 00:14:59", None, "2024-02-01 13:15:00"], [None]])
def test_tick_calendar_reads_events(spark, tmp_path, times):
    import duckdb

    spark.createDataFrame([(t,) for t in times], "t string").selectExpr("CAST(t AS TIMESTAMP_NTZ) AS ts").write.parquet(f"{tmp_path}/events.parquet")
    df = plans.QUERIES["tick_calendar"](spark, str(tmp_path))
    assert any("events.parquet" in f for f in df.inputFiles())
    rows = [tuple(r) for r in df.orderBy("tick").collect()]
    twin = plans.SQL["tick_calendar"].replace("FROM events", f"FROM '{tmp_path}/events.parquet/*.parquet'")
    assert rows == duckdb.sql(f"{twin} ORDER BY 1").fetchall() and len(rows) == 96
    known = [t for t in times if t]
    assert sum(r[2] for r in rows) == len(known)
    if known:
        assert rows[0] == (1, "2024-01-02 00:00", 2) and rows[53] == (54, "2024-01-02 13:15", 1) and rows[95] == (96, "2024-01-02 23:45", 1)


def test_every_twin_names_a_query():
    assert set(plans.SQL) <= set(plans.QUERIES) and len(plans.QUERIES) > 70


def test_core_works_without_the_text_subpackage(tmp_path):
    code = "import sys; sys.path.insert(0, sys.argv[1]); import __spark_entry__ as e, json; print(json.dumps([n for n in e.queries() if n.startswith('op')]))"
    import shutil

    shutil.copytree(f"{ROOT}/linestate", tmp_path / "linestate", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{ROOT}/__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", code, str(tmp_path)], capture_output=True, text=True, cwd=tmp_path, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"}, check=True)
    assert json.loads(out.stdout.splitlines()[-1]) == []


def test_state_walk_in_sql_equals_the_walk(spark, waves):
    surface.register(spark)
    models = training.train(waves, 0.01, 0.3)
    rows = models.collect()
    models.createOrReplaceTempView("walk_models")
    starts = "(SELECT struct(*) AS model, explode(sequence(-1, size(mu_len))) AS origin FROM walk_models)"
    got = spark.sql(f"SELECT m.model.series_id, m.origin, w.* FROM {starts} m, LATERAL walk_states(m.model, m.origin, 3D, 50) w").collect()
    want = set()
    for r in rows:
        m = training.model_of(r)
        for origin in range(m.k):  # states that the model lacks, -1 and k here, give no rows
            start = 0
            for step, (ticks, slope, state) in enumerate(forecast.pieces(m, origin, 3.0, 50)):
                want.add((r.series_id, origin, step, state, start, ticks, slope))
                start += ticks
            assert start == 50
    assert {tuple(x) for x in got} == want and len(got) == len(want)
    assert spark.sql("SELECT w.* FROM (SELECT struct(*) AS model FROM walk_models) m, LATERAL walk_states(m.model, CAST(NULL AS INT), 0D, 5) w").isEmpty()
    assert spark.sql("SELECT w.* FROM (SELECT struct(*) AS model FROM walk_models) m, LATERAL walk_states(m.model, 0, 0D, 0) w").isEmpty()


def test_direct_regression_has_each_horizon(spark):
    # y = x(t + h) of a pure sine is a linear function of two lags, so each of the fits is exact
    n, train = 700, 400
    rows = [("s", t, float(np.sin(t / 7))) for t in range(1, n + 1)]
    series = spark.createDataFrame(rows, "series_id string, t long, x double")
    got = prediction.direct_values(series, train_points=train).collect()
    assert {r.h for r in got} == set(prediction.HORIZONS)
    points = prediction.test_points(n - train)
    assert sorted((r.t0, r.h) for r in got) == sorted((t, h) for t in points for h in prediction.HORIZONS if t + h <= n - train)
    for r in got:
        assert r.y == pytest.approx(np.sin((train + r.t0 + r.h) / 7)) and r.yhat == pytest.approx(r.y, abs=1e-5)
