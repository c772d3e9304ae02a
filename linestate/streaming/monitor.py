"""Online decoding: states of arriving values, by series, equal to the forward pass over each prefix.

A watermark closes ticks; a stateful processor per series keeps the cells of the cuts within reach, their values, and the running
number of ticks. What is out of reach is dropped, so state is bounded by the longest feasible line. Missing ticks are filled along
the line to the next value when that arrives. Emission is in order of ticks.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.hmm import LineStateModel, log
from ..functions.lines import Prefix
from ..operators.training import model_of

OUT = "series_id string, t long, x double, state int, cut long, elapsed long, slope double, level double"
STATE = "memory string"


class Monitor:
    """One series' forward pass, value by value. cells: (cut, best way into each state) of the cuts within reach, oldest first."""

    def __init__(self, model: LineStateModel, eps_r: float, memory: dict | None = None, prior: str = "freq", near: tuple[int, float] | None = None):
        self.model, self.eps_r, self.near = model, eps_r, near
        self.a = log(model.trans)
        memory = memory or {"n": 0, "begin": 0, "values": [], "cuts": [0], "cells": [model.prior(prior).tolist()], "out": []}
        self.n, self.begin, self.values, self.cuts = memory["n"], memory["begin"], memory["values"], memory["cuts"]
        self.cells = [np.array(c, float) for c in memory["cells"]]
        self.out = memory["out"]

    def memory(self) -> dict:
        return {"n": self.n, "begin": self.begin, "values": self.values, "cuts": self.cuts, "cells": [c.tolist() for c in self.cells], "out": self.out}

    def push(self, x: float) -> dict | None:
        """State at the new tick; None at the first tick, where no line can end yet."""
        self.n += 1
        self.values.append(float(x))
        prefix, q = Prefix(np.array(self.values)), self.n - self.begin
        p = np.array(self.cuts) - self.begin
        fit = q - p >= 2
        slope, intercept, sse = prefix.line(np.minimum(p, q - 2), q)
        reachable = fit & (sse <= self.eps_r)
        # errors only grow: what is out of reach now never comes back
        keep = ~fit | reachable
        found, best = None, np.full(self.model.k, -np.inf)
        if reachable.any():
            index = np.flatnonzero(reachable)
            value = np.stack([self.cells[i] for i in index]) + self.model.emission((q - p[index]).astype(float), slope[index])
            pick = value.argmax(axis=0)
            best = value[pick, np.arange(self.model.k)]
            if best.max() > -np.inf:
                s = int(best.argmax())
                i = index[pick[s]]
                found = {"t": self.n, "x": float(x), "state": s, "cut": int(self.cuts[i]), "elapsed": int(q - p[i]), "slope": float(slope[i]), "level": float(intercept[i] + slope[i] * q)}
        self.cuts = [c for c, k in zip(self.cuts, keep, strict=True) if k]
        self.cells = [c for c, k in zip(self.cells, keep, strict=True) if k]
        if best.max() > -np.inf:
            self.cuts.append(self.n)
            self.cells.append((best[:, None] + self.a).max(axis=0))
        if self.near:
            self.thin()
        first = self.cuts[0] if self.cuts else self.n
        self.values = self.values[first - self.begin :]
        self.begin = first
        return found

    def thin(self) -> None:
        """Lossy: of two cuts near in time and value the newer stays, as long as one older cut is left."""
        distance, percent = self.near
        if len(self.cuts) < 3:
            return
        u, v = self.cuts[-2], self.cuts[-1]
        if u <= self.begin:
            return
        a, b = self.values[u - self.begin - 1], self.values[v - self.begin - 1]
        if v - u < distance and abs(a + b) > 0 and abs(a - b) < percent * abs(a + b) / 2:
            del self.cuts[-2], self.cells[-2]


def replay(x, model: LineStateModel, eps_r: float, **options) -> list[dict]:
    m = Monitor(model, eps_r, **options)
    return [r for v in x if (r := m.push(v)) is not None]


def ticks(events: DataFrame, watermark: str = "30 minutes", width: str = "15 minutes", origin: str = "2024-01-01 00:00:00", name: str = "ev15") -> DataFrame:
    """Mean value of each closed window of an event stream, numbered from the origin: (series_id, ts, t, x)."""
    closed = events.withWatermark("ts", watermark).groupBy(F.window("ts", width)).agg(F.avg("value").alias("x"))
    begin, end = F.unix_seconds("window.start"), F.unix_seconds("window.end")
    t = (F.floor((begin - F.unix_seconds(F.lit(origin).cast("timestamp"))) / (end - begin)) + 1).cast("long")
    return closed.select(F.lit(name).alias("series_id"), F.col("window.start").alias("ts"), t.alias("t"), "x")


def late_rows(query) -> int:
    """Rows that came after their windows had closed, in the progress that the query still holds (the last 100 micro-batches unless set
    otherwise)."""
    return sum(int(s["numRowsDroppedByWatermark"]) for p in query.recentProgress for s in p["stateOperators"])


def advance(series_id: str, frames: Iterator[pd.DataFrame], own, eps_r: float, near: tuple[int, float] | None, state: GroupState, ttl_ms: int | None) -> pd.DataFrame | None:
    """One series' values of a micro-batch through its state; own(rows) gives (model, lo, hi), or None for a series without a model.
    Ticks at or before the last one are passed over. A state that has expired begins anew at the tick that comes next."""
    if state.hasTimedOut:
        state.remove()
        return None
    rows = [f for f in frames if len(f)]
    found = own(rows[0]) if rows else None
    if found is None:
        return None
    model, lo, hi = found
    pdf = pd.concat(rows).sort_values("t")
    pdf = pdf[pdf["x"].notna()]
    held = json.loads(state.get[0]) if state.exists else None
    m = Monitor(model, eps_r, held["monitor"] if held else None, near=near)
    last, first = (held["last"], held["first"]) if held else (None, None)
    out = []
    for t, x in zip(pdf["t"].tolist(), ((pdf["x"] - lo) / ((hi - lo) or 1.0)).tolist(), strict=True):
        if last is not None and t <= last[0]:
            continue
        first = t if first is None else first
        gap = t - last[0] if last is not None else 1
        for g in range(1, gap + 1):
            value = x if g == gap else last[1] + (x - last[1]) * g / gap
            if (row := m.push(value)) is not None:
                out.append({"series_id": series_id, **row, "t": row["t"] + first - 1, "cut": row["cut"] + first - 1})
        last = (t, x)
    if len(pdf) and last is not None:
        state.update((json.dumps({"monitor": m.memory(), "last": last, "first": first}),))
        if ttl_ms:
            state.setTimeoutTimestamp(max(int(pdf["ts"].max().timestamp() * 1000) + ttl_ms, state.getCurrentWatermarkMs() + 1))
    return pd.DataFrame(out, columns=[c.split()[0] for c in OUT.split(", ")])


def monitor(values: DataFrame, models: dict[str, tuple[LineStateModel, float, float]], eps_r: float, near: tuple[int, float] | None = None) -> DataFrame:
    """Stream (series_id, t, x) -> states. Models: (model, lo, hi) by series, a few of them (they travel with the task; a table of many
    goes through `monitored`). Values of a micro-batch are taken in order of t."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        found = advance(key[0], frames, lambda _: models.get(key[0]), eps_r, near, state, None)
        if found is not None:
            yield found

    return values.groupBy("series_id").applyInPandasWithState(run, OUT, STATE, "append", GroupStateTimeout.NoTimeout)


def monitored(values: DataFrame, models: DataFrame, eps_r: float, near: tuple[int, float] | None = None, ttl_ms: int | None = None, watermark: str = "1 day") -> DataFrame:
    """The same under a table of models: the stream joins the table on series_id, the key of the state too, so any number of models will
    do; nothing is broadcast by hand. The table holds one row a series. ttl_ms: a series silent for so long, in event time behind the
    watermark, loses its state and begins anew; values then need a time `ts`, and those later than the watermark are dropped."""
    kept = values.withWatermark("ts", watermark).select("series_id", "t", "x", "ts") if ttl_ms else values.select("series_id", "t", "x")
    rows = kept.join(models.drop("cuts", "path", "method", "clustering"), "series_id")

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        found = advance(key[0], frames, lambda pdf: (model_of(pdf.iloc[0]), float(pdf["lo"].iloc[0]), float(pdf["hi"].iloc[0])), eps_r, near, state, ttl_ms)
        if found is not None:
            yield found

    return rows.groupBy("series_id").applyInPandasWithState(run, OUT, STATE, "append", GroupStateTimeout.EventTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout)


def online(events: DataFrame, models: DataFrame, eps_r: float, folder: str, near: tuple[int, float] | None = None, ttl_ms: int | None = None, **options) -> int:
    """From raw events to stored states: one query appends closed ticks to folder/ticks, a second one follows that table under the models and
    appends to folder/states. Each has a checkpoint of its own in the (shared) folder, so either goes on where it stopped, and a further
    call takes what has come since. Takes what is there and ends; returns the number of late rows. Windows that the watermark has not
    passed stay open. Options go to `ticks`."""
    spark = events.sparkSession

    def append(df: DataFrame, name: str):
        q = df.writeStream.format("parquet").option("path", f"{folder}/{name}").option("checkpointLocation", f"{folder}/{name}_log").trigger(availableNow=True).outputMode("append").start()
        q.awaitTermination()
        return q

    late = late_rows(append(ticks(events, **options), "ticks"))
    append(monitored(spark.readStream.schema("series_id string, ts timestamp, t long, x double").parquet(f"{folder}/ticks"), models, eps_r, near, ttl_ms), "states")
    return late


def sessions(events: DataFrame, gap: str = "6 hours", watermark: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def deduplicated(events: DataFrame, watermark: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
