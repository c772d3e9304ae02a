"""Splits as DataFrame operators: set-at-a-time forms in SQL functions, exact heap forms in grouped workers.

One exchange on series_id serves a whole chain of these operators. A grouped worker holds one series: `bottom_up` looks at the
lengths first and gives series of more than MAX_POINTS points to the set-at-a-time form, whose windows spill and whose result is the same.

Ticks of a series are consecutive whole numbers from any start. Moments are kept about the segment's own centre, so that neither
late ticks nor large values cancel.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import lines
from ..functions.hmm import lines_of
from ..schemas import MERGE_LOG, SEGMENTS
from ..sources.scratch import stored

MAX_POINTS = 5_000_000
#: Rounds after which series of at most MAX_POINTS / 2 segments left are finished by a worker each: a chain of falling costs merges one pair a round.
ROUNDS = 24
#: Count, means, and sums of squares and products about the means.
MOMENTS = ("n", "mt", "mx", "vtt", "vtx", "vxx")


def moments(t: Column, x: Column) -> list[Column]:
    """Mergeable moments of an interval."""
    t, n = t.cast("double"), F.count("*").cast("double")
    return [n.alias("n"), F.avg(t).alias("mt"), F.avg(x).alias("mx"), (F.var_pop(t) * n).alias("vtt"), (F.covar_pop(t, x) * n).alias("vtx"), (F.var_pop(x) * n).alias("vxx")]


def united(a: dict[str, Column], b: dict[str, Column]) -> dict[str, Column]:
    """Moments of two neighbours together."""
    n, dt, dx = a["n"] + b["n"], b["mt"] - a["mt"], b["mx"] - a["mx"]
    w = a["n"] * b["n"] / n
    return {"n": n, "mt": a["mt"] + dt * b["n"] / n, "mx": a["mx"] + dx * b["n"] / n, "vtt": a["vtt"] + b["vtt"] + dt * dt * w, "vtx": a["vtx"] + b["vtx"] + dt * dx * w, "vxx": a["vxx"] + b["vxx"] + dx * dx * w}


def own() -> dict[str, Column]:
    return {m: F.col(m) for m in MOMENTS}


def ahead(w: Window, k: int = 1) -> dict[str, Column]:
    return {m: F.lead(m, k).over(w) for m in MOMENTS}


def line_from(m: dict[str, Column]) -> tuple[Column, Column, Column]:
    """(slope, intercept, sse) of the best line from the moments."""
    slope = m["vtx"] / F.nullif(m["vtt"], F.lit(0.0))
    return slope, m["mx"] - slope * m["mt"], F.greatest(m["vxx"] - slope * m["vtx"], F.lit(0.0))


def in_order() -> Window:
    return Window.partitionBy("series_id").orderBy("t_start")


def pair_lines(series: DataFrame) -> DataFrame:
    """Initial segments of two points from the first tick on; an odd last point joins the pair before it."""
    w = Window.partitionBy("series_id")
    place = F.col("t") - F.min("t").over(w)
    cut = F.least(F.floor(place / 2) + 1, F.greatest(F.floor(F.count("*").over(w) / 2), F.lit(1)))
    return series.withColumn("seg_id", cut.cast("int")).groupBy("series_id", "seg_id").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"), *moments(F.col("t"), F.col("x")))


def merge_costs(segments: DataFrame) -> DataFrame:
    """For each boundary, the error of the line over both neighbours."""
    w = in_order()
    priced = segments.select("series_id", F.col("t_end").alias("boundary_t"), line_from(united(own(), ahead(w)))[2].alias("height"), F.lead("n").over(w).alias("_next"))
    return priced.where("_next is not null").drop("_next")


def bottom_up_rounds(series: DataFrame, eps_r: float, store=stored) -> DataFrame:
    """The split of the greedy merge, all local minima at once, until no pair merges: enlarging a neighbour never makes a merge
    cheaper, so a pair that is a local minimum stays one until it merges. Of a plateau of equal costs every second pair merges,
    from the left, as the greedy merge does it: a merge makes the next cost larger, or the costs are 0 and the whole plateau ends as
    one line. Series in which nothing merged leave the loop. Along a monotone stretch of costs one pair merges a round; so after ROUNDS
    rounds what fits a worker is merged on there from the moments, with the same result, and only larger series stay in the loop.
    `store` cuts lineage between rounds; a merge needs no exchange of its own."""
    w = in_order()
    names = ["series_id", "t_start", "t_end", *MOMENTS]

    def merged_on(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t_start").reset_index(drop=True)
        head = lines.merge_on(pdf[list(MOMENTS)].to_numpy(), eps_r)
        out = []
        for _, rows in pdf.groupby(head):
            m = {k: rows[k].to_numpy() for k in MOMENTS}
            n = m["n"].sum()
            dt, dx = m["mt"] - m["mt"][0], m["mx"] - m["mx"][0]
            at, ax = (m["n"] * dt).sum() / n, (m["n"] * dx).sum() / n
            dt, dx = dt - at, dx - ax
            out.append((rows["series_id"].iloc[0], rows["t_start"].iloc[0], rows["t_end"].iloc[-1], n, m["mt"][0] + at, m["mx"][0] + ax, (m["vtt"] + m["n"] * dt * dt).sum(), (m["vtx"] + m["n"] * dt * dx).sum(), (m["vxx"] + m["n"] * dx * dx).sum()))
        return pd.DataFrame(out, columns=names)

    now = store(pair_lines(series).select("series_id", "t_start", "t_end", *MOMENTS))
    done: list[DataFrame] = []
    round_ = 0
    while not now.isEmpty():
        round_ += 1
        if round_ > ROUNDS:
            sizes = now.groupBy("series_id").agg(F.count("*").alias("_n"))
            fits = now.join(sizes, "series_id").withColumn("_fits", F.col("_n") <= MAX_POINTS // 2)
            done.append(store(fits.where("_fits").select(*names).groupBy("series_id").applyInPandas(merged_on, now.schema)))
            now = store(fits.where("not _fits").select(*names))
            if now.isEmpty():
                break
        both = united(own(), ahead(w))
        cost = line_from(both)[2]
        three = line_from(united(both, ahead(w, 2)))[2]
        priced = now.withColumn("cost", F.when(F.lead("t_end").over(w).isNotNull(), cost)).withColumn("three", three)
        left, right = F.lag("cost").over(w), F.lead("cost").over(w)
        # ties go to the smaller boundary
        goes_on = (left == F.col("cost")) & ((F.col("cost") == 0) | (F.lag("three").over(w) > F.col("cost")))
        runs = priced.withColumn("left", left).withColumn("right", right).withColumn("run", F.sum(F.when(goes_on, 0).otherwise(1)).over(w))
        in_run = Window.partitionBy("series_id", "run").orderBy("t_start")
        head = F.first(F.col("left").isNull() | (F.col("left") > F.col("cost"))).over(in_run)
        least = (F.col("cost") <= eps_r) & head & (F.row_number().over(in_run) % 2 == 1) & (F.col("right").isNull() | (F.col("right") >= F.col("cost")))
        marked = runs.withColumn("joins", F.coalesce(least, F.lit(False)))
        # a segment that joins takes its right neighbour in, which goes
        taken = F.coalesce(F.lag("joins").over(w), F.lit(False))
        grown = [F.when(F.col("joins"), both[m]).otherwise(F.col(m)).alias(m) for m in MOMENTS]
        merged = F.max("joins").over(Window.partitionBy("series_id")).alias("moved")
        end = F.when(F.col("joins"), F.lead("t_end").over(w)).otherwise(F.col("t_end")).alias("t_end")
        new = store(marked.select("series_id", "t_start", end, *grown, taken.alias("taken"), merged).where("not taken").drop("taken"))
        done.append(new.where("not moved").drop("moved"))
        now = new.where("moved").drop("moved")
    out = done[0] if done else now
    for part in done[1:]:
        out = out.unionByName(part)
    return described(out)


def described(segments: DataFrame) -> DataFrame:
    """Segments with moments -> segments with lines."""
    slope, intercept, sse = line_from(own())
    return segments.select("series_id", F.row_number().over(in_order()).cast("int").alias("seg_id"), "t_start", "t_end", (F.col("t_end") - F.col("t_start") + 1).cast("int").alias("len"), slope.alias("slope"), intercept.alias("intercept"), sse.alias("err"))


def segments_from_cuts(series: DataFrame, cuts: DataFrame) -> DataFrame:
    """Best lines of the segments that end at the cuts (series_id, t); no range join: the next cut is a running last value, from the end."""
    marked = series.join(cuts.select("series_id", "t", F.col("t").alias("cut")), ["series_id", "t"], "left")
    back = Window.partitionBy("series_id").orderBy(F.desc("t")).rowsBetween(Window.unboundedPreceding, 0)
    ended = marked.withColumn("t_end", F.last("cut", True).over(back)).where("t_end is not null")
    return described(ended.groupBy("series_id", "t_end").agg(F.min("t").alias("t_start"), *moments(F.col("t"), F.col("x"))))


def bottom_up(series: DataFrame, eps_r: float, err: str = "sse", key: str = "merged", max_points: int = MAX_POINTS) -> DataFrame:
    """Segments of the greedy merge: one worker call a series, the set-at-a-time form for series of more than max_points points.
    That form knows err='sse' and key='merged' only; with others such a series raises."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        x, first = pdf["x"].to_numpy(), int(pdf["t"].iloc[0])
        return segment_rows(pdf["series_id"].iloc[0], x, lines.bottom_up(x, eps_r, err, key).cuts, first)

    series = series.select("series_id", "t", "x")
    large = series.groupBy("series_id").count().where(F.col("count") > max_points).select("series_id")
    if large.isEmpty():
        return series.groupBy("series_id").applyInPandas(run, SEGMENTS)
    if (err, key) != ("sse", "merged"):
        raise ValueError(f"a series has more than {max_points} points; only err='sse', key='merged' has a set-at-a-time form")
    large = stored(large)
    few = series.join(large, "series_id", "left_anti").groupBy("series_id").applyInPandas(run, SEGMENTS)
    return few.unionByName(bottom_up_rounds(series.join(large, "series_id", "left_semi"), eps_r))


def segment_rows(series_id: str, x, cuts: list[int], first: int = 1) -> pd.DataFrame:
    length, slope, intercept, sse = lines_of(x, cuts)
    ends = pd.Series(cuts)
    return pd.DataFrame({"series_id": series_id, "seg_id": range(1, len(cuts) + 1), "t_start": (ends - length + first).astype("int64"), "t_end": (ends + first - 1).astype("int64"), "len": length.astype("int32"), "slope": slope, "intercept": intercept - slope * (first - 1), "err": sse})


def boundary_rank(series: DataFrame) -> DataFrame:
    """Merge height and rank of every even boundary."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        first = int(pdf["t"].iloc[0])
        heights = lines.bottom_up(pdf["x"].to_numpy(), 0.0).heights
        order = sorted(heights, key=lambda c: (-heights[c], c))
        return pd.DataFrame({"series_id": pdf["series_id"].iloc[0], "boundary_t": [c + first - 1 for c in order], "height": [heights[c] for c in order], "rnk": range(1, len(order) + 1)})

    return series.groupBy("series_id").applyInPandas(run, MERGE_LOG)


def candidates(ranked: DataFrame, split: DataFrame, n_select: int) -> DataFrame:
    """Ends that a decoder may use: the n_select boundaries that vanished last, and the split's own ends, so that it remains possible."""
    late = ranked.where(F.col("rnk") <= n_select).select("series_id", F.col("boundary_t").alias("t"))
    return late.unionByName(split.select("series_id", F.col("t_end").alias("t"))).distinct()


def turning_points(series: DataFrame) -> DataFrame:
    w = Window.partitionBy("series_id").orderBy("t")
    before, after = F.signum(F.col("x") - F.lag("x").over(w)), F.signum(F.lead("x").over(w) - F.col("x"))
    return series.withColumn("turns", before != after).where("turns").select("series_id", "t", "x")


def near_duplicate_points(series: DataFrame, distance: int, percent: float, scope: str = "turning") -> DataFrame:
    """Points nearer than `distance` in time whose values differ by less than `percent` of their mean: neighbouring turning points, or all points."""
    w = Window.partitionBy("series_id").orderBy("t")
    if scope == "turning":
        turns = turning_points(series)
        pairs = turns.select("series_id", F.lag("t").over(w).alias("t1"), F.col("t").alias("t2"), F.lag("x").over(w).alias("x1"), F.col("x").alias("x2"))
    else:
        # distance - 1 looks back along the window, not a join
        backs = [F.struct(F.lag("t", k).over(w).alias("t"), F.lag("x", k).over(w).alias("x")) for k in range(1, max(distance, 2))]
        pairs = series.select("series_id", F.col("t").alias("t2"), F.col("x").alias("x2"), F.explode(F.array(*backs)).alias("b")).select("series_id", F.col("b.t").alias("t1"), "t2", F.col("b.x").alias("x1"), "x2")
    mean = F.abs(F.col("x1") + F.col("x2")) / 2
    return pairs.where((F.col("t2") - F.col("t1") < distance) & (mean > 0) & (F.abs(F.col("x1") - F.col("x2")) < percent * mean)).select("series_id", "t1", "t2")
