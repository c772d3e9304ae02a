"""Every registered query: a DataFrame function over a table folder, with its DuckDB twin where SQL says the same.

Doubles leave rounded (6 digits, 4 after long sums), plus zero against negative zero, so that two engines can be compared.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import clusters
from ..functions.hmm import LineStateModel
from ..operators import baselines as B
from ..operators import correlation as C
from ..operators import measures as M
from ..operators import prediction as P
from ..operators import segments as S
from ..operators import series as R
from ..operators import states as T
from ..operators import training as L
from ..operators.series import SHAPE_A, SHAPE_B
from ..sources.tables import table
from . import oracle as O
from . import workloads as W

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def r(column: Column | str, digits: int = 6) -> Column:
    column = F.col(column) if isinstance(column, str) else column
    return F.round(column.cast("double"), digits) + F.lit(0.0)


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def rounded(df: DataFrame, *names: str, digits: int = 6) -> DataFrame:
    return df.select(*(r(c, digits).alias(c) if c in names else F.col(c) for c in df.columns))


def series_out(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select("series_id", "t", r("x", digits).alias("x"))


def scaled_planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return R.normalise(R.planted(spark, sf_dir))


PLANTED = f"{O.EV15}, {O.planted('planted', SHAPE_A, SHAPE_B)}, {O.scaled('planted', 'series')}"
SEGMENTS = f"{PLANTED}, {O.TRUE_CUTS}, {O.from_cuts('series', 'cuts', 'segments')}"
ASSIGN = f"{SEGMENTS}, {O.ASSIGN}"


def true_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = F.floor((F.col("t") - 1) / 48)
    first = F.pmod(F.pmod(c * 37, F.lit(101)), F.lit(10)) < 7
    end = (F.col("t") % 48 == 0) | (F.col("t") % 48 == 36) | (F.col("t") % 48 == F.when(first, 12).otherwise(24))
    series = scaled_planted(spark, sf_dir)
    cuts = spark.range(1, 2401).withColumnRenamed("id", "t").where(end).withColumn("series_id", F.lit("planted"))
    return S.segments_from_cuts(series, cuts)


def assigned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.rule_states(true_segments(spark, sf_dir))


# series


@query(f"WITH {O.EV15} SELECT series_id, t, round(x, 9) + 0.0 AS x FROM ev15_s")
def resample_15m(spark, sf_dir):
    return series_out(R.ev15_sparse(spark, sf_dir), 9)


@query(f"WITH {O.EV15} SELECT series_id, t, round(x, 9) + 0.0 AS x FROM ev15")
def gap_fill_linear(spark, sf_dir):
    return series_out(R.ev15(spark, sf_dir), 9)


@query(f"WITH {O.EV15}, {O.scaled('ev15', 'z')} SELECT series_id, t, round(x, 6) + 0.0 AS x FROM z")
def normalise_train(spark, sf_dir):
    return series_out(R.normalise(R.ev15(spark, sf_dir)))


@query(f"WITH {O.EV15_WALK} SELECT series_id, t, round(x, 4) + 0.0 AS x FROM ev15_walk")
def cumdev_walk(spark, sf_dir):
    return series_out(R.ev15_walk(spark, sf_dir), 4)


@query(f"WITH {O.EV60} SELECT series_id, t, round(x, 9) + 0.0 AS x FROM ev60")
def event_type_series(spark, sf_dir):
    return series_out(R.ev60_type(spark, sf_dir), 9)


@query(f"WITH {O.OD_DAY} SELECT series_id, t, round(x, 1) + 0.0 AS x FROM od_day_walk")
def order_walk(spark, sf_dir):
    return series_out(R.od_day_walk(spark, sf_dir), 1)


@query(f"WITH {O.NATION} SELECT series_id, t, round(x, 4) + 0.0 AS x FROM nation_day")
def nation_series(spark, sf_dir):
    return series_out(R.od_nation(spark, sf_dir), 4)


@query(f"WITH {O.SHIP} SELECT series_id, t, round(x, 4) + 0.0 AS x FROM ship")
def ship_series(spark, sf_dir):
    return series_out(R.li_ship(spark, sf_dir), 4)


@query("SELECT 'part_saw' AS series_id, p_partkey + 1 AS t, round(p_retailprice, 6) + 0.0 AS x FROM part")
def part_sawtooth(spark, sf_dir):
    return series_out(R.part_saw(spark, sf_dir))


@query("SELECT 'vec_' || CAST(vec_id AS VARCHAR) AS series_id, CAST(p AS BIGINT) AS t, round(CAST(embedding[p] AS DOUBLE), 6) + 0.0 AS x FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS p FROM embeddings) AS e")
def vec_series(spark, sf_dir):
    return series_out(R.vec64(spark, sf_dir))


@query(f"WITH {O.EV15}, {O.planted('planted', SHAPE_A, SHAPE_B)} SELECT series_id, t, round(x, 9) + 0.0 AS x FROM planted")
def planted_series(spark, sf_dir):
    return series_out(R.planted(spark, sf_dir), 9)


@query("SELECT 'conv_' || CAST(conv_id AS VARCHAR) AS series_id, turn + 1 AS t, round(CAST(length(text) AS DOUBLE), 6) + 0.0 AS x FROM conversations")
def conversation_lengths(spark, sf_dir):
    return series_out(R.lengths_by_turn(spark, sf_dir))


@query("SELECT 'doc_' || source AS series_id, row_number() OVER (PARTITION BY source ORDER BY doc_id) AS t, round(CAST(n_chars AS DOUBLE), 6) + 0.0 AS x FROM documents")
def doc_length_series(spark, sf_dir):
    return series_out(R.document_lengths(spark, sf_dir))


# splits


@query(f"WITH {O.EV15_WALK}, {O.scaled('ev15_walk', 's')} SELECT series_id, CAST((t + 1) // 2 AS INT) AS seg_id, min(t) AS t_start, max(t) AS t_end, round(min(x), 6) + 0.0 AS lo, round(max(x), 6) + 0.0 AS hi FROM s GROUP BY ALL")
def pair_lines(spark, sf_dir):
    series = R.normalise(R.ev15_walk(spark, sf_dir))
    ends = series.withColumn("seg_id", F.ceil(F.col("t") / 2).cast("int")).groupBy("series_id", "seg_id").agg(F.min("x").alias("lo"), F.max("x").alias("hi"))
    return rounded(S.pair_lines(series).select("series_id", "seg_id", "t_start", "t_end").join(ends, ["series_id", "seg_id"]), "lo", "hi")


@query(f"""WITH {PLANTED}, p AS (SELECT *, (t + 1) // 2 AS g FROM series), b AS (SELECT *, g AS k FROM p WHERE g < 1200 UNION ALL SELECT *, g - 1 AS k FROM p WHERE g > 1)
SELECT series_id, 2 * k AS boundary_t, round(greatest(regr_syy(x, t) - regr_sxy(x, t) * regr_sxy(x, t) / regr_sxx(x, t), 0), 6) + 0.0 AS height FROM b GROUP BY series_id, k""")
def merge_costs_round1(spark, sf_dir):
    return rounded(S.merge_costs(S.pair_lines(scaled_planted(spark, sf_dir))), "height")


def rounds(eps_r: str) -> str:
    """seg: the segments after each round of merging all local minima; `gone` is the end that a merge removed, at cost `height`."""
    return f"""
seg AS (SELECT 0 AS k, true AS alive, t_start, t_end, n, st, stt, sx, sxx, stx, NULL::BIGINT AS gone, NULL::DOUBLE AS height FROM (
    SELECT min(t) AS t_start, max(t) AS t_end, count(*)::DOUBLE AS n, sum(t)::DOUBLE AS st, sum(t * t)::DOUBLE AS stt, sum(x) AS sx, sum(x * x) AS sxx, sum(t * x) AS stx FROM series GROUP BY (t + 1) // 2)
  UNION ALL
  SELECT k + 1, bool_or(any_joins), head, max(t_end), sum(n), sum(st), sum(stt), sum(sx), sum(sxx), sum(stx), min(t_end) FILTER (WHERE joins), min(cost) FILTER (WHERE joins) FROM (
    SELECT *, CASE WHEN coalesce(lag(joins) OVER (ORDER BY t_start), false) THEN lag(t_start) OVER (ORDER BY t_start) ELSE t_start END AS head, bool_or(joins) OVER () AS any_joins FROM (
      SELECT *, coalesce(cost <= {eps_r} AND (lag(cost) OVER (ORDER BY t_start) IS NULL OR lag(cost) OVER (ORDER BY t_start) > cost) AND (lead(cost) OVER (ORDER BY t_start) IS NULL OR lead(cost) OVER (ORDER BY t_start) >= cost), false) AS joins FROM (
        SELECT *, CASE WHEN nn IS NOT NULL THEN greatest(vxx - vtx * vtx / vtt, 0) END AS cost FROM (
          SELECT *, (sxx + nxx) - (sx + nx) * (sx + nx) / (n + nn) AS vxx, (stx + ntx) - (st + nt) * (sx + nx) / (n + nn) AS vtx, (stt + ntt) - (st + nt) * (st + nt) / (n + nn) AS vtt FROM (
            SELECT *, lead(n) OVER (ORDER BY t_start) AS nn, lead(st) OVER (ORDER BY t_start) AS nt, lead(stt) OVER (ORDER BY t_start) AS ntt, lead(sx) OVER (ORDER BY t_start) AS nx, lead(sxx) OVER (ORDER BY t_start) AS nxx, lead(stx) OVER (ORDER BY t_start) AS ntx FROM seg WHERE alive))))) GROUP BY k, head)
"""


SPLIT = f"WITH RECURSIVE {PLANTED}, {rounds('0.05')} SELECT 'planted' AS series_id, t_start, t_end, CAST(n AS INT) AS len FROM seg WHERE k = (SELECT max(k) FROM seg)"
HEIGHTS = f"{PLANTED}, {rounds('1e300')}, heights AS (SELECT gone AS boundary_t, height FROM seg WHERE gone IS NOT NULL)"


@query(SPLIT)
def bottom_up_segments(spark, sf_dir):
    return S.bottom_up(scaled_planted(spark, sf_dir), 0.05).select("series_id", "t_start", "t_end", "len")


@query(SPLIT)
def bottom_up_rounds(spark, sf_dir):
    return S.bottom_up_rounds(scaled_planted(spark, sf_dir), 0.05).select("series_id", "t_start", "t_end", "len")


@query(f"WITH RECURSIVE {HEIGHTS} SELECT 'planted' AS series_id, boundary_t, round(height, 6) + 0.0 AS height FROM heights")
def merge_heights(spark, sf_dir):
    return rounded(S.boundary_rank(scaled_planted(spark, sf_dir)).drop("rnk"), "height")


@query(f"""WITH RECURSIVE {HEIGHTS}, late AS (SELECT boundary_t AS t FROM heights ORDER BY height DESC, boundary_t LIMIT 240)
SELECT 'planted' AS series_id, t FROM late UNION SELECT 'planted', boundary_t FROM heights WHERE height > 0.05 UNION SELECT 'planted', 2400""")
def boundary_candidates(spark, sf_dir):
    """A tenth of the points, those whose boundaries vanish last, with the ends of the split itself."""
    series = scaled_planted(spark, sf_dir)
    return S.candidates(S.boundary_rank(series), S.bottom_up(series, 0.05), 240)


SPANS = f"""{PLANTED}, pre AS (SELECT 0::BIGINT AS t, 0.0::DOUBLE AS st, 0.0::DOUBLE AS stt, 0.0::DOUBLE AS sx, 0.0::DOUBLE AS sxx, 0.0::DOUBLE AS stx UNION ALL
  SELECT t, sum(t - 1200.0::DOUBLE) OVER w, sum((t - 1200.0::DOUBLE) * (t - 1200)) OVER w, sum(x) OVER w, sum(x * x) OVER w, sum((t - 1200.0::DOUBLE) * x) OVER w FROM series WINDOW w AS (ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
spans AS (SELECT a.t AS p, b.t AS q, (b.t - a.t)::DOUBLE AS n, b.st - a.st AS st, b.stt - a.stt AS stt, b.sx - a.sx AS sx, b.sxx - a.sxx AS sxx, b.stx - a.stx AS stx FROM pre AS a JOIN pre AS b ON b.t >= a.t + 2),
errors AS (SELECT p, q, CASE WHEN n = 2 THEN 0 ELSE greatest(sxx - sx * sx / n - power(stx - st * sx / n, 2) / (stt - st * st / n), 0) END AS sse FROM spans)"""


@query(f"WITH {SPANS} SELECT 'planted' AS series_id, q AS t, min(p) + 1 AS t_first FROM errors WHERE sse <= 0.05 GROUP BY q")
def reach_pointer(spark, sf_dir):
    return L.reach(scaled_planted(spark, sf_dir), 0.05)


@query(f"WITH {SEGMENTS} SELECT series_id, t_start, t_end, CAST(len AS INT) AS len, round(slope, 6) + 0.0 AS slope, round(intercept, 4) + 0.0 AS intercept FROM segments")
def segment_fit(spark, sf_dir):
    return rounded(rounded(true_segments(spark, sf_dir).select("series_id", "t_start", "t_end", "len", "slope", "intercept"), "slope"), "intercept", digits=4)


@query(f"WITH {SEGMENTS} SELECT series_id, t_start, round(err, 6) + 0.0 AS sse, round(sqrt(err / len), 6) + 0.0 AS rmse FROM segments")
def segment_error(spark, sf_dir):
    return true_segments(spark, sf_dir).select("series_id", "t_start", r("err").alias("sse"), r(F.sqrt(F.col("err") / F.col("len"))).alias("rmse"))


TURNS = "turns AS (SELECT * FROM (SELECT *, sign(x - lag(x) OVER w) AS a, sign(lead(x) OVER w - x) AS b FROM s WINDOW w AS (PARTITION BY series_id ORDER BY t)) AS q WHERE a <> b)"


@query(f"WITH {O.EV15_WALK}, s AS (SELECT * FROM ev15_walk), {TURNS} SELECT series_id, t, round(x, 4) + 0.0 AS x FROM turns")
def turning_points(spark, sf_dir):
    return series_out(S.turning_points(R.ev15_walk(spark, sf_dir)), 4)


@query(f"""WITH {O.EV15_WALK}, s AS (SELECT * FROM ev15_walk), {TURNS}, l AS (SELECT series_id, lag(t) OVER (ORDER BY t) AS t1, t AS t2, lag(x) OVER (ORDER BY t) AS x1, x AS x2 FROM turns)
SELECT series_id, t1, t2 FROM l WHERE t2 - t1 < 3 AND abs(x1 + x2) > 0 AND abs(x1 - x2) < 0.1 * (abs(x1 + x2) / 2)""")
def near_duplicate_points(spark, sf_dir):
    return S.near_duplicate_points(R.ev15_walk(spark, sf_dir), 3, 0.1)


# states


@query(f"WITH {ASSIGN} SELECT series_id, state, count(*) AS n, round({O.SPREAD}, 6) + 0.0 AS r FROM assign GROUP BY series_id, state")
def cluster_relative_error(spark, sf_dir):
    return rounded(T.relative_error(assigned(spark, sf_dir)), "r")


@query(f"WITH {ASSIGN}, {O.FOLLOW} SELECT series_id, src, dst, cnt, round(p, 6) + 0.0 AS p FROM follow")
def successor_probs(spark, sf_dir):
    return rounded(T.successors(assigned(spark, sf_dir)), "p")


@query(f"WITH {ASSIGN}, {O.FOLLOW} SELECT series_id, src AS state, round(sum(-p * ln(p)), 6) + 0.0 AS i FROM follow GROUP BY series_id, src")
def successor_entropy(spark, sf_dir):
    return rounded(T.successor_entropy(assigned(spark, sf_dir)), "i")


@query(f"""WITH {ASSIGN}, {O.FOLLOW}, rs AS (SELECT series_id, state, count(*) AS n, {O.SPREAD} AS r FROM assign GROUP BY series_id, state), es AS (SELECT series_id, src AS state, sum(-p * ln(p)) AS i FROM follow GROUP BY series_id, src),
w AS (SELECT rs.series_id, n, n::DOUBLE / sum(n) OVER () AS w, r, coalesce(i, 0) AS i FROM rs LEFT JOIN es ON rs.state = es.state)
SELECT series_id, round(sum(n * r), 6) + 0.0 AS r, round(sum(w * i), 6) + 0.0 AS i, round(0.5 * sum(n * r) + 0.5 * sum(w * i), 6) + 0.0 AS f FROM w GROUP BY series_id""")
def objective_f(spark, sf_dir):
    return rounded(T.objective(assigned(spark, sf_dir), 0.5), "r", "i", "f")


@query(f"""WITH {ASSIGN}, c AS (SELECT state, count(*)::DOUBLE AS n, sum(len)::DOUBLE AS l, sum(len * len)::DOUBLE AS ll, sum(slope) AS s, sum(slope * slope) AS ss FROM assign GROUP BY state),
u AS (SELECT a.state, b.state AS partner, greatest((a.ll + b.ll) / (a.n + b.n) - power((a.l + b.l) / (a.n + b.n), 2), 0) / power((a.l + b.l) / (a.n + b.n), 2)
  + greatest((a.ss + b.ss) / (a.n + b.n) - power((a.s + b.s) / (a.n + b.n), 2), 0) / power(greatest(abs((a.s + b.s) / (a.n + b.n)), 0.001), 2) AS r FROM c AS a JOIN c AS b ON a.state <> b.state)
SELECT 'planted' AS series_id, state, arg_min(partner, r) AS partner, round(min(r), 6) + 0.0 AS r FROM u GROUP BY state""")
def partner_step(spark, sf_dir):
    return rounded(T.partners(assigned(spark, sf_dir), 1e9), "r")


@query(f"""WITH {SEGMENTS}, c AS (SELECT *, CAST(floor(ln(len) / 0.2) AS BIGINT) AS len_cell, CAST(floor(slope / 0.01) AS BIGINT) AS slope_cell FROM segments), l AS (SELECT *, lead(len_cell) OVER w AS nl, lead(slope_cell) OVER w AS ns FROM c WINDOW w AS (PARTITION BY series_id ORDER BY t_start))
SELECT series_id, len_cell, slope_cell, count(*) AS n, sum(len)::DOUBLE AS s_len, sum(len * len)::DOUBLE AS s_len2, round(sum(slope), 6) + 0.0 AS s_slope, round(sum(slope * slope), 6) + 0.0 AS s_slope2, CAST(count(DISTINCT CASE WHEN nl IS NOT NULL THEN CAST(nl AS VARCHAR) || ':' || CAST(ns AS VARCHAR) END) AS INT) AS n_next, count(nl) AS followed FROM l GROUP BY 1, 2, 3""")
def micro_clusters(spark, sf_dir):
    found = T.micro_clusters(true_segments(spark, sf_dir))
    followed = F.aggregate("follow", F.lit(0).cast("long"), lambda a, v: a + v["cnt"])
    return rounded(found.withColumn("n_next", F.coalesce(F.size("follow"), F.lit(0))).withColumn("followed", F.coalesce(followed, F.lit(0))).drop("follow"), "s_slope", "s_slope2")


@query(f"WITH {ASSIGN}, {O.STATES} SELECT series_id, state, n, round(mu_len, 6) + 0.0 AS mu_len, round(var_len, 6) + 0.0 AS var_len, round(mu_slope, 6) + 0.0 AS mu_slope, round(var_slope, 8) + 0.0 AS var_slope FROM states")
def model_states(spark, sf_dir):
    found = T.model_states(assigned(spark, sf_dir)).drop("first_share", "pi")
    return rounded(rounded(found, "mu_len", "var_len", "mu_slope"), "var_slope", digits=8)


@query(f"WITH {ASSIGN}, {O.FOLLOW} SELECT series_id, src, dst, round(p, 6) + 0.0 AS p FROM follow")
def model_transitions(spark, sf_dir):
    return rounded(T.successors(assigned(spark, sf_dir)).drop("cnt"), "p")


@query(f"WITH {ASSIGN}, {O.STATES} SELECT series_id, state, pi + 0.0 AS pi FROM states")
def model_initial(spark, sf_dir):
    return T.model_states(assigned(spark, sf_dir)).select("series_id", "state", (F.col("pi") + 0.0).alias("pi"))


@query(f"WITH {ASSIGN}, {O.STATES}, {O.EMIT} SELECT series_id, t_start, state, round(logp, 4) + 0.0 AS logp FROM emit")
def emission_logp(spark, sf_dir):
    a = assigned(spark, sf_dir)
    return rounded(T.emission_logp(a, T.model_states(a)).select("series_id", "t_start", "state", "logp"), "logp", digits=4)


PARTS = f"WITH {ASSIGN}, {O.FOLLOW}, {O.STATES}, {O.EMIT}, e AS (SELECT series_id, sum(logp) AS emitted FROM emit GROUP BY series_id), m AS (SELECT series_id, sum(cnt * ln(p)) AS moved FROM follow GROUP BY series_id)"


@query(f"{PARTS} SELECT e.series_id, round(-(emitted + moved), 3) + 0.0 AS neg_log_score FROM e JOIN m ON e.series_id = m.series_id")
def production_score(spark, sf_dir):
    return T.score_parts(assigned(spark, sf_dir)).select("series_id", r(-F.col("log_score"), 3).alias("neg_log_score"))


@query(f"{PARTS} SELECT e.series_id, round(emitted, 3) + 0.0 AS emitted, round(moved, 3) + 0.0 AS moved FROM e JOIN m ON e.series_id = m.series_id")
def score_parts(spark, sf_dir):
    return rounded(T.score_parts(assigned(spark, sf_dir)).select("series_id", "emitted", "moved"), "emitted", "moved", digits=3)


@query(f"""WITH {ASSIGN}, {O.STATES}, a AS (SELECT a.series_id, t_start, t_end, mu_slope FROM assign AS a JOIN states AS s ON a.state = s.state),
p AS (SELECT s.series_id, x - avg(x) OVER (PARTITION BY t_start) - mu_slope * (t - (t_start + t_end) / 2.0) AS r FROM series AS s JOIN a ON s.t BETWEEN t_start AND t_end)
SELECT series_id, round(avg(r * r), 8) + 0.0 AS residual, count(*) AS points FROM p GROUP BY series_id""")
def residual_per_point(spark, sf_dir):
    return rounded(T.residuals(scaled_planted(spark, sf_dir), assigned(spark, sf_dir)), "residual", digits=8)


@query(f"WITH {ASSIGN}, {O.STATES} SELECT a.series_id, t_start, a.state, round(greatest(mu_len - len, 1), 6) + 0.0 AS remaining FROM assign AS a JOIN states AS s ON a.state = s.state")
def remaining_time(spark, sf_dir):
    return rounded(T.remaining_time(assigned(spark, sf_dir)), "remaining")


OCCUR = "occ AS (SELECT series_id, state, CAST(row_number() OVER (PARTITION BY state ORDER BY t_start) AS INT) AS k, (t_start + t_end) / 2.0 AS center FROM assign)"


@query(f"WITH {ASSIGN}, {OCCUR} SELECT series_id, state, k, CAST(center AS DOUBLE) AS center FROM occ")
def occurrences(spark, sf_dir):
    return T.occurrences(assigned(spark, sf_dir))


@query(f"WITH {ASSIGN}, {OCCUR}, m AS (SELECT state, count(*) AS m FROM occ GROUP BY state) SELECT 'planted' AS series_id, a.state AS s1, b.state AS s2, a.m AS m1, b.m AS m2, round(least(a.m, b.m)::DOUBLE / greatest(a.m, b.m), 6) + 0.0 AS f FROM m AS a JOIN m AS b ON a.state < b.state")
def freq_ratio(spark, sf_dir):
    return rounded(T.freq_ratio(T.occurrences(assigned(spark, sf_dir))), "f")


@query(f"""WITH {ASSIGN}, {OCCUR}, h AS (SELECT a.state AS x_state, b.state AS y_state, count(DISTINCT a.k) AS hits FROM occ AS a JOIN occ AS b ON b.center > a.center AND b.center <= a.center + 24 GROUP BY ALL), n AS (SELECT state, count(*) AS total FROM occ GROUP BY state)
SELECT 'planted' AS x_id, x_state, 'planted' AS y_id, y_state, hits, total, round(hits::DOUBLE / total, 6) + 0.0 AS confidence FROM h JOIN n ON x_state = state""")
def lagged_rule(spark, sf_dir):
    occ = T.occurrences(assigned(spark, sf_dir))
    return rounded(T.lagged_rule(occ, occ, 24), "confidence")


@query(f"""WITH RECURSIVE {ASSIGN}, {O.FOLLOW}, {O.STATES}, li AS (SELECT *, row_number() OVER (ORDER BY t_start) AS k FROM assign),
emit AS (SELECT k, t_start, s.state, -0.5 * (power(len - mu_len, 2) / var_len + ln(2 * pi() * var_len)) - 0.5 * (power(slope - mu_slope, 2) / var_slope + ln(2 * pi() * var_slope)) AS logp FROM li, states AS s),
vit AS (SELECT 1::BIGINT AS k, s.state, ln(s.pi) + e.logp AS v, [s.state] AS path FROM states AS s JOIN emit AS e ON e.k = 1 AND e.state = s.state WHERE s.pi > 0
  UNION ALL SELECT v.k + 1, f.dst, max(v.v + ln(f.p)) + min(e.logp), list_append(arg_max(v.path, v.v + ln(f.p)), f.dst) FROM vit AS v JOIN follow AS f ON f.src = v.state JOIN emit AS e ON e.k = v.k + 1 AND e.state = f.dst GROUP BY v.k, f.dst),
best AS (SELECT arg_max(path, v) AS path FROM vit WHERE k = (SELECT max(k) FROM li))
SELECT 'planted' AS series_id, t_start, CAST(path[k] AS INT) AS state FROM li, best""")
def viterbi_given_lines(spark, sf_dir):
    return L.viterbi_states(assigned(spark, sf_dir))


#: A fixed model for lengths of turns, to decode every conversation with.
TALK = LineStateModel(np.array([2.0, 3.0, 2.5]), np.array([0.5, 1.0, 0.75]), np.array([30.0, -25.0, 2.0]), np.array([900.0, 700.0, 150.0]), np.array([[0.2, 0.5, 0.3], [0.45, 0.25, 0.3], [0.35, 0.4, 0.25]]), np.array([0.5, 0.3, 0.2]), np.array([0.5, 0.3, 0.2]))
TALK_EPS = 20_000.0


def literal(rows) -> str:
    return ", ".join("(" + ", ".join(str(v) for v in row) + ")" for row in rows)


@query(f"""WITH RECURSIVE st(s, ml, vl, ms, vs, f) AS (VALUES {literal(zip(range(3), TALK.mu_len, TALK.var_len, TALK.mu_slope, TALK.var_slope, TALK.freq))}), tr(a, b, p) AS (VALUES {literal((i, j, TALK.trans[i, j]) for i in range(3) for j in range(3))}),
x AS (SELECT 'conv_' || CAST(conv_id AS VARCHAR) AS id, turn + 1 AS t, length(text)::DOUBLE AS v FROM conversations), n AS (SELECT id, max(t) AS n FROM x GROUP BY id),
g AS (SELECT a.id, a.t - 1 AS p, b.t AS q, count(*) AS len, regr_slope(c.v, c.t) AS slope, regr_syy(c.v, c.t) - power(regr_sxy(c.v, c.t), 2) / regr_sxx(c.v, c.t) AS sse FROM x AS a JOIN x AS b ON a.id = b.id AND b.t > a.t JOIN x AS c ON c.id = a.id AND c.t BETWEEN a.t AND b.t GROUP BY ALL),
l AS (SELECT id, p, q, s, -0.5 * (power(len - ml, 2) / vl + ln(2 * pi() * vl)) - 0.5 * (power(slope - ms, 2) / vs + ln(2 * pi() * vs)) AS logp FROM g, st WHERE len = 2 OR sse <= {TALK_EPS}),
w AS (SELECT l.id, q, l.s, ln(f) + logp AS v, [{{'a': 1::BIGINT, 'b': q, 's': l.s}}] AS path FROM l JOIN st ON st.s = l.s WHERE p = 0
  UNION ALL SELECT l.id, l.q, l.s, w.v + ln(tr.p) + logp, list_append(w.path, {{'a': l.p + 1, 'b': l.q, 's': l.s}}) FROM w JOIN l ON l.id = w.id AND l.p = w.q JOIN tr ON tr.a = w.s AND tr.b = l.s),
best AS (SELECT w.id, arg_max(path, v) AS path FROM w JOIN n ON n.id = w.id AND n.n = w.q GROUP BY w.id), u AS (SELECT id, unnest(path) AS e FROM best)
SELECT id AS series_id, e.a AS t_start, e.b AS t_end, CAST(e.s AS INT) AS state FROM u""")
def extended_viterbi_small(spark, sf_dir):
    """Splits and states of every conversation's lengths together; the twin tries every split and every state."""
    return L.decode_with(R.lengths_by_turn(spark, sf_dir), TALK, TALK_EPS).select("series_id", "t_start", "t_end", "state")


GAPS = f"""{ASSIGN}, {OCCUR}, m AS (SELECT state, count(*) AS m FROM occ GROUP BY state),
pairs AS (SELECT a.state AS s1, b.state AS s2, a.m AS m1, b.m AS m2, CASE WHEN a.m <= b.m THEN a.state ELSE b.state END AS short, CASE WHEN a.m <= b.m THEN b.state ELSE a.state END AS long, least(a.m, b.m) AS lo, abs(a.m - b.m) AS slack FROM m AS a JOIN m AS b ON a.state < b.state),
dp AS (SELECT s1, s2, 0::BIGINT AS i, unnest(range(0, slack + 1)) AS s, 0.0::DOUBLE AS cost FROM pairs
  UNION ALL SELECT d.s1, d.s2, d.i + 1, d.s, min(d.cost) OVER (PARTITION BY d.s1, d.s2 ORDER BY d.s ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) + power(a.center - b.center, 2) FROM dp AS d JOIN pairs AS p ON p.s1 = d.s1 AND p.s2 = d.s2 JOIN occ AS a ON a.state = p.short AND a.k = d.i + 1 JOIN occ AS b ON b.state = p.long AND b.k = d.i + 1 + d.s),
found AS (SELECT p.s1, p.s2, m1, m2, lo::DOUBLE / greatest(m1, m2) AS f, min(cost) / lo AS g FROM pairs AS p JOIN dp AS d ON p.s1 = d.s1 AND p.s2 = d.s2 AND d.i = p.lo GROUP BY ALL)"""


@query(f"WITH RECURSIVE {GAPS.replace('GROUP BY ALL)', 'GROUP BY p.s1, p.s2, m1, m2, lo)')} SELECT 'planted' AS series_id, s1, s2, CAST(m1 AS INT) AS m1, CAST(m2 AS INT) AS m2, round(f, 6) + 0.0 AS f, round(g, 4) + 0.0 AS g, round(g / f, 4) + 0.0 AS gc FROM found")
def gap_match_small(spark, sf_dir):
    return rounded(rounded(C.own_pairs(C.centre_lists(T.occurrences(assigned(spark, sf_dir)))), "f"), "g", "gc", digits=4)


@query(f"WITH RECURSIVE {GAPS.replace('GROUP BY ALL)', 'GROUP BY p.s1, p.s2, m1, m2, lo)')} SELECT 'planted' AS series_id, round(min(g / f), 4) + 0.0 AS min_gc, round(avg(g / f), 4) + 0.0 AS mean_gc, count(*) AS pairs FROM found")
def gc_summary(spark, sf_dir):
    pairs = C.own_pairs(C.centre_lists(T.occurrences(assigned(spark, sf_dir))))
    return rounded(pairs.groupBy("series_id").agg(F.min("gc").alias("min_gc"), F.avg("gc").alias("mean_gc"), F.count("*").alias("pairs")), "min_gc", "mean_gc", digits=4)


CDF = "CASE WHEN z >= 0 THEN 1 - tail ELSE tail END"


@query(f"""WITH {ASSIGN}, big AS (SELECT series_id, state FROM (SELECT series_id, state, count(*) AS n FROM assign GROUP BY ALL) AS c ORDER BY n DESC, state LIMIT 1),
v AS (SELECT series_id, state, unnest(['len', 'slope']) AS what, unnest([len::DOUBLE, slope]) AS v FROM assign SEMI JOIN big USING (series_id, state)),
z AS (SELECT *, avg(v) OVER w AS mu, nullif(stddev_pop(v) OVER w, 0) AS sd, cume_dist() OVER (PARTITION BY what ORDER BY v) AS upto, (rank() OVER (PARTITION BY what ORDER BY v) - 1)::DOUBLE / count(*) OVER w AS below FROM v WINDOW w AS (PARTITION BY what)),
y AS (SELECT *, (v - mu) / sd AS z, 1.0 / (1 + 0.2316419 * abs((v - mu) / sd)) AS k FROM z),
x AS (SELECT *, exp(-z * z / 2) / 2.5066282746310002 * k * (0.319381530 + k * (-0.356563782 + k * (1.781477937 + k * (-1.821255978 + k * 1.330274429)))) AS tail FROM y)
SELECT series_id, state, what, count(*) AS n, round(avg(v), 6) + 0.0 AS mu, round(min(sd), 6) + 0.0 AS sd, round(avg(power(z, 3)), 4) + 0.0 AS skewness, round(avg(power(z, 4)) - 3, 4) + 0.0 AS kurtosis, round(max(greatest(abs(upto - ({CDF})), abs(below - ({CDF})))), 6) + 0.0 AS ks FROM x GROUP BY series_id, state, what""")
def gaussian_fit(spark, sf_dir):
    found = M.gaussian_fit(assigned(spark, sf_dir)).select("series_id", "state", "what", "n", "mu", "sd", "skewness", "kurtosis", "ks")
    return rounded(rounded(found, "mu", "sd", "ks"), "skewness", "kurtosis", digits=4)


# correlation


@query(f"""WITH {O.NATION}, b AS (SELECT a.series_id, a.x, c.x AS x0 FROM nation_day AS a JOIN nation_day AS c ON a.t = c.t AND c.series_id = 'nation_00' AND a.series_id <> 'nation_00')
SELECT series_id, round(corr(x, x0), 6) + 0.0 AS corr, round(sqrt(sum(power(x - x0, 2))), 2) + 0.0 AS distance, count(*) AS n FROM b GROUP BY series_id""")
def pearson_pairs(spark, sf_dir):
    return rounded(rounded(C.pearson(R.od_nation(spark, sf_dir), "nation_00"), "corr"), "distance", digits=2)


@query(f"""WITH {O.NATION}, b AS (SELECT a.series_id, g.lag, a.x, c.x AS x0 FROM nation_day AS a CROSS JOIN (SELECT unnest([0, 1, 7]) AS lag) AS g JOIN nation_day AS c ON a.t = c.t + g.lag AND c.series_id = 'nation_00' AND a.series_id <> 'nation_00')
SELECT series_id, CAST(lag AS INT) AS lag, round(corr(x, x0), 6) + 0.0 AS corr FROM b GROUP BY series_id, lag""")
def lagged_correlation(spark, sf_dir):
    return rounded(C.lagged_corr(R.od_nation(spark, sf_dir), "nation_00", (0, 1, 7)), "corr")


@query(f"""WITH {O.EV15}, f AS (SELECT series_id, (t - 1) // 8 AS w, avg(x) AS mean FROM ev15 GROUP BY ALL), l AS (SELECT *, min(mean) OVER () AS lo, max(mean) OVER () AS hi FROM f)
SELECT series_id, w, CAST(least(floor((mean - lo) / (hi - lo) * 4), 3) AS INT) AS letter FROM l""")
def paa_words(spark, sf_dir):
    return C.word_symbols(R.ev15(spark, sf_dir))


@query(f"""WITH {O.EV15}, f AS (SELECT series_id, (t - 1) // 8 AS w, avg(x) AS mean FROM ev15 GROUP BY ALL), l AS (SELECT *, min(mean) OVER () AS lo, max(mean) OVER () AS hi FROM f), s AS (SELECT series_id, w, CAST(CAST(least(floor((mean - lo) / (hi - lo) * 4), 3) AS INT) AS VARCHAR) AS c FROM l),
g AS (SELECT series_id, c || lead(c, 1) OVER (ORDER BY w) || lead(c, 2) OVER (ORDER BY w) AS word FROM s) SELECT series_id, word, count(*) AS n FROM g WHERE word IS NOT NULL GROUP BY ALL HAVING count(*) >= 2""")
def frequent_words(spark, sf_dir):
    return C.frequent_words(C.word_symbols(R.ev15(spark, sf_dir)))


# baselines and measures


def base(name: str) -> str:
    return f"""WITH {O.EV15_WALK}, test AS (SELECT series_id, t - 2000 AS t, x FROM ev15_walk WHERE t > 2000), n AS (SELECT max(t) AS n FROM test),
pts AS (SELECT DISTINCT 40 + (k * 37) % (n - 110) AS t FROM n, (SELECT unnest(range(0, 50)) AS k) AS ks), win AS (SELECT *, regr_slope(x, t) OVER w AS slope, regr_intercept(x, t) OVER w AS intercept FROM test WINDOW w AS (ORDER BY t ROWS BETWEEN 19 PRECEDING AND CURRENT ROW)),
hs AS (SELECT unnest({list(P.GAPS if name == 'direction' else P.HORIZONS)}) AS h), rows_ AS (SELECT a.series_id, a.t AS t0, CAST(hs.h AS INT) AS h, a.x, a.slope, a.intercept, b.x AS y FROM win AS a JOIN pts ON a.t = pts.t CROSS JOIN hs JOIN test AS b ON b.t = a.t + hs.h)"""


@query(f"{base('values')} SELECT series_id, 'window_regression' AS method, t0, h, round(intercept + slope * (t0 + h), 3) + 0.0 AS yhat, round(y, 3) + 0.0 AS y FROM rows_")
def lr_values(spark, sf_dir):
    return rounded(P.lr_values(R.ev15_walk(spark, sf_dir)), "yhat", "y", digits=3)


@query(f"{base('values')} SELECT series_id, 'persistence' AS method, t0, h, round(x, 3) + 0.0 AS yhat, round(y, 3) + 0.0 AS y FROM rows_")
def persistence_values(spark, sf_dir):
    return rounded(P.persistence_values(R.ev15_walk(spark, sf_dir)), "yhat", "y", digits=3)


@query(f"{base('direction')} SELECT series_id, 'window_regression' AS method, t0, h, CAST(sign(slope) AS DOUBLE) AS yhat, CAST(sign(y - x) AS DOUBLE) AS y FROM rows_")
def regression_direction(spark, sf_dir):
    return P.regression_direction(R.ev15_walk(spark, sf_dir))


@query(f"{base('direction')} SELECT series_id, 'random' AS method, t0, h, CASE WHEN (((t0 * 7919 + h * 104729) % 65537) * 31) % 257 >= 128 THEN 1.0::DOUBLE ELSE -1.0::DOUBLE END AS yhat, CAST(sign(y - x) AS DOUBLE) AS y FROM rows_")
def rand_direction(spark, sf_dir):
    return P.random_direction(R.ev15_walk(spark, sf_dir))


@query(f"{base('direction')} SELECT series_id, 'window_regression' AS method, h, count(*) AS n, round(avg(CASE WHEN sign(slope) = sign(y - x) THEN 1.0 ELSE 0.0 END), 6) + 0.0 AS accuracy FROM rows_ GROUP BY series_id, h")
def binary_accuracy_lr(spark, sf_dir):
    return rounded(P.errors(P.regression_direction(R.ev15_walk(spark, sf_dir)), "direction"), "accuracy")


@query(f"{base('values')} SELECT series_id, 'window_regression' AS method, h, count(*) AS n, round(avg(abs((intercept + slope * (t0 + h) - y) / y)), 4) + 0.0 AS abs_mean FROM rows_ WHERE abs(y) >= 1e-6 GROUP BY series_id, h")
def value_error_lr(spark, sf_dir):
    return rounded(P.errors(P.lr_values(R.ev15_walk(spark, sf_dir))).select("series_id", "method", "h", "n", "abs_mean"), "abs_mean", digits=4)


@query(f"{base('direction')} SELECT r.series_id, r.t0, r.h, round(regr_slope(f.x, f.t), 6) + 0.0 AS y FROM (SELECT a.series_id, a.t AS t0, CAST(hs.h AS INT) AS h FROM test AS a JOIN pts ON a.t = pts.t CROSS JOIN hs) AS r JOIN test AS f ON f.t BETWEEN r.t0 + r.h + 1 AND r.t0 + r.h + 20 GROUP BY ALL")
def trend_truth(spark, sf_dir):
    return rounded(P.trend_truth(R.ev15_walk(spark, sf_dir)), "y")


@query(f"WITH {O.EV15_WALK}, l AS (SELECT series_id, t, x, lag(x, 1) OVER (ORDER BY t) AS l1, lag(x, 2) OVER (ORDER BY t) AS l2 FROM ev15_walk WHERE t <= 2000) SELECT series_id, round(covar_pop(x, l1), 2) + 0.0 AS c1, round(covar_pop(x, l2), 2) + 0.0 AS c2, round(covar_pop(l1, l2), 2) + 0.0 AS c12, round(var_pop(l1), 2) + 0.0 AS v1 FROM l WHERE l2 IS NOT NULL GROUP BY series_id")
def ar_moments(spark, sf_dir):
    return rounded(B.lag_moments(R.ev15_walk(spark, sf_dir).where("t <= 2000")), "c1", "c2", "c12", "v1", digits=2)


@query(f"""WITH {O.EV15}, {O.scaled('ev15', 's')}, b AS (SELECT series_id, t, CAST(least(greatest(floor(x * 10), 0), 9) AS INT) AS bin FROM s), p AS (SELECT series_id, bin AS src, lead(bin) OVER (ORDER BY t) AS dst FROM b), c AS (SELECT series_id, src, dst, count(*) AS n FROM p WHERE dst IS NOT NULL GROUP BY ALL),
q AS (SELECT *, n::DOUBLE / sum(n) OVER (PARTITION BY src) AS pr FROM c) SELECT series_id, src, CAST(sum(n) AS BIGINT) AS n, round(sum(-pr * ln(pr)), 6) + 0.0 AS entropy FROM q GROUP BY series_id, src""")
def value_state_entropy(spark, sf_dir):
    return rounded(B.value_states(R.normalise(R.ev15(spark, sf_dir)), 10), "entropy")


@query(f"WITH {ASSIGN} SELECT series_id, state, count(*) AS n, round(avg(slope), 6) + 0.0 AS mu, round(stddev_pop(slope), 6) + 0.0 AS sd, CAST(sum(CASE WHEN abs(slope - m) <= s THEN 1 ELSE 0 END) AS BIGINT) AS within_one FROM (SELECT *, avg(slope) OVER (PARTITION BY state) AS m, stddev_pop(slope) OVER (PARTITION BY state) AS s FROM assign) AS q GROUP BY series_id, state HAVING count(*) > 2")
def gaussian_check(spark, sf_dir):
    return rounded(B.gaussian_check(assigned(spark, sf_dir)), "mu", "sd")


# surface


@query("SELECT event_type, day, count(*) AS n, CAST(grouping(event_type) AS INT) AS g1 FROM (SELECT event_type, strftime(ts, '%Y-%m-%d') AS day FROM events) AS e GROUP BY ROLLUP (event_type, day)")
def event_rollup(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))
    return e.rollup("event_type", "day").agg(F.count("*").alias("n"), F.grouping("event_type").cast("int").alias("g1"))


@query(f"{base('direction')} SELECT method, coalesce(h, -1) AS h, count(*) AS n FROM (SELECT 'window_regression' AS method, h FROM rows_ UNION ALL SELECT 'random' AS method, h FROM rows_) AS u GROUP BY CUBE (method, h)")
def method_cube(spark, sf_dir):
    s = R.ev15_walk(spark, sf_dir)
    return P.regression_direction(s).unionByName(P.random_direction(s)).cube("method", "h").agg(F.count("*").alias("n")).select("method", F.coalesce("h", F.lit(-1)).alias("h"), "n")


@query("SELECT series_id, t, CAST(rank() OVER w AS INT) AS rnk, CAST(ntile(4) OVER w AS INT) AS quarter, round(percent_rank() OVER w, 6) + 0.0 AS pr, round(cume_dist() OVER w, 6) + 0.0 AS cd FROM (SELECT 'conv_' || CAST(conv_id AS VARCHAR) AS series_id, turn + 1 AS t, length(text) AS x FROM conversations) AS c WINDOW w AS (PARTITION BY series_id ORDER BY x, t)")
def window_ranks(spark, sf_dir):
    w = Window.partitionBy("series_id").orderBy("x", "t")
    s = R.lengths_by_turn(spark, sf_dir)
    return s.select("series_id", "t", F.rank().over(w).alias("rnk"), F.ntile(4).over(w).alias("quarter"), r(F.percent_rank().over(w)).alias("pr"), r(F.cume_dist().over(w)).alias("cd"))


@query(f"WITH {ASSIGN}, q AS (SELECT unnest(range(5, 2400, 97)) AS t0) SELECT t0, arg_max(state, t_start) AS state, max(t_start) AS since FROM q JOIN assign ON t_start <= t0 GROUP BY t0")
def asof_state(spark, sf_dir):
    asked = spark.range(5, 2400, 97).select(F.lit("planted").alias("series_id"), F.col("id").alias("t0"))
    return B.as_of(asked, assigned(spark, sf_dir)).select("t0", "state", "since")


@query("SELECT CAST(floor(epoch(e.ts - TIMESTAMP '2024-01-01') / 86400) AS BIGINT) AS day, count(*) AS n FROM events AS e WHERE EXISTS (SELECT 1 FROM events AS p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND e.event_type = 'view' AND p.ts > e.ts AND p.ts <= e.ts + INTERVAL 1 DAY) GROUP BY 1")
def interval_join_events(spark, sf_dir):
    return B.followed_by(table(spark, sf_dir, "events"), "view", "purchase", 86_400)


@query("SELECT source, count(*) AS n, count(*) FILTER (WHERE doc_id IN (SELECT doc_id FROM labels)) AS labelled FROM documents GROUP BY source")
def semi_anti_series(spark, sf_dir):
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "source"), table(spark, sf_dir, "labels").select("doc_id")
    semi = docs.join(labels, "doc_id", "left_semi").withColumn("hit", F.lit(1))
    anti = docs.join(labels, "doc_id", "left_anti").withColumn("hit", F.lit(0))
    return semi.unionByName(anti).groupBy("source").agg(F.count("*").alias("n"), F.sum("hit").alias("labelled"))


@query(f"WITH {PLANTED}, {O.TRUE_CUTS}, a AS (SELECT t FROM cuts), b AS (SELECT t FROM a WHERE t % 36 = 0) SELECT 'both' AS part, t FROM (SELECT t FROM a INTERSECT SELECT t FROM b) AS i UNION ALL SELECT 'first' AS part, t FROM (SELECT t FROM a EXCEPT SELECT t FROM b) AS e")
def set_ops_cuts(spark, sf_dir):
    a = true_segments(spark, sf_dir).select(F.col("t_end").alias("t"))
    b = a.where("t % 36 = 0")
    return a.intersect(b).select(F.lit("both").alias("part"), "t").unionByName(a.subtract(b).select(F.lit("first").alias("part"), "t"))


@query("SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract(props, '$.k') AS INT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_type", F.from_json("props", "k int")["k"].alias("k")).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("k"))


@query("SELECT label, count(*) AS n, round(avg(list_max(embedding)::DOUBLE), 5) + 0.0 AS top, round(avg(list_sum(list_transform(embedding, lambda v: abs(v::DOUBLE)))), 5) + 0.0 AS mass FROM embeddings GROUP BY label")
def array_functions(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").select("label", F.transform("embedding", lambda v: v.cast("double")).alias("v"))
    return rounded(e.groupBy("label").agg(F.count("*").alias("n"), F.avg(F.array_max("v")).alias("top"), F.avg(F.aggregate(F.transform("v", F.abs), F.lit(0.0), lambda a, b: a + b)).alias("mass")), "top", "mass", digits=5)


@query(f"WITH {ASSIGN}, {O.FOLLOW} SELECT series_id, src AS state, count(*) AS n_next, CAST(sum(cnt) AS BIGINT) AS total FROM follow GROUP BY series_id, src")
def map_successors(spark, sf_dir):
    maps = T.successors(assigned(spark, sf_dir)).groupBy("series_id", F.col("src").alias("state")).agg(F.map_from_entries(F.collect_list(F.struct("dst", "cnt"))).alias("next"))
    return maps.select("series_id", "state", F.size("next").cast("long").alias("n_next"), F.aggregate(F.map_values("next"), F.lit(0).cast("long"), lambda a, v: a + v).alias("total"))


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM g) SELECT user_id, count(DISTINCT k) AS sessions, count(*) AS events FROM s GROUP BY user_id")
def session_users(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    sessions = e.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return sessions.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query(f"WITH {O.EV15} SELECT series_id, t, round(avg(x) OVER (ORDER BY t ROWS BETWEEN 19 PRECEDING AND CURRENT ROW), 9) + 0.0 AS x FROM ev15")
def sliding_mean(spark, sf_dir):
    w = Window.partitionBy("series_id").orderBy("t").rowsBetween(-19, 0)
    return series_out(R.ev15(spark, sf_dir).withColumn("x", F.avg("x").over(w)), 9)


@query("SELECT strftime(ts, '%Y-%m-%d') AS day, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS \"{t}\"" for t in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY 1")
def event_pivot(spark, sf_dir):
    kinds = ["click", "error", "purchase", "signup", "view"]
    e = table(spark, sf_dir, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))
    return e.groupBy("day").pivot("event_type", kinds).agg(F.count("event_type")).select("day", *(F.coalesce(k, F.lit(0)).alias(k) for k in kinds))


@query(f"WITH {ASSIGN}, {O.STATES} SELECT series_id, state, unnest(['mu_len', 'var_len']) AS measure, round(unnest([mu_len, var_len]), 6) + 0.0 AS value FROM states")
def state_unpivot(spark, sf_dir):
    wide = T.model_states(assigned(spark, sf_dir)).select("series_id", "state", "mu_len", "var_len")
    return rounded(wide.unpivot(["series_id", "state"], ["mu_len", "var_len"], "measure", "value"), "value")


@query("""WITH d AS (SELECT CAST(min(ts) AS DATE) AS first FROM events), c AS (SELECT CAST(hour(ts) * 4 + minute(ts) // 15 + 1 AS BIGINT) AS tick, count(*) AS n FROM events GROUP BY 1)
SELECT x.tick, strftime(first + INTERVAL 15 MINUTE * (x.tick - 1), '%Y-%m-%d %H:%M') AS begins, coalesce(n, 0) AS n FROM d, (SELECT unnest(range(1, 97)) AS tick) AS x LEFT JOIN c ON c.tick = x.tick""")
def tick_calendar(spark, sf_dir):
    """The ticks of the first day with events by a recursive table expression, and the events of all days that fall in each."""
    table(spark, sf_dir, "events").select("ts").createOrReplaceTempView("linestate_times")
    return spark.sql("""WITH RECURSIVE day(tick, begins) AS (SELECT CAST(1 AS BIGINT), CAST(CAST(min(ts) AS DATE) AS TIMESTAMP_NTZ) FROM linestate_times UNION ALL SELECT tick + 1, begins + INTERVAL '15' MINUTE FROM day WHERE tick < 96),
    c AS (SELECT CAST(hour(ts) * 4 + minute(ts) DIV 15 + 1 AS BIGINT) AS tick, count(*) AS n FROM linestate_times GROUP BY 1)
    SELECT day.tick, date_format(begins, 'yyyy-MM-dd HH:mm') AS begins, coalesce(n, 0L) AS n FROM day LEFT JOIN c ON c.tick = day.tick""")


@query(f"WITH {SEGMENTS} SELECT series_id, t_start, round(err / len, 8) + 0.0 AS mse, CASE WHEN slope > 0.005 THEN 'up' WHEN slope < -0.005 THEN 'down' ELSE 'flat' END AS direction FROM segments")
def sql_surface(spark, sf_dir):
    """Segments as a view, and functions over them, in SQL."""
    true_segments(spark, sf_dir).createOrReplaceTempView("linestate_segments")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION line_direction(slope DOUBLE) RETURNS STRING RETURN CASE WHEN slope > 0.005 THEN 'up' WHEN slope < -0.005 THEN 'down' ELSE 'flat' END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION line_mse(err DOUBLE, len INT) RETURNS DOUBLE RETURN err / len")
    return spark.sql("SELECT series_id, t_start, round(line_mse(err, len), 8) + 0.0D AS mse, line_direction(slope) AS direction FROM linestate_segments")


@query(f"WITH {ASSIGN} SELECT series_id, state, round({O.SPREAD}, 6) + 0.0 AS r FROM assign GROUP BY series_id, state")
def spread_udaf(spark, sf_dir):
    """The spread of a cluster as a user-defined aggregate over Arrow batches."""

    def spread_of(length: pd.Series, slope: pd.Series) -> float:
        n = len(length)
        return float(clusters.spread(n, length.sum(), (length**2).sum(), slope.sum(), (slope**2).sum()))

    a = assigned(spark, sf_dir).withColumn("len", F.col("len").cast("double"))
    return rounded(a.groupBy("series_id", "state").agg(F.pandas_udf(spread_of, "double")("len", "slope").alias("r")), "r")


for _f in W.ALL:
    query()(_f)
