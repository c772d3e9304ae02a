"""DuckDB SQL for the canonical series, as common table expressions that the query twins put together."""

from __future__ import annotations


def sparse(table: str, ts: str, value: str, origin: str, width_us: int, out: str, series: str, where: str = "", source: str | None = None) -> str:
    return f"{out} AS (SELECT {series} AS series_id, CAST(floor((epoch_us({ts}) - epoch_us(TIMESTAMP '{origin}')) / {width_us}.0) AS BIGINT) + 1 AS t, {value} AS x FROM {source or table} {where} GROUP BY 1, 2)"


def full(src: str, out: str, ticks: int) -> str:
    return f"{out} AS (SELECT s.series_id, g.t, d.x FROM (SELECT DISTINCT series_id FROM {src}) AS s CROSS JOIN (SELECT unnest(range(1, {ticks} + 1)) AS t) AS g LEFT JOIN {src} AS d ON d.series_id = s.series_id AND d.t = g.t)"


def linear(src: str, out: str, ticks: int) -> str:
    back, ahead = "ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW", "ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING"
    w = "PARTITION BY series_id ORDER BY t"
    known = "CASE WHEN x IS NOT NULL THEN t END"
    return f"""{full(src, out + '_c', ticks)},
{out}_w AS (SELECT series_id, t, x, last_value(x IGNORE NULLS) OVER ({w} {back}) AS x0, last_value({known} IGNORE NULLS) OVER ({w} {back}) AS t0,
  first_value(x IGNORE NULLS) OVER ({w} {ahead}) AS x1, first_value({known} IGNORE NULLS) OVER ({w} {ahead}) AS t1 FROM {out}_c),
{out} AS (SELECT series_id, t, coalesce(x, x0 + (x1 - x0) * (t - t0) / nullif(t1 - t0, 0), x0, x1) AS x FROM {out}_w)"""


def zero(src: str, out: str, ticks: int) -> str:
    return f"{full(src, out + '_c', ticks)}, {out} AS (SELECT series_id, t, coalesce(x, 0.0) AS x FROM {out}_c)"


def walk(src: str, out: str, name: str | None = None) -> str:
    label = f"'{name}'" if name else "series_id"
    return f"""{out}_d AS (SELECT series_id, t, x - avg(CASE WHEN t <= 2000 THEN x END) OVER (PARTITION BY series_id) AS x FROM {src}),
{out} AS (SELECT {label} AS series_id, t, sum(x) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS x FROM {out}_d)"""


def scaled(src: str, out: str) -> str:
    part = "CASE WHEN t <= 2000 THEN x END"
    return f"{out}_l AS (SELECT *, min({part}) OVER (PARTITION BY series_id) AS lo, max({part}) OVER (PARTITION BY series_id) AS hi FROM {src}), {out} AS (SELECT series_id, t, (x - lo) / nullif(hi - lo, 0) AS x FROM {out}_l)"


EV15 = f"{sparse('events', 'ts', 'avg(value)', '2024-01-01', 900_000_000, 'ev15_s', chr(39) + 'ev15' + chr(39))}, {linear('ev15_s', 'ev15', 2880)}"
EV15_WALK = f"{EV15}, {walk('ev15', 'ev15_walk', 'ev15_walk')}"
EV60 = f"""{sparse('events', 'ts', 'avg(value)', '2024-01-01', 3_600_000_000, 'ev60_s', "'ev60_' || event_type")}, {linear('ev60_s', 'ev60', 720)}"""
DAY = 86_400_000_000
OD_DAY = f"""{sparse('orders', 'o_orderdate', 'sum(o_totalprice)', '1995-01-01', DAY, 'od_s', "'od_day_walk'")}, {zero('od_s', 'od', 2405)}, {walk('od', 'od_day_walk')}"""
NATION = f"""{sparse('orders', 'o_orderdate', 'sum(o_totalprice)', '1995-01-01', DAY, 'na_s', "'nation_' || lpad(CAST(c_nationkey AS VARCHAR), 2, '0')", 'WHERE c_nationkey BETWEEN 0 AND 11', 'orders JOIN customer ON o_custkey = c_custkey')}, {zero('na_s', 'nation_day', 2405)}"""
SHIP = f"""{sparse('lineitem', 'l_shipdate', 'sum(l_quantity)', '1995-01-02', DAY, 'sh_s', "'li_ship'")}, {zero('sh_s', 'ship', 2499)}"""


def steps(p: str, shape) -> str:
    out, at = "0.0", sum(n for n, _ in shape)
    for n, step in reversed(shape):
        at -= n
        out = f"CASE WHEN {p} < {at + n} THEN {step} ELSE {out} END"
    return out


def planted(out: str, a, b, shift: int = 0) -> str:
    p, c = f"(((t - 1 - {shift}) % 48 + 48) % 48)", f"CAST(floor((t - 1 - {shift}) / 48.0) AS BIGINT)"
    first = f"((({c} * 37) % 101 + 101) % 101) % 10 < 7"
    return f"""{out}_s AS (SELECT t, x, CASE WHEN t <= {shift} THEN 0.0 WHEN {first} THEN {steps(p, a)} ELSE {steps(p, b)} END AS step FROM ev15 WHERE t <= 2400),
{out} AS (SELECT '{out}' AS series_id, t, CAST(sum(CAST(step AS DOUBLE)) OVER (ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS DOUBLE) + 0.01 * (x - 50) / 50 AS x FROM {out}_s)"""


def from_cuts(series: str, cuts: str, out: str) -> str:
    """Segments of `series` ending at the ticks of `cuts` (t)."""
    return f"""{out}_m AS (SELECT s.series_id, s.t, s.x, first_value(c.t IGNORE NULLS) OVER (PARTITION BY s.series_id ORDER BY s.t ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS t_end FROM {series} AS s LEFT JOIN {cuts} AS c ON s.t = c.t),
{out} AS (SELECT series_id, t_end, min(t) AS t_start, count(*) AS len, regr_slope(x, t) AS slope, regr_intercept(x, t) AS intercept, greatest(regr_syy(x, t) - regr_sxy(x, t) * regr_sxy(x, t) / regr_sxx(x, t), 0) AS err FROM {out}_m WHERE t_end IS NOT NULL GROUP BY series_id, t_end)"""


TRUE_CUTS = """cuts AS (SELECT t FROM (SELECT unnest(range(1, 2401)) AS t) AS r WHERE t % 48 = 0 OR t % 48 = 36
  OR t % 48 = CASE WHEN ((((t - 1) // 48) * 37) % 101) % 10 < 7 THEN 12 ELSE 24 END)"""
ASSIGN = "assign AS (SELECT *, CASE WHEN slope > 0.005 THEN 2 WHEN slope < -0.005 THEN 0 ELSE 1 END * 2 + CASE WHEN len > 16 THEN 1 ELSE 0 END AS state FROM segments)"
FOLLOW = """pairs AS (SELECT series_id, state AS src, lead(state) OVER (PARTITION BY series_id ORDER BY t_start) AS dst FROM assign),
counts AS (SELECT series_id, src, dst, count(*) AS cnt FROM pairs WHERE dst IS NOT NULL GROUP BY ALL),
follow AS (SELECT *, cnt::DOUBLE / sum(cnt) OVER (PARTITION BY series_id, src) AS p FROM counts)"""
SPREAD = "var_pop(len) / power(avg(len), 2) + var_pop(slope) / power(greatest(abs(avg(slope)), 0.001), 2)"
STATES = """firsts AS (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY t_start) = 1 AS is_first FROM assign),
states AS (SELECT series_id, state, count(*) AS n, avg(len) AS mu_len, greatest(var_pop(len), 0.25) AS var_len, avg(slope) AS mu_slope, greatest(var_pop(slope), 1e-6) AS var_slope, max(CASE WHEN is_first THEN 1.0 ELSE 0.0 END)::DOUBLE AS pi FROM firsts GROUP BY series_id, state)"""
EMIT = """emit AS (SELECT a.*, mu_len, mu_slope, -0.5 * (power(len - mu_len, 2) / var_len + ln(2 * pi() * var_len)) - 0.5 * (power(slope - mu_slope, 2) / var_slope + ln(2 * pi() * var_slope)) AS logp
  FROM assign AS a JOIN states AS s ON a.series_id = s.series_id AND a.state = s.state)"""
