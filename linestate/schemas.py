"""Column layouts of the derived tables."""

SERIES = "series_id string, t long, x double"
SEGMENTS = "series_id string, seg_id int, t_start long, t_end long, len int, slope double, intercept double, err double"
MERGE_LOG = "series_id string, boundary_t long, height double, rnk int"
ASSIGN = f"{SEGMENTS}, state int"
STATES = "series_id string, round int, state int, n long, mu_len double, var_len double, mu_slope double, var_slope double, pi double"
TRACE = "series_id string, round int, log_score double, m int, k int"
COST = "series_id string, prune string, n_select double, factored boolean, rounds int, n_cand int, points long, line_fits long, delta_evals long, list_scans long, seconds double"
PREDICTIONS = "series_id string, method string, t0 long, h int, yhat double, y double"
PATTERN_CORR = "ref_id string, ref_state int, other_id string, other_state int, m1 int, m2 int, f double, g double, gc double"
MODEL = (
    "series_id string, lo double, hi double, mu_len array<double>, var_len array<double>, mu_slope array<double>, var_slope array<double>, "
    "trans array<array<double>>, pi array<double>, freq array<double>, cuts array<long>, path array<int>, method string, clustering string"
)
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
