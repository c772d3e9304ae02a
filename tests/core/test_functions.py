import itertools

import numpy as np
import pytest

from linestate.functions import clusters, forecast, hmm, lines
from linestate.streaming.monitor import replay


def walk(seed, n):
    return np.random.default_rng(seed).normal(size=n).cumsum()


def random_model(rng, k):
    a = rng.random((k, k))
    a /= a.sum(axis=1, keepdims=True)
    pi = rng.random(k)
    return hmm.LineStateModel(rng.uniform(2, 5, k), rng.uniform(0.3, 2, k), rng.normal(size=k), rng.uniform(0.2, 1, k), a, pi / pi.sum(), pi / pi.sum())


def every_split(x, eps, p=0, ends=None):
    n = len(x)
    if p == n:
        yield []
    for q in range(p + 2, n + 1):
        if (ends is None or q in ends or q == n) and lines.Prefix(x).error(p, q) <= eps:
            for rest in every_split(x, eps, q, ends):
                yield [q, *rest]


def best_of_all(x, model, eps, ends=None, prior="trained"):
    best = -np.inf
    for cuts in every_split(x, eps, 0, ends):
        length, slope, _, _ = hmm.lines_of(x, cuts)
        for states in itertools.product(range(model.k), repeat=len(cuts)):
            best = max(best, hmm.score(model, length, slope, np.array(states), prior))
    return best


@pytest.mark.parametrize("seed", range(25))
def test_decode_is_exhaustive_search(seed):
    rng = np.random.default_rng(seed)
    x, model = walk(seed, int(rng.integers(4, 11))), random_model(rng, int(rng.integers(1, 4)))
    ends = sorted(rng.choice(np.arange(2, len(x)), size=min(3, len(x) - 2), replace=False).tolist()) if seed % 2 and len(x) > 2 else None
    expect = best_of_all(x, model, 1.5, ends)
    for prune, factored in itertools.product(("none", "reach", "reach+bound"), (True, False)):
        found = hmm.decode(x, model, 1.5, ends, prune, factored)
        assert found.log_score == pytest.approx(expect, abs=1e-9)
        if found.feasible:
            length, slope, _, sse = hmm.lines_of(x, found.cuts)
            assert hmm.score(model, length, slope, found.states) == pytest.approx(expect, abs=1e-9) and (sse <= 1.5 + 1e-9).all()


def test_pruning_saves_work_and_changes_nothing():
    x = walk(1, 200) / 10
    model = hmm.train(x, 0.05, 0.3, refined=False).model
    none, reach, bound = (hmm.decode(x, model, 0.05, prune=p) for p in ("none", "reach", "reach+bound"))
    assert none.cuts == reach.cuts == bound.cuts and none.log_score == pytest.approx(bound.log_score)
    assert reach.cost.line_fits < none.cost.line_fits and bound.cost.delta_evals <= reach.cost.delta_evals
    assert hmm.decode(x, model, 0.05, prune="reach", factored=False).cost.delta_evals == reach.cost.delta_evals * model.k


@pytest.mark.parametrize("seed", range(20))
def test_refinement_never_lowers_the_score(seed):
    x = walk(seed, 150) / 12
    scores = [r["log_score"] for r in hmm.train(x, 0.02, 0.3, 0.2).trace]
    assert all(b >= a - 1e-9 for a, b in itertools.pairwise(scores))


def test_estimates_are_maximum_likelihood():
    rng = np.random.default_rng(1)
    length, slope, states = rng.uniform(4, 40, 60), rng.normal(size=60), rng.integers(0, 3, 60)
    states[:3] = [0, 1, 2]
    model = hmm.fit_model(length, slope, states)
    best = hmm.score(model, length, slope, states)
    for field in ("mu_len", "var_len", "mu_slope", "var_slope"):
        for factor in (0.97, 1.03):
            moved = hmm.LineStateModel(**{**vars(model), field: getattr(model, field) * factor})
            assert hmm.score(moved, length, slope, states) < best
    emitted, moved = hmm.score_parts(model, length, slope, states)
    assert emitted + moved == pytest.approx(best)


def test_viterbi_and_baum_welch():
    rng = np.random.default_rng(7)
    model = random_model(rng, 3)
    length, slope = rng.uniform(2, 6, 6), rng.normal(size=6)
    path, value = hmm.viterbi(model, length, slope)
    scores = {s: hmm.score(model, length, slope, np.array(s)) for s in itertools.product(range(3), repeat=6)}
    assert value == pytest.approx(max(scores.values())) and scores[tuple(path)] == pytest.approx(value)
    seen = hmm.baum_welch(rng.integers(0, 3, 150), 2, 3, 30)[3]
    assert all(b >= a - 1e-9 for a, b in itertools.pairwise(seen))


def test_chunks_with_forced_seams():
    x = walk(3, 90) / 12
    found = hmm.train(x, 0.05, 0.3)
    free = hmm.decode(x, found.model, 0.05, prior="freq")
    seams = [free.cuts[len(free.cuts) // 2]]
    parts = hmm.decode_chunked(x, found.model, 0.05, seams, "freq")
    assert parts.log_score == pytest.approx(free.log_score, abs=1e-9) and parts.cuts == free.cuts and (parts.states == free.states).all()
    forced = hmm.decode_chunked(x, found.model, 0.05, [31, 60], "freq")
    length, slope, _, sse = hmm.lines_of(x, forced.cuts)
    assert {31, 60} <= set(forced.cuts) and (sse <= 0.05 + 1e-9).all() and forced.log_score <= free.log_score + 1e-9
    assert hmm.score(found.model, length, slope, forced.states, "freq") == pytest.approx(forced.log_score, abs=1e-9)


def test_refinement_splits_what_others_have_split():
    # a rise of two slopes, in one line the first time (its parts meet flatly), in two lines later; the same lines before and after
    down, gentle, steep = np.full(12, -0.06), np.full(12, 0.02), np.full(12, 0.05)
    rng = np.random.default_rng(4)
    x = np.concatenate([[0.0], np.cumsum(np.concatenate([down, gentle, steep] * 12))]) + rng.normal(size=433) * 0.001
    cuts = [12 * k + 1 for k in range(1, 37)]
    drawn = [c for c in cuts if c != 25]  # the first rise as one line
    length, slope, _, _ = hmm.lines_of(x, drawn)
    states = np.array([0, 3, *[0, 1, 2] * 11])
    model = hmm.fit_model(length, slope, states)
    found, ends, path, trace = hmm.refine(x, model, drawn, states, 0.2, cuts)
    assert 25 in ends and found.k == 3 and len(ends) == 36 and trace[-1]["log_score"] > trace[0]["log_score"]


def test_many_lines_raise_unless_asked_for():
    x = walk(8, 200)
    with pytest.raises(ValueError, match="max_lines"):
        hmm.train(x, 0.01, 0.3, max_lines=10)
    assert hmm.train(x, 0.01, 0.3, max_lines=10, micro=True).clustering == "micro" and hmm.train(x, 0.01, 0.3).clustering == "lines"


@pytest.mark.parametrize("noise", [0.0, 0.002])
def test_refinement_splits_a_rise_again(noise):
    # a rise of two slopes is one line at first and two lines later, between the same falls; the state of the one line is noise
    repeats, eps_r = 6, 0.2
    step = np.tile(np.concatenate([np.full(10, -0.08), np.full(8, 0.03), np.full(8, 0.07)]), repeats)
    x = step.cumsum() + noise * np.random.default_rng(0).normal(size=len(step))
    cuts = [10, 26] + [26 * k + end for k in range(1, repeats) for end in (10, 18, 26)]
    states = np.array([0, 3] + [0, 1, 2] * (repeats - 1))
    assert lines.Prefix(x).line(10, 26)[2] <= eps_r  # so the error alone does not ask for a cut
    length, slope, _, _ = hmm.lines_of(x, cuts)
    model, found, path, trace = hmm.refine(x, hmm.fit_model(length, slope, states), cuts, states, eps_r, None)
    assert found == [26 * k + end for k in range(repeats) for end in (10, 18, 26)]
    assert model.k == 3 and path.tolist() == [0, 1, 2] * repeats
    assert trace[-1]["log_score"] > trace[0]["log_score"]


def test_delayed_rises_after_bursts():
    # four rises of one series follow the bursts of another, 5 ticks late, one stands alone
    bursts, rises = [10, 50, 90, 130], [15, 55, 75, 95, 135]
    assert forecast.pattern_correlation(bursts, rises) == forecast.pattern_correlation(rises, bursts) == (0.8, 25.0, 31.25)
    assert forecast.gap_match(bursts, rises, "free") == pytest.approx(0.0)


def test_objective_weighs_spread_by_size():
    length, slope, states = np.array([10.0, 12, 20, 20]), np.array([0.1, 0.1, 0.5, 0.5]), np.array([0, 0, 1, 1])
    r, i, f = clusters.objective(length, slope, states, 0.25)
    assert r == pytest.approx(2 * (1 / 121)) and f == pytest.approx(0.25 * r + 0.75 * i)
    assert clusters.objective(length, slope, states, 0.25, normalised=True)[0] == pytest.approx(r / 4)


def test_reach_is_the_longest_feasible_line():
    x = walk(9, 80) / 10
    prefix = lines.Prefix(x)
    for q, p in lines.reach(x, 0.05):
        assert p == min(s for s in range(q - 1) if s == q - 2 or prefix.error(s, q) <= 0.05)


def naive_bottom_up(x, eps):
    cuts, heights = lines.pairs(len(x)), {}
    prefix, final = lines.Prefix(x), None
    while len(cuts) > 1:
        starts = [0, *cuts[:-1]]
        cost, i = min((prefix.error(starts[i], cuts[i + 1]), i) for i in range(len(cuts) - 1))
        if final is None and cost > eps:
            final = list(cuts)
        heights[cuts[i]] = cost
        del cuts[i]
    return final or list(cuts), heights


@pytest.mark.parametrize("n", [2, 3, 4, 5, 17, 60, 61])
def test_bottom_up_equals_plain_search(n):
    for seed in range(8):
        x = walk(seed, n)
        found = lines.bottom_up(x, 2.0)
        cuts, heights = naive_bottom_up(x, 2.0)
        assert found.cuts == cuts and found.heights == pytest.approx(heights)
        for other in (lines.sliding(x, 2.0), lines.top_down(x, 2.0)):
            assert other[-1] == n and all(b - a >= 2 for a, b in itertools.pairwise([0, *other]))


def test_errors_and_edges():
    assert lines.Prefix(np.array([1.0, 1.0, 1.0])).error(0, 3) == 0
    x = walk(2, 12)
    slope, level = np.polyfit(np.arange(3, 9), x[2:8], 1)
    r = x[2:8] - level - slope * np.arange(3, 9)
    p = lines.Prefix(x)
    assert p.error(2, 8) == pytest.approx((r**2).sum()) and p.error(2, 8, "rmse") == pytest.approx(np.sqrt((r**2).mean())) and p.error(2, 8, "maxabs") == pytest.approx(np.abs(r).max())
    assert hmm.train(np.zeros(40), 0.01, 0.3).model.k == 1
    assert lines.bottom_up(np.array([1.0, 2.0, 4.0]), 0.0).cuts == [3]
    assert lines.near_duplicates(np.array([0, 1, -1, 1, 0.0]), 3, 0.5) == []


def test_boundary_ranking_keeps_the_sharpest():
    slopes = {"D": 0.1, "E": 0.2, "B": 0.6, "F": 0.9, "A": 1.4, "C": 2.0}
    step, path, sign = 0.0, [], 1
    for change in [0.6, 0.1, 1.4, 0.2, 2.0, 0.9]:
        path += [step] * 10
        step += sign * change
        sign = -sign
    path += [step] * 10
    x = np.cumsum(path)
    ranked = lines.ranking(x, lines.bottom_up(x, 1e-9).heights)[:4]
    ends = {10: "B", 20: "D", 30: "A", 40: "E", 50: "C", 60: "F"}
    assert {ends[min(ends, key=lambda e: abs(e - c))] for c in ranked} == {"B", "F", "A", "C"} and slopes["D"] < slopes["B"]


def test_successors_decide_who_joins():
    # a1, a2 are closest in shape but lead to different lines; a3, a4 lead to the same
    cycle = [(10, 0.10), (5, 0.5), (10, 0.11), (5, -0.5), (10, 0.20), (8, 0.3), (10, 0.23), (8, 0.3)]
    length, slope = (np.array(v * 6, float) for v in zip(*cycle, strict=True))
    both, shape = clusters.greedy(length, slope, 0.02).states, clusters.greedy(length, slope, 0.02, "shape").states
    assert both[4] == both[6]
    assert shape[0] == shape[2]
    assert clusters.objective(length, slope, both, 0.5)[1] <= clusters.objective(length, slope, shape, 0.5)[1] + 1e-9


def test_weight_dilemma():
    # three slopes close together: the first and the third lead to the same line, the second does not
    seq = [(10, 0.10), (20, 0.9), (10, 0.11), (20, -0.9), (10, 0.12), (20, 0.9)] * 3
    length, slope = (np.array(v, float) for v in zip(*seq, strict=True))
    by_shape, by_successor = np.array([0, 1, 0, 2, 3, 1] * 3), np.array([0, 1, 3, 2, 0, 1] * 3)
    f = lambda states, alpha: clusters.objective(length, slope, states, alpha)[2]
    assert f(by_shape, 0.999) < f(by_successor, 0.999) and f(by_successor, 0.01) < f(by_shape, 0.01)  # the spread is summed over 18 lines
    found = clusters.by_objective(length, slope, 0.01, 0.02)
    assert clusters.objective(length, slope, found.states, 0.01)[2] <= f(by_successor, 0.01) + 1e-9


def test_greedy_partner_cache_equals_plain_steps():
    rng = np.random.default_rng(4)
    length, slope = rng.uniform(5, 30, 26), rng.choice([0.1, -0.1, 0.02], 26) + rng.normal(size=26) * 0.01
    trace = clusters.greedy(length, slope, 0.2).trace
    owner, alive = np.arange(26), list(range(26))
    for a, b, e, r in trace:
        best = None
        for i in alive:
            near = []
            for j in alive:
                if i != j:
                    m = (owner == i) | (owner == j)
                    near.append((float(clusters.spread(m.sum(), length[m].sum(), (length[m] ** 2).sum(), slope[m].sum(), (slope[m] ** 2).sum())), j))
            gap, j = min(near)
            if gap <= 0.2:
                x, y = min(i, j), max(i, j)
                joined = np.where(owner == y, x, owner)
                follow = clusters.successor_counts(joined, 26)
                key = (round(clusters.entropy(follow[x]), 12), gap, x, y)
                best = key if best is None or key < best else best
        assert (a, b) == best[2:] and e == pytest.approx(best[0]) and r == pytest.approx(best[1])
        owner = np.where(owner == b, a, owner)
        alive.remove(b)


def test_micro_clusters_keep_far_shapes_apart():
    rng = np.random.default_rng(0)
    kinds = rng.integers(0, 3, 600)
    length, slope = np.array([10, 20, 40])[kinds] + rng.normal(size=600) * 0.3, np.array([0.5, -0.5, 0.1])[kinds] + rng.normal(size=600) * 0.002
    found = clusters.greedy_micro(length, slope, 0.1)
    # a cell of a few lines can join a large cluster of another shape, for the spread is weighted by lines
    assert sum(np.bincount(kinds[found == s]).max() for s in set(found)) >= 0.95 * len(kinds)


def test_matching_equals_all_assignments():
    rng = np.random.default_rng(2)
    for _ in range(60):
        a, b = rng.uniform(0, 50, int(rng.integers(1, 5))), rng.uniform(0, 50, int(rng.integers(5, 7)))
        best = min(np.mean((np.sort(a) - np.sort(b)[list(c)]) ** 2) for c in itertools.combinations(range(len(b)), len(a)))
        assert forecast.gap_match(a, b) == pytest.approx(best) == forecast.gap_match(b, a)
    assert forecast.pattern_correlation([10, 50, 90, 130], [15, 55, 75, 95, 135]) == (0.8, 25.0, 31.25)
    assert forecast.gap_match([10, 50, 90], [15, 55, 95], "free") == pytest.approx(0)


def test_same_value_needs_lines():
    x = np.array([0, 1, 2, 3, 2, 1] * 12, float)
    nxt = {v: {x[i + 1] for i in range(len(x) - 1) if x[i] == v} for v in (1.0, 2.0)}
    assert all(len(v) == 2 for v in nxt.values())
    found = hmm.train(x / 3, 0.02, 0.2, refined=False)
    assert max(clusters.entropy(r) for r in clusters.successor_counts(found.states)) < np.log(2)


def test_current_state_sees_no_future_and_monitor_agrees():
    x = walk(5, 120) / 12
    model = hmm.train(x, 0.05, 0.3).model
    ends, state, cut, elapsed, slope, level = forecast.current_states(x, model, 0.05)
    for t in (10, 33, 77, 120):
        part = hmm.decode(x[:t], model, 0.05, prior="freq")
        i = int(np.flatnonzero(ends == t)[0])
        assert (state[i] >= 0) == part.feasible
        if part.feasible:
            assert part.states[-1] == state[i] and ([0, *part.cuts][-2] == cut[i])
    rows = {r["t"]: r for r in replay(x, model, 0.05)}
    for e, s, c, n, m, v in zip(ends, state, cut, elapsed, slope, level, strict=True):
        assert (s >= 0) == (int(e) in rows)
        if s >= 0:
            r = rows[int(e)]
            assert (r["state"], r["cut"], r["elapsed"]) == (s, c, n) and r["slope"] == pytest.approx(m) and r["level"] == pytest.approx(v)


def test_walks():
    a = np.array([[0.0, 1.0], [0.0, 0.0]])
    model = hmm.LineStateModel(np.array([4.0, 6.0]), np.ones(2), np.array([1.0, -0.5]), np.ones(2), a, np.array([1.0, 0.0]), np.array([0.4, 0.6]))
    assert forecast.walk(model, 0, 1, 10.0, [1, 3, 5]) == [11.0, 13.0, 12.0]
    assert forecast.remaining(model, 0, 9) == 1.0 and forecast.time_to_trend(model, 0, 1, -1) == 3.0 and forecast.time_to_trend(model, 1, 0, 1) is None
    assert forecast.trend(model, 0, 0, 2, 4) == pytest.approx(-0.5) or forecast.trend(model, 0, 0, 2, 4) == pytest.approx(1.0)
    assert forecast.trend(model, 0, 0, 2, 4, "weighted") == pytest.approx(0.25)
    assert forecast.direction(model, 1, 0, [1, 3]) == [-1, -1]


def test_representations():
    x = walk(6, 64)
    assert np.allclose(forecast.dft(x, 33), x) and np.isclose((forecast.haar(x) ** 2).sum(), (x**2).sum())
    assert forecast.dtw(x, x, 5) == 0 and forecast.dtw(x[:10], x[1:11], 3) <= ((x[:10] - x[1:11]) ** 2).sum()
    y = [1.0, 2.0]
    for _ in range(60):
        y.append(0.5 * y[-1] + 0.3 * y[-2] + 1)
    assert np.allclose(forecast.ar_fit(y, 2), [1, 0.5, 0.3], atol=1e-3)
