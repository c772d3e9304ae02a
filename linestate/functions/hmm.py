"""The line-state model: states that emit lines of Gaussian length and slope; estimation, decoding, refinement. Log space throughout."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np

from .clusters import greedy, greedy_micro, renumbered, successor_counts
from .lines import MONOTONE, Prefix, Split, bottom_up, candidates

VAR_LEN_FLOOR, VAR_SLOPE_FLOOR = 0.25, 1e-6
#: Lines up to which clustering is over single lines (quadratic); beyond, only if asked for, over micro-clusters.
MAX_LINES = 4096
#: Starts that the bounded search looks at together.
VISIT = 4


def log(p) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.log(np.asarray(p, float))


@dataclass
class LineStateModel:
    mu_len: np.ndarray
    var_len: np.ndarray
    mu_slope: np.ndarray
    var_slope: np.ndarray
    trans: np.ndarray
    pi: np.ndarray
    freq: np.ndarray

    @property
    def k(self) -> int:
        return len(self.mu_len)

    def emission(self, length, slope) -> np.ndarray:
        """Log density of lines under every state, shape (..., k)."""
        length, slope = np.asarray(length, float)[..., None], np.asarray(slope, float)[..., None]
        one = lambda v, mu, var: -0.5 * ((v - mu) ** 2 / var + np.log(2 * np.pi * var))
        return one(length, self.mu_len, self.var_len) + one(slope, self.mu_slope, self.var_slope)

    def emission_of(self, state: int, length, slope) -> np.ndarray:
        """The same for one state."""
        one = lambda v, mu, var: -0.5 * ((v - mu) ** 2 / var + np.log(2 * np.pi * var))
        return one(length, self.mu_len[state], self.var_len[state]) + one(slope, self.mu_slope[state], self.var_slope[state])

    def peak(self) -> np.ndarray:
        """The largest log density of each state."""
        return -np.log(2 * np.pi * np.sqrt(self.var_len * self.var_slope))

    def prior(self, kind: str) -> np.ndarray:
        """'freq' for a new series, 'trained' for the one learned from, 'uniform'."""
        return log({"freq": self.freq, "trained": self.pi, "uniform": np.full(self.k, 1 / self.k)}[kind])


def fit_model(lengths, slopes, states, smoothing: float = 0.0, var_floors=(VAR_LEN_FLOOR, VAR_SLOPE_FLOOR)) -> LineStateModel:
    """Closed-form estimates from labelled lines of one series; a state nobody follows keeps a zero row."""
    lengths, slopes, states = np.asarray(lengths, float), np.asarray(slopes, float), np.asarray(states, int)
    k = int(states.max()) + 1
    n = np.bincount(states, minlength=k).astype(float)
    mean = lambda v: np.bincount(states, v, k) / n
    mu_len, mu_slope = mean(lengths), mean(slopes)
    var_len = np.maximum(mean((lengths - mu_len[states]) ** 2), var_floors[0])
    var_slope = np.maximum(mean((slopes - mu_slope[states]) ** 2), var_floors[1])
    counts = successor_counts(states, k) + smoothing
    rows = counts.sum(axis=1, keepdims=True)
    trans = np.divide(counts, rows, out=np.zeros(counts.shape), where=rows > 0)
    pi = np.zeros(k)
    pi[states[0]] = 1.0
    return LineStateModel(mu_len, var_len, mu_slope, var_slope, trans, pi, n / n.sum())


def lines_of(x: np.ndarray, cuts: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(lengths, slopes, intercepts, sse) of the segments that end at cuts."""
    q = np.asarray(cuts, int)
    p = np.concatenate([[0], q[:-1]])
    slope, intercept, sse = Prefix(x).line(p, q)
    return (q - p).astype(float), slope, intercept, sse


def score(model: LineStateModel, lengths, slopes, states, prior: str = "trained") -> float:
    """Log production probability of lines and their states."""
    emitted, moved = score_parts(model, lengths, slopes, states, prior)
    return emitted + moved


def score_parts(model: LineStateModel, lengths, slopes, states, prior: str = "trained") -> tuple[float, float]:
    states = np.asarray(states, int)
    emitted = model.emission(lengths, slopes)[np.arange(len(states)), states].sum()
    moved = model.prior(prior)[states[0]] + log(model.trans[states[:-1], states[1:]]).sum()
    return float(emitted), float(moved)


def viterbi(model: LineStateModel, lengths, slopes, prior: str = "trained") -> tuple[np.ndarray, float]:
    """Best states for given lines."""
    b, a = model.emission(lengths, slopes), log(model.trans)
    delta, back = model.prior(prior) + b[0], []
    for row in b[1:]:
        arrive = delta[:, None] + a
        back.append(arrive.argmax(axis=0))
        delta = arrive.max(axis=0) + row
    path = [int(delta.argmax())]
    for row in reversed(back):
        path.append(int(row[path[-1]]))
    return np.array(path[::-1]), float(delta.max())


@dataclass
class Cost:
    points: int = 0
    line_fits: int = 0
    delta_evals: int = 0
    list_scans: int = 0
    seconds: float = 0.0


@dataclass
class Decoded:
    cuts: list[int]
    states: np.ndarray
    log_score: float
    cost: Cost
    ends: np.ndarray = field(default=None)
    delta: np.ndarray = field(default=None)
    start: np.ndarray = field(default=None)

    @property
    def feasible(self) -> bool:
        return bool(self.cuts)


def decode(x, model: LineStateModel, eps_r: float, cuts: list[int] | None = None, prune: str = "reach", factored: bool = True, prior: str = "trained", err: str = "sse", lossy: bool = False, last_state: int | None = None) -> Decoded:
    """Best cuts and states together. `cuts` limits where segments may end (all points if None); the series' end is always one.
    last_state: the state that the last segment must have, if any.

    prune: 'none' tries every start, 'reach' stops at the first start whose line breaks the bound (exact for monotone errors; for others
    only if `lossy`), 'reach+bound' visits starts by descending score and stops when no state can gain."""
    began, prefix = time.perf_counter(), Prefix(x)
    n, k = prefix.n, model.k
    a, start_prior, peak = log(model.trans), model.prior(prior), model.peak()
    ends = np.arange(2, n + 1) if cuts is None else np.array(sorted({c for c in cuts if 2 <= c < n} | {n}))
    starts = np.concatenate([[0], ends])
    delta = np.full((len(ends), k), -np.inf)
    arrive = np.full((len(starts), k), -np.inf)  # best way into each state from a start
    arrive[0] = start_prior
    origin = np.zeros((len(starts), k), int)
    back = np.full((len(ends), k), -1)
    cost, low = Cost(points=len(ends)), 0
    reach = prune != "none" and (MONOTONE[err] or lossy)
    for e, q in enumerate(ends):
        last = e  # starts[0..e]; starts[e] is the end before
        while last >= 0 and q - starts[last] < 2:
            last -= 1
        if last < 0:
            continue
        first = low if reach else 0
        p = starts[first : last + 1]
        slope, _, sse = prefix.line(p, q)
        error = sse if err == "sse" else np.array([prefix.error(int(s), int(q), err) for s in p])
        ok = error <= eps_r
        cost.line_fits += len(p)
        if reach:
            if not ok.any():
                continue
            # starts before the last violation stay out of reach for all later ends
            bad = np.flatnonzero(~ok)
            if len(bad):
                low = first + int(bad[-1]) + 1
            index = np.arange(low, last + 1)
            slope = slope[low - first :]
        else:
            index, slope = first + np.flatnonzero(ok), slope[ok]
        if not len(index):
            continue
        length = (q - starts[index]).astype(float)
        if prune == "reach+bound":
            best, from_ = np.full(k, -np.inf), np.full(k, -1)
            into = arrive[index]
            order = np.argsort(-into, axis=0, kind="stable")
            for i in range(k):
                # starts by descending way into state i, a few at a time, until none left can beat the best by even the peak density
                for at in range(0, len(index), VISIT):
                    part = order[at : at + VISIT, i]
                    cost.list_scans += 1
                    if into[part[0], i] == -np.inf or into[part[0], i] + peak[i] <= best[i]:
                        break
                    value = into[part, i] + model.emission_of(i, length[part], slope[part])
                    cost.delta_evals += len(part) if factored else len(part) * k
                    j = int(value.argmax())
                    if value[j] > best[i]:
                        best[i], from_[i] = value[j], index[part[j]]
        else:
            b = model.emission(length, slope)
            if factored:
                into = arrive[index]
                cost.delta_evals += len(index) * k
            else:
                before = np.vstack([np.full(k, -np.inf), delta])[index]
                into = np.max(before[:, :, None] + a[None], axis=1)
                into[index == 0] = start_prior
                cost.delta_evals += len(index) * k * k
            value = into + b
            pick = value.argmax(axis=0)
            best, from_ = value[pick, np.arange(k)], index[pick]
        delta[e], back[e] = best, np.where(best > -np.inf, from_, -1)
        way = best[:, None] + a
        arrive[e + 1], origin[e + 1] = way.max(axis=0), way.argmax(axis=0)
    cost.seconds = time.perf_counter() - began
    final = (int(delta[-1].argmax()) if last_state is None else last_state) if len(ends) else -1
    out = Decoded([], np.zeros(0, int), float(delta[-1, final]) if len(ends) else -np.inf, cost, ends, delta, np.where(back >= 0, starts[back], -1))
    if len(ends) and out.log_score > -np.inf:
        e, state, found, path = len(ends) - 1, final, [], []
        while True:
            found.append(int(ends[e]))
            path.append(state)
            s = int(back[e, state])
            if s == 0:
                break
            state, e = int(origin[s, state]), s - 1
        out.cuts, out.states = found[::-1], np.array(path[::-1])
    return out


def entered(model: LineStateModel, before: int | None, prior: str = "trained") -> LineStateModel:
    """The model as a chunk sees it: its first segment follows state `before`, or begins the series."""
    first = np.exp(model.prior(prior)) if before is None else model.trans[before]
    return LineStateModel(model.mu_len, model.var_len, model.mu_slope, model.var_slope, model.trans, first, model.freq)


def seam_matrix(x, model: LineStateModel, eps_r: float, first: bool, prior: str = "trained") -> np.ndarray:
    """Best log score of a chunk with forced seams from each state before it (or from the start) to each last state."""
    return np.array([decode(x, entered(model, None if first else j, prior), eps_r).delta[-1] for j in range(1 if first else model.k)])


def seam_states(matrices: list[np.ndarray]) -> tuple[list[int], float]:
    """The last state of each chunk on the best way through all chunks (none if there is no way), and its score."""
    best, back = matrices[0][0], []
    for m in matrices[1:]:
        way = best[:, None] + m
        back.append(way.argmax(axis=0))
        best = way.max(axis=0)
    if best.max() == -np.inf:
        return [], float("-inf")
    path = [int(best.argmax())]
    for row in reversed(back):
        path.append(int(row[path[-1]]))
    return path[::-1], float(best.max())


def decode_chunked(x, model: LineStateModel, eps_r: float, seams: list[int], prior: str = "trained") -> Decoded:
    """Cuts and states with segments forced to end at the seams: a max-plus product of chunk matrices, then each chunk once more
    between the states that the product chose."""
    parts = list(zip([0, *seams], [*seams, len(x)], strict=True))
    states, total = seam_states([seam_matrix(x[p:q], model, eps_r, p == 0, prior) for p, q in parts])
    out = Decoded([], np.zeros(0, int), total, Cost())
    if states:
        found = [decode(x[p:q], entered(model, states[k - 1] if k else None, prior), eps_r, last_state=states[k]) for k, (p, q) in enumerate(parts)]
        out.cuts = [p + c for (p, _), f in zip(parts, found, strict=True) for c in f.cuts]
        out.states = np.concatenate([f.states for f in found])
    return out


@dataclass
class Trained:
    model: LineStateModel
    cuts: list[int]
    states: np.ndarray
    trace: list[dict]
    first: LineStateModel
    first_cuts: list[int]
    first_states: np.ndarray
    clustering: str = "lines"


def refine(x, model: LineStateModel, cuts: list[int], states: np.ndarray, eps_r: float, allowed: list[int] | None, prune: str = "reach", max_rounds: int = 20, tol: float = 1e-9, smoothing: float = 0.0, factored: bool = True):
    """Decode and refit until nothing changes; the score never falls if smoothing is 0. States that vanish are dropped."""
    lengths, slopes, _, _ = lines_of(x, cuts)
    trace = [{"round": 0, "log_score": score(model, lengths, slopes, states), "m": len(cuts), "k": model.k, "cost": Cost()}]
    for round_ in range(1, max_rounds + 1):
        found = decode(x, model, eps_r, allowed, prune, factored)
        if not found.feasible:
            break
        new_states = renumbered(found.states)
        same = found.cuts == cuts and (new_states == states).all() if len(new_states) == len(states) else False
        cuts, states = found.cuts, new_states
        lengths, slopes, _, _ = lines_of(x, cuts)
        model = fit_model(lengths, slopes, states, smoothing)
        trace.append({"round": round_, "log_score": score(model, lengths, slopes, states), "m": len(cuts), "k": model.k, "cost": found.cost})
        gain = trace[-1]["log_score"] - trace[-2]["log_score"]
        if same or gain <= tol * max(1.0, abs(trace[-1]["log_score"])):
            break
    return model, cuts, states, trace


def train(x, eps_r: float, eps_c: float, n_select: float | int = 0.1, prune: str = "reach", refined: bool = True, criteria: str = "both", max_rounds: int = 20, split: Split | None = None, factored: bool = True, max_lines: int = MAX_LINES, micro: bool = False) -> Trained:
    """Both phases over one series. More than max_lines lines raise, unless `micro` allows the clustering of micro-clusters, which is
    an approximation (to the width of its grid) and says so in `clustering`."""
    x = np.asarray(x, float)
    split = split or bottom_up(x, eps_r)
    lengths, slopes, _, _ = lines_of(x, split.cuts)
    many = len(lengths) > max_lines
    if many and not micro:
        raise ValueError(f"{len(lengths)} lines, more than max_lines = {max_lines}: raise it (quadratic memory), raise eps_r, or pass micro=True for an approximation")
    states = greedy_micro(lengths, slopes, eps_c) if many else greedy(lengths, slopes, eps_c, criteria).states
    kind = "micro" if many else "lines"
    first = fit_model(lengths, slopes, states)
    if not refined:
        return Trained(first, split.cuts, states, [{"round": 0, "log_score": score(first, lengths, slopes, states), "m": len(split.cuts), "k": first.k, "cost": Cost()}], first, split.cuts, states, kind)
    allowed = None if n_select == 1.0 else candidates(x, split, n_select)
    model, cuts, path, trace = refine(x, first, split.cuts, states, eps_r, allowed, prune, max_rounds, factored=factored)
    return Trained(model, cuts, path, trace, first, split.cuts, states, kind)


def baum_welch(symbols, k: int, m: int, iterations: int = 50, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[float]]:
    """(trans, emit, pi, log likelihoods) of a discrete model for a known observation sequence."""
    o = np.asarray(symbols, int)
    rng = np.random.default_rng(seed)
    norm = lambda z: z / z.sum(axis=-1, keepdims=True)
    a, b, pi, seen = norm(rng.random((k, k)) + 0.5), norm(rng.random((k, m)) + 0.5), norm(rng.random(k) + 0.5), []
    for _ in range(iterations):
        alpha, scale, beta = np.zeros((len(o), k)), np.zeros(len(o)), np.ones((len(o), k))
        for t, s in enumerate(o):
            row = (pi if t == 0 else alpha[t - 1] @ a) * b[:, s]
            scale[t] = row.sum()
            alpha[t] = row / scale[t]
        for t in range(len(o) - 2, -1, -1):
            beta[t] = a @ (b[:, o[t + 1]] * beta[t + 1]) / scale[t + 1]
        gamma = alpha * beta
        xi = a * ((alpha[:-1]).T @ (b[:, o[1:]].T * beta[1:] / scale[1:, None]))
        seen.append(float(np.log(scale).sum()))
        a, pi = norm(xi), gamma[0] / gamma[0].sum()
        b = norm(np.stack([gamma[o == s].sum(axis=0) for s in range(m)], axis=1) + 1e-300)
    return a, b, pi, seen


def residual_per_point(x, cuts: list[int], states: np.ndarray, model: LineStateModel, kind: str = "sse") -> float:
    """Error of the states' mean slopes, each laid through its segment's centre, per point."""
    x, total, p = np.asarray(x, float), 0.0, 0
    for q, s in zip(cuts, states, strict=True):
        t = np.arange(p + 1, q + 1)
        r = x[p:q] - x[p:q].mean() - model.mu_slope[s] * (t - t.mean())
        total += float((r**2).sum() if kind == "sse" else np.abs(r).sum())
        p = q
    return total / len(x)
