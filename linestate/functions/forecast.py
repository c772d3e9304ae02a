"""What a line-state model says of the future and of other series."""

from __future__ import annotations

from itertools import pairwise

import numpy as np

from .hmm import LineStateModel, decode
from .lines import Prefix


def current_states(x, model: LineStateModel, eps_r: float, prior: str = "freq", allowed: list[int] | None = None):
    """(ends, state, cut, elapsed, slope, level) at every tick from 2 on, from one forward pass; state -1 where no split is possible."""
    found = decode(x, model, eps_r, allowed, prior=prior)
    state = np.where(found.delta.max(axis=1) > -np.inf, found.delta.argmax(axis=1), -1)
    cut = np.where(state >= 0, found.start[np.arange(len(state)), np.maximum(state, 0)], found.ends - 2)
    slope, intercept, _ = Prefix(x).line(cut, found.ends)
    return found.ends, state, cut, found.ends - cut, slope, intercept + slope * found.ends


def following(model: LineStateModel, state: int) -> np.ndarray:
    """Distribution of the next state; the state frequencies where nothing was ever seen to follow."""
    row = model.trans[state]
    return row if row.sum() > 0 else model.freq


def pieces(model: LineStateModel, state: int, elapsed: float, horizon: int, follow: str = "argmax"):
    """(ticks, slope, state) one after another until the horizon is covered. follow: most likely next state, or 'expected' shape."""
    left, step = max(1.0, round(model.mu_len[state] - elapsed)), model.mu_slope[state]
    while horizon > 0:
        take = int(min(left, horizon))
        yield take, float(step), int(state)
        horizon -= take
        p = following(model, state)
        if follow == "expected":
            step, left = float(p @ model.mu_slope), max(1.0, round(float(p @ model.mu_len)))
            state = int(p.argmax())
        else:
            state = int(p.argmax())
            step, left = model.mu_slope[state], max(1.0, round(model.mu_len[state]))


def walk(model: LineStateModel, state: int, elapsed: float, level: float, horizons, follow: str = "argmax") -> list[float]:
    """Values at the horizons."""
    far = max(horizons)
    path = np.concatenate([np.full(n, slope) for n, slope, _ in pieces(model, state, elapsed, far, follow)])
    values = level + np.cumsum(path)
    return [float(values[h - 1]) for h in horizons]


def remaining(model: LineStateModel, state: int, elapsed: float) -> float:
    return max(1.0, float(model.mu_len[state] - elapsed))


def trend(model: LineStateModel, state: int, elapsed: float, gap: int, span: int, how: str = "majority", follow: str = "argmax") -> float:
    """Slope over ticks gap+1 .. gap+span ahead: that of the state with the largest overlap, or weighted by overlap."""
    overlap: dict[int, float] = {}
    total, at = 0.0, 0
    slope_of: dict[int, float] = {}
    for n, slope, s in pieces(model, state, elapsed, gap + span, follow):
        inside = max(0, min(at + n, gap + span) - max(at, gap))
        if inside:
            overlap[s] = overlap.get(s, 0) + inside
            slope_of[s] = slope
            total += inside * slope
        at += n
    return total / span if how == "weighted" else slope_of[max(overlap, key=lambda s: (overlap[s], -s))]


def time_to_trend(model: LineStateModel, state: int, elapsed: float, direction: int) -> float | None:
    """Ticks until the slope has the sign of direction; None if the likeliest walk never gets there."""
    if np.sign(model.mu_slope[state]) == direction:
        return 0.0
    wait, seen = remaining(model, state, elapsed), {state}
    while True:
        state = int(following(model, state).argmax())
        if np.sign(model.mu_slope[state]) == direction:
            return wait
        if state in seen:
            return None
        seen.add(state)
        wait += float(model.mu_len[state])


def direction(model: LineStateModel, state: int, elapsed: float, horizons, follow: str = "argmax") -> list[int]:
    return [int(np.sign(v)) for v in walk(model, state, elapsed, 0.0, horizons, follow)]


def frequency_ratio(m1: int, m2: int) -> float:
    return min(m1, m2) / max(m1, m2)


def gap_match(first, second, delay: str = "printed") -> float:
    """Least mean squared gap over order-keeping matchings that use every centre of the shorter list once.

    delay='free' measures gaps from their mean in the matching found (an extension that lets a steady delay be)."""
    a, b = (np.sort(np.asarray(v, float)) for v in sorted((first, second), key=len))
    if not len(a):
        return float("nan")
    slack = len(b) - len(a)
    cost = np.full((len(a) + 1, slack + 1), np.inf)
    cost[0] = 0.0
    # cost[i, s]: first i centres matched with s of the longer list left out so far
    for i in range(1, len(a) + 1):
        gap = (a[i - 1] - b[i - 1 : i + slack]) ** 2
        cost[i] = np.minimum.accumulate(cost[i - 1]) + gap
    best = float(cost[-1].min())
    if delay == "printed":
        return best / len(a)
    s, gaps = int(cost[-1].argmin()), []
    for i in range(len(a), 0, -1):
        gaps.append(b[i - 1 + s] - a[i - 1])
        s = int(cost[i - 1][: s + 1].argmin())
    return float(np.var(gaps))


def pattern_correlation(first, second, delay: str = "printed") -> tuple[float, float, float]:
    """(f, g, g / f) of two lists of centres."""
    f, g = frequency_ratio(len(first), len(second)), gap_match(first, second, delay)
    return f, g, g / f


def centres(cuts: list[int], states: np.ndarray) -> dict[int, np.ndarray]:
    """Mid ticks of each state's segments."""
    out: dict[int, list[float]] = {}
    for (p, q), s in zip(pairwise([0, *cuts]), states, strict=True):
        out.setdefault(int(s), []).append((p + 1 + q) / 2)
    return {s: np.array(v) for s, v in out.items()}


def ar_fit(x, p: int) -> np.ndarray:
    """Least-squares autoregression: intercept, then p lag weights, the nearest lag first."""
    x = np.asarray(x, float)
    rows = np.stack([np.ones(len(x) - p), *(x[p - k : len(x) - k] for k in range(1, p + 1))], axis=1)
    return np.linalg.lstsq(rows, x[p:], rcond=None)[0]


def ar_values(x, p: int, horizons, weights: np.ndarray | None = None) -> list[float]:
    w = ar_fit(x, p) if weights is None else weights
    last = list(np.asarray(x, float)[-p:])
    for _ in range(max(horizons)):
        last.append(float(w[0] + w[1:] @ np.array(last[: -p - 1 : -1])))
    return [last[p + h - 1] for h in horizons]


def window_values(x, horizons, window: int = 20) -> list[float]:
    """Regression line over the last values, extrapolated."""
    y = np.asarray(x, float)[-window:]
    slope, level = np.polyfit(np.arange(len(y)), y, 1)
    return [float(level + slope * (len(y) - 1 + h)) for h in horizons]


def dft(x, k: int) -> np.ndarray:
    """Series rebuilt from its k largest Fourier coefficients."""
    f = np.fft.rfft(x)
    keep = np.argsort(-np.abs(f), kind="stable")[:k]
    g = np.zeros_like(f)
    g[keep] = f[keep]
    return np.fft.irfft(g, len(x))


def haar(x) -> np.ndarray:
    """Orthonormal Haar coefficients; the length is a power of two."""
    x, out = np.asarray(x, float), []
    while len(x) > 1:
        out.append((x[::2] - x[1::2]) / np.sqrt(2))
        x = (x[::2] + x[1::2]) / np.sqrt(2)
    return np.concatenate([x, *out[::-1]])


def dtw(x, y, band: int) -> float:
    """Squared dynamic time warping distance inside a band."""
    x, y = np.asarray(x, float), np.asarray(y, float)
    row = np.full(len(y) + 1, np.inf)
    row[0] = 0.0
    for i in range(1, len(x) + 1):
        new = np.full(len(y) + 1, np.inf)
        for j in range(max(1, i - band), min(len(y), i + band) + 1):
            new[j] = (x[i - 1] - y[j - 1]) ** 2 + min(row[j], row[j - 1], new[j - 1])
        row = new
    return float(row[-1])
