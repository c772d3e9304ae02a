"""Lines over one series: moments, errors, splits, merge heights, candidates. Plain numpy, used inside grouped workers.

A series is x[0..n-1] at ticks 1..n. A cut is the number of points before a boundary, so segment (p, q] holds ticks p+1..q.
The error of a line is the sum of squared residuals (`sse`) of its least-squares line, which never falls when points join.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

#: Errors that can only grow with more points, so that a search may stop at the first violation.
MONOTONE = {"sse": True, "rmse": False, "maxabs": False}


class Prefix:
    """Prefix moments of a series; time and value are centred against cancellation."""

    def __init__(self, x: np.ndarray):
        self.x = np.asarray(x, float)
        self.n = len(self.x)
        self.shift = float(self.x.mean()) if self.n else 0.0
        self.middle = (self.n + 1) / 2
        t, v = np.arange(1, self.n + 1) - self.middle, self.x - self.shift
        zero = lambda a: np.concatenate([[0.0], np.cumsum(a)])
        self.t, self.tt, self.v, self.vv, self.tv = map(zero, (t, t * t, v, v * v, t * v))

    def line(self, p, q):
        """Slope, intercept at tick 0 and sse of the best line over ticks p+1..q; arrays broadcast."""
        p, q = np.asarray(p), np.asarray(q)
        n = (q - p).astype(float)
        d = lambda a: a[q] - a[p]
        st, sv = d(self.t), d(self.v)
        stt, stv, svv = d(self.tt) - st * st / n, d(self.tv) - st * sv / n, d(self.vv) - sv * sv / n
        slope = np.where(n > 1, stv / np.where(stt > 0, stt, 1), 0.0)
        sse = np.maximum(svv - slope * stv, 0.0)
        intercept = self.shift + sv / n - slope * (st / n + self.middle)
        return slope, intercept, np.where(n > 2, sse, 0.0)

    def error(self, p: int, q: int, err: str = "sse") -> float:
        slope, intercept, sse = self.line(p, q)
        if err == "sse":
            return float(sse)
        if err == "rmse":
            return float(np.sqrt(sse / (q - p)))
        if err == "maxabs":
            return float(np.abs(self.x[p:q] - intercept - slope * np.arange(p + 1, q + 1)).max())
        raise ValueError(f"unknown error {err!r}")


@dataclass
class Split:
    """Cuts after each segment (the last is n) and what merging tells of each boundary: cut -> (height, order)."""

    cuts: list[int]
    heights: dict[int, float]


def pairs(n: int) -> list[int]:
    """Cuts of the initial lines of two points; an odd last point joins the last pair."""
    if n < 2:
        return [n] if n else []
    cuts = list(range(2, n + 1, 2))
    if n % 2:
        cuts[-1] = n
    return cuts


def bottom_up(x: np.ndarray, eps_r: float, err: str = "sse", key: str = "merged") -> Split:
    """Merges neighbours, cheapest first, while the merged line keeps to eps_r; goes on to one line for the heights.

    key: 'merged' orders by the error of the merged line, 'increase' by how much it exceeds the parts; ties go to the smaller cut."""
    prefix = Prefix(x)
    cuts = pairs(prefix.n)
    if len(cuts) < 2:
        return Split(cuts, {})
    starts = [0, *cuts[:-1]]
    left, right = {c: s for s, c in zip(starts, cuts, strict=True)}, dict(zip(cuts[:-1], cuts[1:], strict=True))
    version = dict.fromkeys(cuts, 0)

    def cost(c: int) -> float:
        whole = prefix.error(left[c], right[c], err)
        return whole if key == "merged" else whole - prefix.error(left[c], c, err) - prefix.error(c, right[c], err)

    heap = [(cost(c), c, 0) for c in cuts[:-1]]
    heapq.heapify(heap)
    heights: dict[int, float] = {}
    final: list[int] | None = None
    alive = set(cuts)
    while heap:
        height, c, v = heapq.heappop(heap)
        if c not in right or version[c] != v:
            continue
        if final is None and prefix.error(left[c], right[c], err) > eps_r:
            final = sorted(alive)
        heights[c] = max(height, 0.0)
        after = right.pop(c)
        left[after] = left[c]
        alive.discard(c)
        if left[c] in right:
            right[left[c]] = after
        for other in (left[c], after):
            if other in right:
                version[other] += 1
                heapq.heappush(heap, (cost(other), other, version[other]))
    return Split(final if final is not None else [prefix.n], heights)


def merge_on(moments: np.ndarray, eps_r: float) -> np.ndarray:
    """The greedy merge from given segments on: rows (n, mt, mx, vtt, vtx, vxx) -> for each segment the first one of its group."""
    m = np.array(moments, float)
    k = len(m)
    after, before, version, alive = list(range(1, k + 1)), list(range(-1, k - 1)), [0] * k, [True] * k

    def united(i: int, j: int) -> np.ndarray:
        a, b = m[i], m[j]
        n, dt, dx = a[0] + b[0], b[1] - a[1], b[2] - a[2]
        w = a[0] * b[0] / n
        return np.array([n, a[1] + dt * b[0] / n, a[2] + dx * b[0] / n, a[3] + b[3] + dt * dt * w, a[4] + b[4] + dt * dx * w, a[5] + b[5] + dx * dx * w])

    def cost(i: int) -> float:
        u = united(i, after[i])
        return max(u[5] - u[4] * u[4] / u[3], 0.0)

    heap = [(cost(i), i, 0) for i in range(k - 1)]
    heapq.heapify(heap)
    head = np.arange(k)
    while heap:
        height, i, v = heapq.heappop(heap)
        if not alive[i] or version[i] != v or after[i] >= k:
            continue
        if height > eps_r:
            break
        j = after[i]
        m[i], alive[j], head[j], after[i] = united(i, j), False, i, after[j]
        if after[j] < k:
            before[after[j]] = i
        for x in (before[i], i):
            if x >= 0:
                version[x] += 1
                if after[x] < k:
                    heapq.heappush(heap, (cost(x), x, version[x]))
    for i in range(k):
        head[i] = head[head[i]]
    return head


def ranking(x: np.ndarray, heights: dict[int, float]) -> list[int]:
    """All interior cuts, most important first: merged boundaries by height, then the rest by the second difference."""
    x = np.asarray(x, float)
    merged = sorted(heights, key=lambda c: (-heights[c], c))
    rest = [c for c in range(1, len(x)) if c not in heights]
    bend = {c: abs(x[min(c, len(x) - 1)] - 2 * x[c - 1] + x[max(c - 2, 0)]) for c in rest}
    return merged + sorted(rest, key=lambda c: (-bend[c], c))


def candidates(x: np.ndarray, split: Split, n_select: float | int, strict: bool = False) -> list[int]:
    """Cuts a decoder may use. n_select up to 1.0 is a share of the points, above it a count; unless strict, the split's own
    cuts stay in, so that the split before remains possible."""
    n = len(x)
    count = int(round(n_select * n)) if n_select <= 1 else int(n_select)
    chosen = set(ranking(x, split.heights)[:count])
    return sorted((chosen if strict else chosen | set(split.cuts)) | {n})


def reach(x: np.ndarray, eps_r: float) -> list[tuple[int, int]]:
    """(end, first start) for every end from 2 on: the start lies as far back as a line within eps_r allows, and only moves forward."""
    prefix, p, out = Prefix(x), 0, []
    for q in range(2, prefix.n + 1):
        while q - p > 2 and prefix.error(p, q) > eps_r:
            p += 1
        out.append((q, p))
    return out


def sliding(x: np.ndarray, eps_r: float, err: str = "sse") -> list[int]:
    """Grows a segment until the next point breaks the bound."""
    prefix, p, cuts = Prefix(x), 0, []
    for q in range(2, prefix.n + 1):
        if q - p > 2 and prefix.error(p, q, err) > eps_r and prefix.n - (q - 1) >= 2:
            cuts.append(q - 1)
            p = q - 1
    return [*cuts, prefix.n] if prefix.n else []


def top_down(x: np.ndarray, eps_r: float, err: str = "sse") -> list[int]:
    """Splits where the sum of the two errors is least until all keep to the bound."""
    prefix, cuts, todo = Prefix(x), [], [(0, len(x))]
    while todo:
        p, q = todo.pop()
        if q - p < 4 or prefix.error(p, q, err) <= eps_r:
            cuts.append(q)
            continue
        best = min(range(p + 2, q - 1), key=lambda c: (prefix.error(p, c, err) + prefix.error(c, q, err), c))
        todo += [(p, best), (best, q)]
    return sorted(cuts)


def turning_points(x: np.ndarray) -> list[int]:
    """Ticks where the direction changes."""
    step = np.sign(np.diff(np.asarray(x, float)))
    return [i + 1 for i in range(1, len(step)) if step[i] != step[i - 1]]


def near_duplicates(x: np.ndarray, distance: int, percent: float, scope: str = "turning") -> list[tuple[int, int]]:
    """Pairs of ticks less than `distance` apart whose values differ by less than `percent` of their mean."""
    x = np.asarray(x, float)
    ticks = turning_points(x) if scope == "turning" else list(range(1, len(x) + 1))
    found = []
    for k, t in enumerate(ticks):
        others = ticks[k + 1 : k + 2] if scope == "turning" else ticks[k + 1 : k + 1 + distance]
        for u in others:
            a, b = x[t - 1], x[u - 1]
            mean = abs(a + b) / 2
            if u - t < distance and mean > 0 and abs(a - b) / mean < percent:
                found.append((t, u))
    return found
