"""Grouping lines into states: by shape, and by what follows them."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

SLOPE_FLOOR = 1e-3


def spread(n, s_len, s_len2, s_slope, s_slope2):
    """Relative error R of a cluster from its sums: squared coefficients of variation of length and slope, added."""
    mu_len, mu_slope = s_len / n, s_slope / n
    var_len, var_slope = np.maximum(s_len2 / n - mu_len**2, 0), np.maximum(s_slope2 / n - mu_slope**2, 0)
    return var_len / mu_len**2 + var_slope / np.maximum(np.abs(mu_slope), SLOPE_FLOOR) ** 2


def entropy(counts: np.ndarray) -> float:
    total = counts.sum()
    p = counts[counts > 0] / total if total else np.zeros(0)
    return float(-(p * np.log(p)).sum())


def successor_counts(states: np.ndarray, k: int | None = None) -> np.ndarray:
    states = np.asarray(states, int)
    k = int(states.max()) + 1 if k is None else k
    out = np.zeros((k, k), int)
    np.add.at(out, (states[:-1], states[1:]), 1)
    return out


def objective(lengths: np.ndarray, slopes: np.ndarray, states: np.ndarray, alpha: float, normalised: bool = False) -> tuple[float, float, float]:
    """(R, I, F): the sum of spread times cluster size (its mean over lines if normalised), the mean successor entropy, and alpha R + (1 - alpha) I."""
    states = np.asarray(states, int)
    follow, m = successor_counts(states), len(states)
    r = i = 0.0
    for s in np.unique(states):
        mine = states == s
        n = int(mine.sum())
        r += (n / m if normalised else n) * float(spread(n, lengths[mine].sum(), (lengths[mine] ** 2).sum(), slopes[mine].sum(), (slopes[mine] ** 2).sum()))
        i += n / m * entropy(follow[s])
    return r, i, alpha * r + (1 - alpha) * i


@dataclass
class Clustering:
    states: np.ndarray
    trace: list[tuple[int, int, float, float]] = field(default_factory=list)  # merged a, b, entropy, spread


def greedy(lengths, slopes, eps_c: float, criteria: str = "both", weights=None, follow=None) -> Clustering:
    """Starts with a cluster per line. Every cluster's partner is the one it would form the tightest union with, if that union keeps to
    eps_c; of all partner pairs the one whose united successors have the least entropy is merged ('both'), or the tightest ('shape').

    Sums and successor counts are all that is kept, so given clusters (weights = five sums, follow = counts) work as well as lines."""
    if weights is None:
        lengths, slopes = np.asarray(lengths, float), np.asarray(slopes, float)
        sums = np.stack([np.ones(len(lengths)), lengths, lengths**2, slopes, slopes**2])
        m = len(lengths)
        follow = np.zeros((m, m), np.int64)
        follow[np.arange(m - 1), np.arange(1, m)] = 1
    else:
        sums, follow = np.array(weights, float), np.array(follow, np.int64)
        m = sums.shape[1]
    owner, alive = np.arange(m), np.ones(m, bool)
    partner, gap = np.full(m, -1), np.full(m, np.inf)

    def look(i: int) -> None:
        r = spread(*(sums + sums[:, [i]]))
        r[~alive] = np.inf
        r[i] = np.inf
        j = int(r.argmin())
        partner[i], gap[i] = (j, r[j]) if r[j] <= eps_c else (-1, np.inf)

    def united(i: int, j: int) -> float:
        row = follow[i] + follow[j]
        both = row[i] + row[j]
        row = row.copy()
        row[j], row[i] = 0, both
        return entropy(row)

    for i in range(m):
        look(i)
    gain: dict[tuple[int, int], float] = {}
    out = Clustering(owner)
    while True:
        best = None
        for i in np.flatnonzero(alive & (partner >= 0)):
            a, b = (int(i), int(partner[i])) if i < partner[i] else (int(partner[i]), int(i))
            if (a, b) not in gain:
                gain[a, b] = round(united(a, b), 12) if criteria == "both" else 0.0
            key = (gain[a, b], gap[i], a, b)
            if best is None or key < best:
                best = key
        if best is None:
            break
        e, r, a, b = best
        out.trace.append((a, b, e, float(r)))
        sums[:, a] += sums[:, b]
        follow[a] += follow[b]
        follow[:, a] += follow[:, b]
        follow[b], follow[:, b] = 0, 0
        alive[b] = False
        owner[owner == b] = a
        # entropies change for pairs that hold a or b, or that were followed by one of them
        touched = {a, b, *np.flatnonzero(follow[:, a]).tolist()}
        gain = {k: v for k, v in gain.items() if k[0] not in touched and k[1] not in touched}
        for i in np.flatnonzero(alive):
            if i == a or partner[i] in (a, b):
                look(int(i))
            else:
                r_ia = float(spread(*(sums[:, i] + sums[:, a])))
                if r_ia <= eps_c and r_ia < gap[i]:
                    partner[i], gap[i] = a, r_ia
    out.states = renumbered(owner)
    return out


def renumbered(labels: np.ndarray) -> np.ndarray:
    """Labels 0, 1, ... by first appearance."""
    seen: dict[int, int] = {}
    return np.array([seen.setdefault(int(x), len(seen)) for x in labels], int)


def by_objective(lengths, slopes, alpha: float, eps_c: float = np.inf) -> Clustering:
    """Baseline: merges the pair that lowers the weighted objective most, until none does."""
    lengths, slopes = np.asarray(lengths, float), np.asarray(slopes, float)
    states = np.arange(len(lengths))
    out = Clustering(states)
    now = objective(lengths, slopes, states, alpha)[2]
    while True:
        best = None
        labels = np.unique(states)
        for k, a in enumerate(labels):
            for b in labels[k + 1 :]:
                mine = (states == a) | (states == b)
                r = float(spread(mine.sum(), lengths[mine].sum(), (lengths[mine] ** 2).sum(), slopes[mine].sum(), (slopes[mine] ** 2).sum()))
                if r <= eps_c:
                    f = objective(lengths, slopes, renumbered(np.where(states == b, a, states)), alpha)[2]
                    if f < now - 1e-12 and (best is None or (f, a, b) < best[:3]):
                        best = (f, a, b, r)
        if best is None:
            break
        now, a, b, r = best
        states = np.where(states == b, a, states)
        out.trace.append((int(a), int(b), now, r))
    out.states = renumbered(states)
    return out


def micro(lengths, slopes, len_step: float = 0.2, slope_step: float = 0.01) -> np.ndarray:
    """Grid cell of each line: logarithmic in length, linear in slope. Unites lines before the quadratic step."""
    a, b = np.floor(np.log(np.asarray(lengths, float)) / len_step), np.floor(np.asarray(slopes, float) / slope_step)
    _, cell = np.unique(np.stack([a, b]), axis=1, return_inverse=True)
    return renumbered(cell.ravel())


def greedy_micro(lengths, slopes, eps_c: float, len_step: float = 0.2, slope_step: float = 0.01) -> np.ndarray:
    """The greedy clustering over micro-clusters: linear in the lines, quadratic in the cells."""
    lengths, slopes = np.asarray(lengths, float), np.asarray(slopes, float)
    cell = micro(lengths, slopes, len_step, slope_step)
    k = int(cell.max()) + 1
    sums = np.stack([np.bincount(cell, w, k) for w in (np.ones(len(cell)), lengths, lengths**2, slopes, slopes**2)])
    return renumbered(greedy(None, None, eps_c, weights=sums, follow=successor_counts(cell, k)).states[cell])
