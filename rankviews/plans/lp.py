"""The largest query score an unread row can have: small dense linear programs in numpy."""

from __future__ import annotations

from itertools import combinations

import numpy as np

EPS = 1e-12


def ceiling(w, views, s, lo, hi):
    """(value, point, duals) of max w.x with views x <= s and lo <= x <= hi; (-inf, None, zeros) if that is empty.

    Weights of the views are non-negative, so x = lo is the least corner: feasible, or nothing is.
    Tableau simplex with Bland's rule; upper bounds are rows of their own (the programs are tiny).
    """
    w, lo, hi = (np.asarray(x, float) for x in (w, lo, hi))
    views, s = np.asarray(views, float).reshape(-1, len(w)), np.asarray(s, float)
    keep = np.isfinite(s)
    slack = s[keep] - views[keep] @ lo
    duals = np.zeros(len(s))
    scale = 1.0 + np.abs(s[keep]) if keep.any() else np.ones(0)
    if (hi < lo).any() or (slack < -1e-12 * scale).any():
        return -np.inf, None, duals
    m, r = len(w), int(keep.sum())
    rows = r + m
    t = np.zeros((rows + 1, m + rows + 1))
    t[:r, :m], t[r:rows, :m] = views[keep], np.eye(m)
    t[:rows, m : m + rows] = np.eye(rows)
    t[:r, -1], t[r:rows, -1] = np.maximum(slack, 0), hi - lo
    t[-1, :m] = -w
    basis = np.arange(m, m + rows)
    for _ in range(500 * (rows + m)):
        enter = np.flatnonzero(t[-1, :-1] < -1e-13 * (1 + np.abs(w).max()))
        if not len(enter):
            break
        j = enter[0]
        col = t[:rows, j]
        up = np.flatnonzero(col > EPS)
        ratio = t[up, -1] / col[up]
        best = ratio.min()
        ties = up[ratio <= best + EPS * (1 + abs(best))]
        i = ties[np.argmin(basis[ties])]
        t[i] /= t[i, j]
        for x in range(rows + 1):
            if x != i and t[x, j]:
                t[x] -= t[x, j] * t[i]
        basis[i] = j
    x = np.zeros(m + rows)
    x[basis] = t[:rows, -1]
    point = lo + x[:m]
    y = np.maximum(t[-1, m : m + r], 0)
    duals[keep] = y
    value = float(w @ point)
    return max(value, ceiling_dual(w, views, s, lo, hi, duals)), point, duals


def ceiling_dual(w, views, s, lo, hi, y) -> float:
    """The bound that multipliers y >= 0 prove: y.s plus the best of the rest over the box."""
    y = np.asarray(y, float)
    used = y > 0
    rest = np.asarray(w, float) - y[used] @ np.asarray(views, float).reshape(len(y), -1)[used]
    return float(y[used] @ np.asarray(s, float)[used] + np.maximum(rest * lo, rest * hi).sum())


def ceiling_one(w, v, s, lo, hi) -> float:
    """One view: spend its score on the attributes of the best gain, the last one in part."""
    w, v, lo, hi = (np.asarray(x, float) for x in (w, v, lo, hi))
    left = s - v @ lo
    if left < 0:
        return -np.inf
    total = float(w @ lo)
    for j in sorted(range(len(w)), key=lambda j: (-np.inf if v[j] == 0 else -w[j] / v[j], j)):
        room = hi[j] - lo[j]
        take = room if v[j] == 0 else min(room, left / v[j])
        total += w[j] * take
        left -= v[j] * take
    return total


def ceiling_base(w, last, hi) -> float:
    """Per-attribute lists: each attribute at its last read value, at most the top of its domain."""
    return float(np.asarray(w, float) @ np.minimum(np.asarray(last, float), hi))


def corners(views, lo, hi):
    """Every corner candidate as an affine function of the view scores: list of (c, G) with x = c + G s."""
    views = np.asarray(views, float)
    r, m = views.shape
    planes = [(views[i], 0.0, i) for i in range(r)] + [(np.eye(m)[j], float(lo[j]), None) for j in range(m)] + [(np.eye(m)[j], float(hi[j]), None) for j in range(m)]
    out = []
    for pick in combinations(planes, m):
        a = np.array([p[0] for p in pick])
        if abs(np.linalg.det(a)) < 1e-12:
            continue
        inv = np.linalg.inv(a)
        g = np.zeros((m, r))
        for col, p in enumerate(pick):
            if p[2] is not None:
                g[:, p[2]] += inv[:, col]
        out.append((inv @ np.array([p[1] for p in pick]), g))
    return out


def ceiling_vertices(w, views, s, lo, hi, slack: float = 1e-9) -> float:
    """The bound by looking at every corner of the region."""
    w, s, views = np.asarray(w, float), np.asarray(s, float), np.asarray(views, float)
    best = -np.inf
    for c, g in corners(views, lo, hi):
        x = c + g @ s
        if (views @ x <= s + slack).all() and (x >= np.asarray(lo) - slack).all() and (x <= np.asarray(hi) + slack).all():
            best = max(best, float(w @ x))
    return best
