"""Directions of views and queries, and what they say about reading costs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..model import RankQuery, Relation, View


def angle(v, q) -> float:
    v, q = np.asarray(v, float), np.asarray(q, float)
    return float(np.arccos(min(1.0, v @ q / (np.linalg.norm(v) * np.linalg.norm(q)))))


def side(v, q) -> int:
    """-1, 0 or 1: on which side of the query a view's direction lies (two attributes)."""
    return int(np.sign(q[0] * v[1] - q[1] * v[0]))


def side_expr(x, y, q):
    """The same as a column, of a direction in two columns."""
    return F.sign(F.lit(float(q[0])) * y - F.lit(float(q[1])) * x).cast("int")


def nearest_per_side_2d(relation: Relation, query: RankQuery, views: list[View]) -> list[View]:
    """Of each side of the query the view of the smallest angle (a view along the query alone is enough)."""
    q = relation.vector(query.weights)
    best: dict[int, View] = {}
    for v in sorted(views, key=lambda v: (angle(relation.vector(v.weights), q), v.view_id)):
        best.setdefault(side(relation.vector(v.weights), q), v)
    return [best[0]] if 0 in best else [best[s] for s in sorted(best)]


def cut_line(query, kth: float) -> list[tuple[float, float]]:
    """Ends of the segment of the unit square on which the query scores kth."""
    (a, b), ends = query, []
    for x in (0.0, 1.0):
        if b and -1e-12 <= (kth - a * x) / b <= 1 + 1e-12:
            ends.append((x, (kth - a * x) / b))
    for y in (0.0, 1.0):
        if a and -1e-12 <= (kth - b * y) / a <= 1 + 1e-12:
            ends.append(((kth - b * y) / a, y))
    return sorted(set((round(x, 12), round(y, 12)) for x, y in ends))[:: max(1, len(set(ends)) - 1)]


def area_above(view, level: float) -> float:
    """Area of the unit square where the view scores more than level."""
    (a, b) = view
    corners = [(0.0, 0.0), (1.0, 0.0), (1.0, 1.0), (0.0, 1.0)]
    poly = []
    for (x1, y1), (x2, y2) in zip(corners, corners[1:] + corners[:1], strict=True):
        f1, f2 = a * x1 + b * y1 - level, a * x2 + b * y2 - level
        if f1 >= 0:
            poly.append((x1, y1))
        if f1 * f2 < 0:
            t = f1 / (f1 - f2)
            poly.append((x1 + t * (x2 - x1), y1 + t * (y2 - y1)))
    return 0.5 * abs(sum(x1 * y2 - x2 * y1 for (x1, y1), (x2, y2) in zip(poly, poly[1:] + poly[:1], strict=True))) if poly else 0.0


def predict_by_area_2d(query, view, k: int, n: int) -> float:
    """Rows one view makes read if rows were uniform in the unit square: the naive estimate.

    The k-th score leaves an area of k/n above it; the view must be read down to its least score on that cut line.
    """
    lo, hi = 0.0, float(sum(query))
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if area_above(query, mid) > k / n else (lo, mid)
    level = min((view[0] * x + view[1] * y for x, y in cut_line(query, (lo + hi) / 2)), default=0.0)
    return n * area_above(view, level)


def binding_views(report, views: list[View]) -> list[View]:
    """Views with a positive multiplier at the stop: at most as many as attributes, and enough for the same depth."""
    return [v for v, y in zip(views, report.duals, strict=True) if y > 0] or list(views)
