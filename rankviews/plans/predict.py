"""Access predictor: the merge simulated on histograms, without reading a row."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..model import RankQuery, Relation, View
from . import histo, lp
from .histo import Hist
from .merge import stops


@dataclass
class Stats:
    """What the predictor knows of a relation: attribute histograms, row count, domains; score histograms if stored."""

    relation: Relation
    hists: dict[str, Hist]
    buckets: int
    score_hists: dict[str, Hist] = field(default_factory=dict)
    assign: str = "split"
    cells: int = histo.FINE

    @classmethod
    def collect(cls, relation: Relation, buckets: int = 200, kind: str = "equidepth", exact: bool = False, views=(), assign: str = "split", cells: int = histo.FINE):
        """views: those whose own score histograms are read as well; cells: those of a convolution."""
        own = {v.view_id: histo.score_hist(v, buckets, relation.df.sparkSession) for v in views}
        return cls(relation, histo.attr_hist(relation, buckets, kind, exact), buckets, own, assign, cells)

    def scores(self, weights, ranges=None) -> Hist:
        """Score histogram of a weighted sum; attribute ranges are cut before the convolution."""
        hists, kept = self.hists, 1.0
        if ranges:
            hists = dict(hists)
            for a, (lo, hi) in ranges.items():
                hists[a], share = histo.truncate_attr(hists[a], lo, hi)
                kept *= share
        h = histo.convolve_all(hists, weights, self.cells, self.assign)
        return Hist(h.bounds, h.masses, self.relation.n * kept)

    def of_view(self, view: View) -> Hist:
        return self.score_hists.get(view.view_id) or self.scores(view.weights, view.ranges)


@dataclass(frozen=True)
class Estimate:
    accesses: float
    depth: float
    kth: float
    lp_calls: int
    feasible: bool
    rounds: int = 0


def predict_accesses(query: RankQuery, views: list[View], stats: Stats, walk: str = "search", refine: str = "log") -> Estimate:
    """Rows that the views would make the merge read.

    walk: 'search' bisects the depth (stopping is monotone), 'linear' goes bucket by bucket from the top.
    refine: 'log' bisects for the least whole depth inside the last bucket, 'none' counts whole buckets.
    """
    relation = stats.relation
    lo, hi = relation.box(query.ranges)
    w, a = relation.vector(query.weights), np.array([relation.vector(v.weights) for v in views])
    wanted = stats.scores(query.weights, query.ranges)
    kth = histo.kth_from_hist(wanted, query.k)
    hists = [stats.of_view(v) for v in views]
    sizes = np.array([max(h.n, 1.0) for h in hists])
    calls = 0

    def enough(depth: float) -> bool:
        nonlocal calls
        calls += 1
        s = np.array([h.quantile(max(0.0, 1 - depth / n)) for h, n in zip(hists, sizes, strict=True)])
        return stops(lp.ceiling(w, a, s, lo, hi)[0], kth, "any")

    limit = min([float(v.k_limit) if v.k_limit is not None else float(n) for v, n in zip(views, sizes, strict=True)])
    whole = any(v.complete for v in views)
    r, step, rounds = len(views), max(relation.n / stats.buckets, 1.0), 0
    none = Estimate(np.inf, np.inf, kth, 0, False)
    if not np.isfinite(kth):
        return Estimate(limit * r, limit, kth, 0, True) if whole else none
    if walk == "linear":
        d = 1
        while d * step < limit and not enough(d * step):
            d, rounds = d + 1, rounds + 1
        low, high = (d - 1) * step, min(d * step, limit)
        found = d * step < limit or enough(limit)
    else:
        low, high = 0.0, step
        while high < limit and not enough(high):
            low, high, rounds = high, high * 2, rounds + 1
        high = min(high, limit)
        found = high < limit or enough(limit)
    if not found:
        return Estimate(limit * r, limit, kth, calls, True, rounds) if whole and limit >= min(sizes) else Estimate(np.inf, np.inf, kth, calls, False, rounds)
    if refine == "none":
        depth = min(np.ceil(high / step) * step, limit)
        return Estimate(float(depth * r), float(depth), kth, calls, True, rounds)
    low, high = int(np.floor(low)), int(np.ceil(high))
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if enough(mid) else (mid, high)
    return Estimate(float(high * r), float(high), kth, calls, True, rounds)
