"""Which views to use: greedy, exhaustive, sphere and angle selectors, and advice on what to keep."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd

from ..model import RankQuery, Relation, Unanswerable, View
from . import lp
from .geometry import angle
from .predict import Stats, predict_accesses


class Memo:
    """Predictions by set of views."""

    def __init__(self, query: RankQuery, stats: Stats):
        self.query, self.stats, self.known = query, stats, {}

    def __call__(self, views) -> float:
        key = frozenset(v.view_id for v in views)
        if key not in self.known:
            self.known[key] = predict_accesses(self.query, list(views), self.stats).accesses
        return self.known[key]

    def table(self) -> pd.DataFrame:
        return pd.DataFrame(sorted((",".join(sorted(k)), c) for k, c in self.known.items()), columns=["views", "accesses"])


def pick_views_greedy(query: RankQuery, views: list[View], stats: Stats) -> tuple[list[View], pd.DataFrame]:
    """Add the view that lowers the predicted cost most, at most as many as attributes, until nothing gains."""
    memo, chosen, best = Memo(query, stats), [], np.inf
    usable = [v for v in views if v.covers(query.ranges)]
    for _ in range(len(stats.relation.attrs)):
        rest = [v for v in usable if v not in chosen]
        costs = [(memo([*chosen, v]), v.view_id, v) for v in rest]
        if not costs:
            break
        cost, _, view = min(costs, key=lambda c: c[:2])
        if not cost < best:
            break
        best, chosen = cost, [*chosen, view]
    if not chosen:  # no view is feasible alone: some pair may be
        pairs = [(memo(p), tuple(v.view_id for v in p), list(p)) for p in combinations(usable, 2)]
        best, _, chosen = min(pairs, key=lambda c: c[:2], default=(np.inf, (), []))
        if not np.isfinite(best):
            chosen = []
    return chosen, memo.table()


def pick_views_exhaustive(query: RankQuery, views: list[View], stats: Stats, by: str = "predicted", run=None) -> tuple[list[View], pd.DataFrame]:
    """Every subset of at most as many views as attributes. by 'actual' runs the merge on each (run(views) -> cost);
    predictions of many subsets are computed by the executors."""
    usable = sorted((v for v in views if v.covers(query.ranges)), key=lambda v: v.view_id)
    sets = [list(c) for m in range(1, min(len(stats.relation.attrs), len(usable)) + 1) for c in combinations(usable, m)]
    if by == "actual":
        costs = [run(s) for s in sets]
    elif len(sets) <= 64:
        costs = [predict_accesses(query, s, stats).accesses for s in sets]
    else:
        spark = stats.relation.df.sparkSession
        slim = Stats(Relation(None, stats.relation.attrs, stats.relation.domains, stats.relation.n), stats.hists, stats.buckets, stats.score_hists, stats.assign, stats.cells)

        def predict(it):
            for pdf in it:
                yield pd.DataFrame({"i": pdf["i"], "cost": [predict_accesses(query, sets[i], slim).accesses for i in pdf["i"]]})

        got = spark.range(len(sets)).selectExpr("id as i").repartition(min(len(sets) // 16 + 1, 64)).mapInPandas(predict, "i long, cost double").toPandas()  # a row a subset
        costs = got.sort_values("i")["cost"].tolist()
    table = pd.DataFrame({"views": [",".join(v.view_id for v in s) for s in sets], "accesses": costs})
    best = min(range(len(sets)), key=lambda i: (costs[i], len(sets[i]), table["views"][i]), default=None)
    return ([] if best is None or not np.isfinite(costs[best]) else sets[best]), table


def pick_views_sphere(query: RankQuery, views: list[View], relation: Relation) -> list[View]:
    """All views of unit norm at one common level: those that meet at the corner where the query is largest."""
    usable = sorted((v for v in views if v.covers(query.ranges)), key=lambda v: v.view_id)
    a = np.array([relation.vector(v.weights) / np.linalg.norm(relation.vector(v.weights)) for v in usable])
    w = relation.vector(query.weights)
    far = np.full(len(w), 1e6)  # only x >= 0 bounds the region besides the views
    _, _, duals = lp.ceiling(w, a, np.ones(len(usable)), np.zeros(len(w)), far)
    return [v for v, y in zip(usable, duals, strict=True) if y > 1e-12]


def pick_views_angle(query: RankQuery, views: list[View], relation: Relation, count: int | None = None) -> list[View]:
    """The views nearest to the query in direction."""
    q = relation.vector(query.weights)
    usable = [v for v in views if v.covers(query.ranges)]
    return sorted(usable, key=lambda v: (round(angle(relation.vector(v.weights), q), 12), v.view_id))[: count or len(relation.attrs)]


def advise_views(workload: list[RankQuery], views: list[View], stats: Stats, budget: int) -> list[View]:
    """Views worth keeping within a budget of rows, greedily by the drop of the summed predicted cost per row."""
    def cost(kept):
        total = 0.0
        for q in workload:
            chosen, _ = pick_views_greedy(q, kept, stats)
            total += predict_accesses(q, chosen, stats).accesses if chosen else stats.relation.n
        return total

    kept: list[View] = []
    now, left = len(workload) * float(stats.relation.n), budget
    while True:
        gains = [((now - c) / max(v.n_rows, 1), v.view_id, v, c) for v in views if v not in kept and v.n_rows <= left for c in [cost([*kept, v])]]
        if not gains or max(gains, key=lambda g: g[:2])[0] <= 0:
            return kept
        _, _, v, now = max(gains, key=lambda g: g[:2])
        kept, left = [*kept, v], left - v.n_rows


__all__ = ["Memo", "Unanswerable", "advise_views", "pick_views_angle", "pick_views_exhaustive", "pick_views_greedy", "pick_views_sphere"]
