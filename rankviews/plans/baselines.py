"""What the LP merge is compared with: threshold scan, single-view scan, full sort, unselected views."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame

from ..functions.scores import score_expr
from ..model import RankQuery, Relation, View
from ..sources.views import in_box
from . import lp
from .merge import SLACK, Heads, PrefixReader, Search, finish, first_probe, rank_rows


def brute_topk(relation: Relation, query: RankQuery, score=None) -> DataFrame:
    """Score every row of the box, keep the best k (one heap a partition)."""
    score = score if score is not None else score_expr(query.weights, relation.attrs)
    return rank_rows(in_box(relation.df, query.ranges).select("tid", score.alias("score")), query.k)


def threshold_scan(relation: Relation, query: RankQuery, base: list[View], lookups: str = "one", kind: str | None = None, check: str = "round", strategy: str = "gallop", heads: Heads | None = None):
    """Per-attribute lists, bound by the score of the last read values. kind: a monotone score in place of the sum.

    lookups: 'one' a read tid (tuples are fetched whole), 'others' m - 1 of them (one a list), 'memo' one a new tid.
    """
    began = time.perf_counter()
    query.validate(relation.attrs)
    of = {v.view_id: next(a for a, x in v.weights.items() if x > 0) for v in base}
    lists = [v for v in base if query.weights.get(of[v.view_id], 0) > 0]
    lo, hi = relation.box(query.ranges)
    attr = [relation.attrs.index(of[v.view_id]) for v in lists]
    w = relation.vector(query.weights)
    used = [a for a in relation.attrs if query.weights.get(a, 0) > 0]

    def bound(s):
        last = hi.copy()
        last[attr] = np.minimum(last[attr], s)
        if (last < lo).any():
            return -np.inf, ()
        if kind is None:
            return float(w @ last), ()
        x = [last[relation.attrs.index(a)] for a in used]
        value = {"min": min(x), "max": max(x), "product": float(np.prod(x)), "power": sum(query.weights[a] * v * v for a, v in zip(used, x, strict=True))}[kind]
        return float(value), ()

    reader = PrefixReader(relation, query, lists, kind, heads)
    search = Search(reader, bound, check, "freeze")
    p = search.run(first_probe(query.k), strategy)
    answer, report = finish("threshold_scan", reader, search, p, began)
    if lookups != "one":
        report.random = (len(lists) - 1) * report.sorted if lookups == "others" else reader.distinct_upto(p)
    return answer, report


def single_view_scan(relation: Relation, query: RankQuery, view: View, strategy: str = "gallop", heads: Heads | None = None):
    """One view, bound by filling the attributes with its last score (closed form)."""
    began = time.perf_counter()
    query.validate(relation.attrs)
    lo, hi = relation.box(query.ranges)
    w, v = relation.vector(query.weights), relation.vector(view.weights)
    reader = PrefixReader(relation, query, [view], heads=heads)
    search = Search(reader, lambda s: (lp.ceiling_one(w, v, s[0], lo, hi), ()), "round", "freeze")
    p = search.run(first_probe(query.k), strategy)
    if p is None:
        from ..model import Unanswerable

        raise Unanswerable("the view ends before the answer is certain")
    return finish("single_view_scan", reader, search, p, began)


def single_view_progressive(relation: Relation, query: RankQuery, view: View) -> DataFrame:
    """(rank, tid, score, watermark): the rank of the view after which each answer is certain."""
    answer, report = single_view_scan(relation, query, view)
    lo, hi = relation.box(query.ranges)
    w, v = relation.vector(query.weights), relation.vector(view.weights)
    reader = PrefixReader(relation, query, [view])
    reader.load(report.depth)
    out = []
    for rank, tid, score in answer.collect():  # k rows
        low, high = 0, report.depth
        while high - low > 1:
            mid = (low + high) // 2
            done = reader.nothing_unread(mid) or lp.ceiling_one(w, v, reader.last_scores(mid)[0], lo, hi) < score - SLACK * max(1.0, abs(score))
            low, high = (low, mid) if done else (mid, high)
        out.append((rank, tid, score, high))
    return relation.df.sparkSession.createDataFrame(out, "rank long, tid long, score double, watermark long")


def choose_view(relation: Relation, query: RankQuery, views: list[View], choose: str = "angle", stats=None, seed: int = 0) -> View:
    """The one view of a single-view scan: 'random', nearest by 'angle', or cheapest as 'predicted'."""
    if choose == "random":
        return views[int(np.random.default_rng(seed).integers(len(views)))]
    if choose == "predicted":
        from .predict import predict_accesses

        return min(views, key=lambda v: (predict_accesses(query, [v], stats).accesses, v.view_id))
    from .geometry import angle

    q = relation.vector(query.weights)
    return min(views, key=lambda v: (angle(relation.vector(v.weights), q), v.view_id))


def random_weights(attrs, count: int, seed: int) -> dict[str, dict[str, float]]:
    """count random positive weight vectors (integers 1 to 9), named r0, r1, ..."""
    rng = np.random.default_rng(seed)
    return {f"r{i}": {a: float(x) for a, x in zip(attrs, rng.integers(1, 10, len(attrs)), strict=True)} for i in range(count)}


__all__ = ["brute_topk", "choose_view", "random_weights", "single_view_progressive", "single_view_scan", "threshold_scan"]
