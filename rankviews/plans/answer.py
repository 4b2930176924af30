"""A ranked query from start to end: covering views, selection, merge or full scan, fallback."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame

from ..model import AccessReport, RankQuery, Relation, Unanswerable, View
from ..sources.views import ViewCatalog
from .baselines import brute_topk
from .merge import lp_merge
from .predict import Stats, predict_accesses
from .select import pick_views_angle, pick_views_exhaustive, pick_views_greedy, pick_views_sphere

LOOKUP_PRICE, SCAN_PRICE = 4.0, 1.0


def worthwhile(accesses: float, n: int) -> bool:
    """Whether reading that many view rows, with a lookup each, beats one scan of all rows."""
    return accesses * LOOKUP_PRICE < n * SCAN_PRICE


def choose(query: RankQuery, catalog: ViewCatalog, stats: Stats, selector: str) -> list[View]:
    views = catalog.covering(query.ranges)
    if selector == "greedy":
        return pick_views_greedy(query, views, stats)[0]
    if selector == "exhaustive":
        return pick_views_exhaustive(query, views, stats)[0]
    if selector == "sphere":
        return pick_views_sphere(query, views, catalog.relation)
    if selector == "angle":
        return pick_views_angle(query, views, catalog.relation)
    raise ValueError(selector)


def answer(query: RankQuery, catalog: ViewCatalog, stats: Stats | None = None, selector: str = "greedy", always_views: bool = False) -> tuple[DataFrame, AccessReport, list[View]]:
    """(answer, report, chosen views). No view is built here: base views take part if the catalog has them."""
    relation: Relation = catalog.relation
    query.validate(relation.attrs)
    stats = stats or Stats.collect(relation)
    chosen = choose(query, catalog, stats, selector)
    begun = time.perf_counter()
    if chosen and (always_views or worthwhile(predict_accesses(query, chosen, stats).accesses, relation.n)):
        try:
            rows, report = lp_merge(relation, query, chosen, strategy="one_shot", stats=stats)
            return rows, report, chosen
        except Unanswerable:
            lists = [v for v in catalog.covering(query.ranges) if v.kind == "base"]
            if lists:
                rows, report = lp_merge(relation, query, [*[v for v in chosen if v.complete and v.kind != "base"], *lists], on_exhaust="freeze")
                report.exhausted = True
                return rows, report, lists
    rows = brute_topk(relation, query)
    return rows, AccessReport("full_sort", query.k, 0, sorted=relation.n, seconds=time.perf_counter() - begun, exhausted=bool(chosen)), []
