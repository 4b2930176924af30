"""Queries with ranges that only several views together cover: cut into boxes, merge each, join the answers."""

from __future__ import annotations

from itertools import product

from ..model import AccessReport, RankQuery, Relation, Unanswerable, View
from .merge import lp_merge, rank_rows


def covering(views: list[View], ranges) -> list[View]:
    return [v for v in views if v.covers(ranges)]


def cover_by_boxes(query: RankQuery, views: list[View]) -> list[tuple[dict, list[View]]]:
    """Boxes that tile the query's range, each with the views whose range holds it. Cuts lie at view borders."""
    ranges = query.ranges or {}
    cuts = {}
    for a, (lo, hi) in ranges.items():
        inner = {x for v in views for x in (v.ranges or {}).get(a, ()) if lo < x < hi}
        edges = sorted({lo, hi} | inner)
        cuts[a] = list(zip(edges[:-1], edges[1:], strict=True)) or [(lo, hi)]
    out: list[tuple[dict, list[View]]] = []
    for combo in product(*cuts.values()):
        box = dict(zip(cuts, combo, strict=True))
        use = covering(views, box)
        if not use:
            raise Unanswerable(f"no view covers {box}")
        last = out[-1] if out else None
        differing = [a for a in box if last and last[0][a] != box[a]]
        if last and {v.view_id for v in last[1]} == {v.view_id for v in use} and len(differing) == 1 and last[0][differing[0]][1] == box[differing[0]][0]:
            last[0][differing[0]] = (last[0][differing[0]][0], box[differing[0]][1])
        else:
            out.append((box, use))
    return out


def union_cover(relation: Relation, query: RankQuery, views: list[View]):
    """(answer, report) over the boxes; the unread space of each box is convex even where the union's is not."""
    total, answer = AccessReport("union_cover", query.k, 0), None
    for box, use in cover_by_boxes(query, views):
        part, report = lp_merge(relation, RankQuery(query.weights, query.k, box, query.ties), use, on_exhaust="freeze")
        answer = part if answer is None else answer.unionByName(part)
        total.views += report.views
        for f in ("sorted", "random", "lp_calls", "lp_seconds", "seconds", "physical_rows", "jobs"):
            setattr(total, f, getattr(total, f) + getattr(report, f))
        total.depth = max(total.depth, report.depth)
    return rank_rows(answer.select("tid", "score").distinct(), query.k), total  # boxes share borders
