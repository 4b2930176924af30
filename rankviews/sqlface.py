"""SQL text in, ranked answer out: SELECT ... FROM r [WHERE ranges] ORDER BY weighted sum DESC LIMIT k."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from .model import RankQuery
from .plans.answer import answer
from .sources.views import ViewCatalog

SHAPE = re.compile(r"^\s*select\s+.*?\s+from\s+(?P<table>\w+)\s*(?:where\s+(?P<where>.*?))?\s*order\s+by\s+(?P<score>.*?)\s+desc\s*(?:,\s*tid(?:\s+asc)?)?\s*limit\s+(?P<k>\d+)\s*;?\s*$", re.I | re.S)
TERM = re.compile(r"^\s*(?:(?P<w1>\d+(?:\.\d+)?)\s*\*\s*(?P<a1>\w+)|(?P<a2>\w+)\s*\*\s*(?P<w2>\d+(?:\.\d+)?)|(?P<a3>\w+))\s*$")
BETWEEN = re.compile(r"^\s*(?P<a>\w+)\s+between\s+(?P<lo>[\d.eE+-]+)\s+and\s+(?P<hi>[\d.eE+-]+)\s*$", re.I)
COMPARE = re.compile(r"^\s*(?P<a>\w+)\s*(?P<op><=|>=)\s*(?P<x>[\d.eE+-]+)\s*$")


def parse_rank(text: str, catalog: ViewCatalog) -> RankQuery:
    """The ranked query in a SQL text; Spark's own parser checks the text first."""
    spark = catalog.relation.df.sparkSession
    spark._jsparkSession.sessionState().sqlParser().parsePlan(text)
    m = SHAPE.match(text)
    if not m:
        raise ValueError("expected SELECT .. FROM .. [WHERE ..] ORDER BY weighted sum DESC LIMIT k")
    weights: dict[str, float] = {}
    for term in m["score"].split("+"):
        t = TERM.match(term)
        if not t:
            raise ValueError(f"not a weighted attribute: {term}")
        a = t["a1"] or t["a2"] or t["a3"]
        weights[a] = weights.get(a, 0.0) + float(t["w1"] or t["w2"] or 1)
    ranges: dict[str, tuple[float, float]] = {}
    where = re.sub(r"(between\s+\S+)\s+and\s+", "\\1 \x00 ", m["where"] or "", flags=re.I)
    for part in filter(None, (p.strip() for p in re.split(r"\s+and\s+", where, flags=re.I))):
        part = part.replace("\x00", "and")
        if b := BETWEEN.match(part):
            lo, hi = float(b["lo"]), float(b["hi"])
        elif c := COMPARE.match(part):
            lo, hi = catalog.relation.domains[c["a"]]
            lo, hi, b = (lo, float(c["x"]), c) if c["op"] == "<=" else (float(c["x"]), hi, c)
        else:
            raise ValueError(f"not a range: {part}")
        old = ranges.get(b["a"], (lo, hi))
        ranges[b["a"]] = (max(lo, old[0]), min(hi, old[1]))
    query = RankQuery(weights, int(m["k"]), ranges or None)
    query.validate(catalog.relation.attrs)
    return query


def rank_sql(text: str, catalog: ViewCatalog, **options) -> DataFrame:
    """Answer (rank, tid, score) of a SQL text from the catalog's views."""
    return answer(parse_rank(text, catalog), catalog, **options)[0]


def register_views(catalog: ViewCatalog) -> None:
    """view_catalog, view_blocks and view_rows as temporary views."""
    spark = catalog.relation.df.sparkSession
    catalog.frame(spark).createOrReplaceTempView("view_catalog")
    catalog.blocks(spark).createOrReplaceTempView("view_blocks")
    catalog.rows(spark).createOrReplaceTempView("view_rows")
