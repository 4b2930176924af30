"""The experiments as queries: accesses of the methods over many runs, predictions, selectors, growth.

A run draws as many views as attributes from a pool of random directions; RUNS seeds are listed by their numbers. All
runs of a relation share what has been read (`Heads`), so fifty runs read the heads of a pool once; the reported accesses
are those of each run alone. Counts have SQL forms (see SQL_RANKS); times have none.
"""

from __future__ import annotations

from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from . import measures, registry
from .model import RankQuery, Relation, View
from .plans import lp
from .plans.baselines import brute_topk, random_weights, single_view_scan, threshold_scan
from .plans.merge import Heads, lp_merge, reads_beyond
from .plans.predict import Stats, predict_accesses
from .plans.select import pick_views_angle, pick_views_greedy, pick_views_sphere
from .registry import KS, base_sql, corner_sql, depth_sql, named, num, one_sql, query_weights, ranks_sql, score_sql
from .sources.relations import relation, relation_ctes
from .sources.views import build_view

RUNS, POOL, POOL_SEED = 50, 6, 11
#: Views that are built at once.
BUILDS = 4
#: Ranks that the SQL forms of the merge look at; they count the last one for a run that stops deeper, as on large tables.
SQL_RANKS = {2: 60_000, 3: 20_000, 4: 12_000, 5: 6_000}
_cache: dict = {}

queries: dict = {}
sql: dict[str, str] = {}


def add(name: str, run, text: str | None = None) -> None:
    queries[name] = run
    if text:
        sql[name] = text


def pool_weights(attrs) -> dict[str, dict[str, float]]:
    """POOL random directions, no two alike."""
    out: dict[str, dict[str, float]] = {}
    for w in random_weights(attrs, 10 * POOL, POOL_SEED).values():
        v = np.array(list(w.values()))
        if len(out) < POOL and all(abs(v @ x / np.linalg.norm(v) / np.linalg.norm(x) - 1) > 1e-9 for x in map(np.array, (list(o.values()) for o in out.values()))):
            out[f"r{len(out)}"] = w
    return out


def draws(m: int, runs: int = RUNS) -> list[tuple[int, ...]]:
    """The views of each run: m different places of the pool, in the order drawn."""
    return [tuple(np.random.default_rng(seed).choice(POOL, min(m, POOL), replace=False).tolist()) for seed in range(runs)]


def pool(spark: SparkSession, d: str, rel: str, places=range(POOL), base: bool = True) -> tuple[Relation, list[View], list[View], Heads]:
    """A relation with its pool of views, its base views and what has been read of them so far. places, base: which views
    are wanted; the others are not built (None)."""
    key = (spark.sparkContext.applicationId, d, rel)
    if key not in _cache:
        r = relation(spark, d, rel)
        _cache[key] = r, [None] * POOL, Heads(r)
    r, views, heads = _cache[key]
    weights = pool_weights(r.attrs)
    missing = [i for i in sorted(set(places)) if views[i] is None]
    with ThreadPoolExecutor(BUILDS) as builds:  # the small jobs of one view leave room for those of another
        lists = builds.map(lambda a: registry.view(spark, d, rel, f"base_{a}"), r.attrs if base else ())
        for i, v in zip(missing, builds.map(lambda i: build_view(r, f"r{i}", weights[f"r{i}"]), missing), strict=True):
            views[i] = v
        return r, [v if i in set(places) else None for i, v in enumerate(views)], list(lists), heads


def ask(r: Relation, k: int) -> RankQuery:
    return RankQuery(named(r.attrs, query_weights(r.attrs)), k)


class Costs:
    """Accesses of the merge on sets of pool views, each set run once."""

    def __init__(self, r: Relation, q: RankQuery, heads: Heads):
        self.r, self.q, self.heads, self.known, self.beyond = r, q, heads, {}, {}

    def __call__(self, views) -> float:
        key = frozenset(v.view_id for v in views)
        if key not in self.known:
            self.known[key] = float(lp_merge(self.r, self.q, list(views), heads=self.heads)[1].sorted)
        return self.known[key]

    def least(self, sets) -> float:
        """The least accesses of any set. A set is followed only as deep as it could still be the best: one that reads on
        there is not, however deep it goes."""
        best = np.inf
        for views in sorted(sets, key=lambda c: (frozenset(v.view_id for v in c) not in self.known, sum(v.kind == "base" for v in c), -len(c))):
            key = frozenset(v.view_id for v in views)
            if key not in self.known and np.isfinite(best):
                depth = int(-(-best // len(views))) - 1  # the last one that costs less than the best
                if depth > self.beyond.get(key, 0) and reads_beyond(self.r, self.q, list(views), depth, self.heads):
                    self.beyond[key] = depth
                if depth <= self.beyond.get(key, 0):
                    continue
            best = min(best, self(views))
        return best


# ---- accesses of the three methods, mean over the runs ---------------------------------------------------------


def mean_accesses(rel: str, ks=KS):
    def run(spark, d) -> DataFrame:
        r, views, base, heads = pool(spark, d, rel)
        rows = []
        for k in ks:
            q = ask(r, k)
            merge, one = Costs(r, q, heads), {}

            def single(i, q=q, one=one):
                if i not in one:
                    one[i] = float(single_view_scan(r, q, views[i], heads=heads)[1].sorted)
                return one[i]

            chosen = draws(len(r.attrs))
            got = measures.repeat(lambda s, merge=merge, single=single: {"lp_merge": merge([views[i] for i in chosen[s]]), "single_view": single(chosen[s][0])}, RUNS)
            got["threshold"] = float(threshold_scan(r, q, base, heads=heads)[1].sorted)
            rows += [(rel, m, k, RUNS, round(a, 4)) for m, a in got.items()]
        return spark.createDataFrame(rows, "data string, method string, k int, runs int, accesses double")

    return run


def least_depth(k: int, limit: int) -> str:
    return f"coalesce((SELECT min(rank) FROM c, t{k} WHERE ceiling < tau - {num(1e-9)} * greatest({num(1)}, abs(tau))), {limit})"


def pool_ctes(rel: str, ks, limit: int) -> tuple[str, tuple[str, ...], list[tuple]]:
    """CTEs of a relation: its k-th scores t<k>(tau) and the pool's scores by rank, p(rank, s0, ...); base lists b."""
    ctes, attrs = relation_ctes(rel)
    lists = {n: tuple(w.values()) for n, w in pool_weights(attrs).items()} | {f"base_{a}": tuple(1 if a == b else 0 for b in attrs) for a in attrs}
    score = score_sql(attrs, query_weights(attrs))
    kth = ", ".join(f"t{k} AS MATERIALIZED (SELECT min(s) AS tau FROM (SELECT s FROM q ORDER BY s DESC LIMIT {k}))" for k in ks)
    heads = ranks_sql(attrs, lists).replace("j AS MATERIALIZED", "p AS MATERIALIZED")
    heads = heads.replace(" FROM v0 ", " FROM (SELECT * FROM v0) AS v0 ")
    return f"{ctes}, q AS MATERIALIZED (SELECT {score} AS s FROM r), {kth}, {heads}, n AS (SELECT count(*) AS n FROM r)", attrs, list(lists.values())


def within(columns: list[int], ceiling: str, limit: int) -> str:
    """CTEs j and c of one set of lists, over the first ranks."""
    return f"j AS MATERIALIZED (SELECT rank, {', '.join(f's{i} AS s{x}' for x, i in enumerate(columns))} FROM p WHERE rank <= {limit}), {ceiling}"


def mean_accesses_sql(rel: str, ks=KS) -> str:
    attrs = relation_ctes(rel)[1]
    m, limit = len(attrs), SQL_RANKS[len(attrs)]
    ctes, attrs, lists = pool_ctes(rel, ks, limit)
    w, chosen = query_weights(attrs), draws(m)
    last = "(SELECT max(rank) FROM j)"
    parts = []
    depths = lambda times, method, per: [f"SELECT '{method}' AS method, {k} AS k, {times} AS times, {per} * {least_depth(k, 0).replace(', 0)', f', {last})')} AS a" for k in ks]
    for sets, times in Counter(tuple(sorted(c)) for c in chosen).items():
        mine = {i: lists[i] for i in sets}
        parts.append(f"SELECT * FROM (WITH {within(list(sets), corner_sql(attrs, mine, w), limit)} {' UNION ALL '.join(depths(times, 'lp_merge', m))})")
    for i, times in Counter(c[0] for c in chosen).items():
        parts.append(f"SELECT * FROM (WITH {within([i], one_sql(attrs, w, lists[i]), 1 << 60)} {' UNION ALL '.join(depths(times, 'single_view', 1))})")
    base = [POOL + x for x in range(m)]
    parts.append(f"SELECT * FROM (WITH {within(base, base_sql(w), 1 << 60)} {' UNION ALL '.join(depths(RUNS, 'threshold', m))})")
    return f"WITH {ctes}, a AS ({' UNION ALL '.join(parts)}) SELECT '{rel}' AS data, method, k, {RUNS} AS runs, round(sum(times * a) / CAST({RUNS} AS DOUBLE), 4) AS accesses FROM a GROUP BY method, k"


for _rel, _ks in (
    ("orders", KS), ("lineitem_qty", KS), ("lineitem", KS), ("events", KS), ("uniform2", KS), ("uniform3", KS), ("zipf2_1.2", KS), ("zipf3_0.8", (100,)), ("zipf3_1.2", KS), ("zipf3_1.6", (100,)),
    ("zipf4_1.2", (100,)), ("zipf5_1.2", (100,)), ("documents", (10, 50)), ("part", (10, 50)), ("customer", (10, 50)), ("embeddings4", (10, 50)),
):
    add(f"mean_accesses_{_rel}", mean_accesses(_rel, _ks), mean_accesses_sql(_rel, _ks))


# ---- predictions -----------------------------------------------------------------------------------------------


def hist_ctes(name: str, attrs, weights, buckets: int, cells: int, ranges) -> str:
    """CTEs of the score histogram of a weighted sum of two attributes: {name}(i, x, cum), n rows {name}_n(n).

    Each attribute's equi-depth bounds (CTE bounds(attr, i, b)) are cut to its range, scaled, spread over cells of one
    width; the masses of pairs of cells go half to each of the two cells that their sum spans.
    """
    used = [(a, w) for a, w in zip(attrs, weights, strict=True) if w]
    out = []
    for j, (a, w) in enumerate(used):
        lo, hi = (ranges or {}).get(a, (0.0, 1.0))
        cdf = f"(SELECT sum(CASE WHEN h > l THEN least({num(1)}, greatest({num(0)}, ({{x}} - l) / (h - l))) WHEN {{x}} >= l THEN {num(1)} ELSE {num(0)} END) / {num(buckets)} FROM (SELECT b AS l, lead(b) OVER (ORDER BY i) AS h FROM bounds WHERE attr = '{a}') WHERE h IS NOT NULL)"
        out.append(f"{name}_e{j} AS (SELECT greatest({num(lo)}, min(b)) AS lo, least({num(hi)}, max(b)) AS hi FROM bounds WHERE attr = '{a}')")
        out.append(f"{name}_f{j} AS (SELECT lo, hi, {cdf.format(x='lo')} AS flo, {cdf.format(x='hi')} AS fhi FROM {name}_e{j})")
    span = " + ".join(f"(SELECT (hi - lo) * {num(w)} FROM {name}_f{j})" for j, (_, w) in enumerate(used))
    out.append(f"{name}_w AS (SELECT ({span}) / {num(cells)} AS width)")
    for j, (a, w) in enumerate(used):
        cdf = f"(SELECT sum(CASE WHEN h > l THEN least({num(1)}, greatest({num(0)}, (g.x - l) / (h - l))) WHEN g.x >= l THEN {num(1)} ELSE {num(0)} END) / {num(buckets)} FROM (SELECT b AS l, lead(b) OVER (ORDER BY i) AS h FROM bounds WHERE attr = '{a}') WHERE h IS NOT NULL)"
        out.append(f"{name}_g{j} AS (SELECT c, parts, lo + c * width / {num(w)} AS x, flo, fhi FROM (SELECT unnest(range(0, parts + 1)) AS c, * FROM (SELECT CAST(greatest(1, ceil((hi - lo) * {num(w)} / width - {num(1e-9)})) AS BIGINT) AS parts, * FROM {name}_f{j}, {name}_w)))")
        out.append(f"{name}_c{j} AS (SELECT c, CASE WHEN c = 0 THEN {num(0)} WHEN c = parts THEN {num(1)} ELSE greatest({num(0)}, least({num(1)}, ({cdf} - flo) / (fhi - flo))) END AS f FROM {name}_g{j} AS g)")
        out.append(f"{name}_m{j} AS (SELECT c, lead(f) OVER (ORDER BY c) - f AS m FROM {name}_c{j})")
    if len(used) == 1:
        raise ValueError("two attributes")
    out.append(f"{name}_s AS (SELECT x.c + y.c AS c, x.m * y.m / 2 AS m FROM {name}_m0 x, {name}_m1 y WHERE x.m IS NOT NULL AND y.m IS NOT NULL)")
    out.append(f"{name}_t AS (SELECT c, sum(m) AS m FROM (SELECT c, m FROM {name}_s UNION ALL SELECT c + 1, m FROM {name}_s) GROUP BY c)")
    low = " + ".join(f"(SELECT lo * {num(w)} FROM {name}_f{j})" for j, (_, w) in enumerate(used))
    out.append(f"{name} AS MATERIALIZED (SELECT c AS i, {low} + c * width AS x, sum(m) OVER (ORDER BY c ROWS UNBOUNDED PRECEDING) - m AS cum, m, width FROM {name}_t, {name}_w)")
    share = " * ".join(f"(SELECT fhi - flo FROM {name}_f{j})" for j in range(len(used)))
    out.append(f"{name}_n AS (SELECT (SELECT count(*) FROM r) * {share} AS n)")
    return ", ".join(out)


def quantile_sql(name: str, f: str) -> str:
    return f"(SELECT max(x + ({f} - cum) / m * width) FROM {name} WHERE cum <= {f} AND m > 0 AND cum = (SELECT max(cum) FROM {name} WHERE cum <= {f} AND m > 0))"


def predicted(rel: str, names, ks, buckets: int, cells: int, ranges=None, view_ranges=None):
    """Exact accesses of the merge on two views, predicted ones, and the relative error."""
    attrs = relation_ctes(rel)[1]
    w = query_weights(attrs)
    lists = registry.lists_of(rel, names)

    def run(spark, d) -> DataFrame:
        r = relation(spark, d, rel)
        got = registry.views(spark, d, rel, names, **({"ranges": view_ranges} if view_ranges else {}))
        stats, rows = Stats.collect(r, buckets, exact=True, cells=cells), []
        for k in ks:
            q = RankQuery(named(attrs, w), k, ranges)
            exact, guess = lp_merge(r, q, got)[1].sorted, predict_accesses(q, got, stats, walk="linear").accesses
            coarse = predict_accesses(q, got, stats, walk="linear", refine="none").depth / (r.n / buckets)
            rows.append((rel, k, exact, guess, round(coarse), round(measures.relative_error(exact, guess), 6)))
        return spark.createDataFrame(rows, "data string, k int, exact long, predicted double, whole_buckets long, error double")

    lo, hi = ([(ranges or {}).get(a, (0.0, 1.0))[i] for a in attrs] for i in (0, 1))
    a = np.array([lists[n] for n in names], float)
    values = ", ".join("(" + ", ".join(num(x) for x in (*c, *g.ravel())) + ")" for c, g in lp.corners(a, lo, hi))
    x = [f"(c{i} + g{i}0 * s0 + g{i}1 * s1)" for i in range(2)]
    eps = num(1e-9)
    inside = " AND ".join([f"{x[i]} BETWEEN {num(lo[i])} - {eps} AND {num(hi[i])} + {eps}" for i in range(2)] + [f"{x[0]} * {num(a[k, 0])} + {x[1]} * {num(a[k, 1])} <= s{k} + {eps}" for k in range(2)])
    top = f"(SELECT max({x[0]} * {num(w[0])} + {x[1]} * {num(w[1])}) FROM (VALUES {values}) AS z(c0, c1, g00, g01, g10, g11) WHERE {inside})"
    top = f"coalesce({top}, CAST('-infinity' AS DOUBLE))"
    q_at = [quantile_sql(f"h{i}", f"greatest({num(0)}, 1 - depth / (SELECT n FROM h{i}_n))") for i in range(2)]
    ctes, _ = relation_ctes(rel)
    bounds = " UNION ALL ".join(f"SELECT '{c}' AS attr, i, b[i + 1] AS b FROM (SELECT quantile_cont({c}, [{', '.join(repr(float(f)) for f in np.linspace(0, 1, buckets + 1))}]) AS b FROM r), range(0, {buckets + 1}) AS x(i)" for c in attrs)
    hists = ", ".join([hist_ctes("hq", attrs, w, buckets, cells, ranges)] + [hist_ctes(f"h{i}", attrs, lists[n], buckets, cells, view_ranges) for i, n in enumerate(names)])
    per_k = " UNION ALL ".join(f"SELECT {k} AS k, {quantile_sql('hq', f'(1 - {num(k)} / (SELECT n FROM hq_n))')} AS kth" for k in ks)
    body = f"""{ctes}, bounds AS MATERIALIZED ({bounds}), {hists}, t AS MATERIALIZED ({per_k}),
d AS MATERIALIZED (SELECT depth, {q_at[0]} AS s0, {q_at[1]} AS s1 FROM (SELECT CAST(unnest(range(1, 4001)) AS DOUBLE) AS depth)),
u AS MATERIALIZED (SELECT depth, {top} AS top FROM d),
b AS MATERIALIZED (SELECT bucket, {top} AS top FROM (SELECT bucket, {q_at[0]} AS s0, {q_at[1]} AS s1 FROM (SELECT bucket, bucket * (SELECT count(*) FROM r) / {num(buckets)} AS depth FROM (SELECT unnest(range(1, {buckets + 1})) AS bucket)))),
g AS (SELECT k, 2 * (SELECT min(depth) FROM u WHERE top <= kth + {eps} * greatest({num(1)}, abs(kth))) AS predicted, (SELECT min(bucket) FROM b WHERE top <= kth + {eps} * greatest({num(1)}, abs(kth))) AS whole_buckets FROM t)"""
    if ranges:
        kept = " AND ".join(f"{c} BETWEEN {num(l)} AND {num(h)}" for c, (l, h) in (view_ranges or {}).items()) or "true"
        mine = " AND ".join(f"{c} BETWEEN {num(l)} AND {num(h)}" for c, (l, h) in ranges.items())
        ranked = ", ".join(f"e{i} AS MATERIALIZED (SELECT row_number() OVER (ORDER BY s DESC, tid) AS rank, s FROM (SELECT tid, {score_sql(attrs, lists[n])} AS s FROM r WHERE {kept}))" for i, n in enumerate(names))
        step = f"{ranked}, f AS MATERIALIZED (SELECT rank, {top} AS top FROM (SELECT e0.rank AS rank, e0.s AS s0, e1.s AS s1 FROM e0 JOIN e1 USING (rank) WHERE rank <= 8000)), y AS (SELECT k, (SELECT min(s) FROM (SELECT {score_sql(attrs, w)} AS s, row_number() OVER (ORDER BY {score_sql(attrs, w)} DESC, tid) AS i FROM r WHERE {mine}) WHERE i <= k) AS tau FROM t), e AS (SELECT k, 2 * (SELECT min(rank) FROM f WHERE top < tau - {eps} * greatest({num(1)}, abs(tau))) AS exact FROM y)"
    else:
        step = f"e AS (SELECT k, sorted AS exact FROM ({depth_sql(rel, lists, lambda at, wt: corner_sql(at, lists, wt), ks)}))"
    text = f"WITH {body}, {step} SELECT '{rel}' AS data, k, exact, predicted, whole_buckets, round(abs(exact - predicted) / exact, 6) AS error FROM g JOIN e USING (k)"
    return run, text


IN_ORDERS, VIEW_BOX = registry.IN_ORDERS, {"price": (0.1, 0.9)}
for _rel in ("orders", "uniform2", "coupled0.5", "coupled0.1"):
    add(f"predict_{_rel}", *predicted(_rel, ["a", "b"], (50, 100, 500), 40, 400))
add("predict_ranged_orders", *predicted("orders", ["a", "b"], (10, 50), 40, 400, IN_ORDERS, VIEW_BOX))


def predict_accesses_grid(spark, d) -> DataFrame:
    """Relative error of the prediction, mean over views drawn from the pool, by data, k and histogram size."""
    rows = []
    for rel in ("uniform2", "zipf2_1.2", "orders", "events", "uniform3", "zipf3_1.2", "lineitem", "documents", "coupled0.5", "coupled0.1"):
        chosen = sorted(set(tuple(sorted(c)) for c in draws(len(relation_ctes(rel)[1]), 8)))[:5]
        r, views, _, heads = pool(spark, d, rel, {i for c in chosen for i in c}, base=False)
        costs = {k: Costs(r, ask(r, min(k, max(1, r.n // 10))), heads) for k in (50, 100, 500)}
        for share in (0.005, 0.01):
            b = max(10, int(r.n * share))
            stats = registry.stats(spark, d, rel, b)
            for cost in costs.values():
                q = cost.q
                got = measures.repeat(lambda s, q=q, cost=cost, stats=stats: {"exact": cost([views[i] for i in chosen[s]]), "error": measures.relative_error(cost([views[i] for i in chosen[s]]), predict_accesses(q, [views[i] for i in chosen[s]], stats).accesses)}, len(chosen))
                rows.append((rel, len(r.attrs), q.k, share, b, round(got["exact"], 4), got["error"]))
    return spark.createDataFrame(rows, "data string, m int, k int, share double, buckets int, exact double, error double")


add("predict_accesses_grid", predict_accesses_grid)


# ---- selectors -------------------------------------------------------------------------------------------------

SELECT_RUNS, SELECT_VIEWS = 10, 4


def collections(runs: int = SELECT_RUNS) -> list[tuple[int, ...]]:
    """The pool views that each run may choose from, beside the base views."""
    return [tuple(sorted(np.random.default_rng(100 + s).choice(POOL, SELECT_VIEWS, replace=False).tolist())) for s in range(runs)]


def selector_regret(spark, d) -> DataFrame:
    """Accesses of each selector's views over those of the best subset, mean over random collections of views."""
    rows = []
    for rel in ("uniform2", "zipf2_1.2", "uniform3", "zipf3_1.2"):
        r, views, base, heads = pool(spark, d, rel)
        q = ask(r, 100)
        cost = Costs(r, q, heads)
        for share in (0.005, 0.01):
            stats = registry.stats(spark, d, rel, max(10, int(r.n * share)))

            def run(s, stats=stats, q=q, r=r, cost=cost, views=views, base=base):
                offered = [*[views[i] for i in collections()[s]], *base]
                sets = [c for m in range(1, len(r.attrs) + 1) for c in combinations(offered, m)]
                got = {"exhaustive": cost.least(sets), "greedy": cost(pick_views_greedy(q, offered, stats)[0]), "sphere": cost(pick_views_sphere(q, offered, r)), "angle": cost(pick_views_angle(q, offered, r))}
                return got | {f"{k}_regret": v for k, v in measures.regret(got, got["exhaustive"]).items()}

            mean = measures.repeat(run, SELECT_RUNS)
            rows += [(rel, share, s, round(mean[s], 4), mean[f"{s}_regret"]) for s in ("exhaustive", "greedy", "sphere", "angle")]
    return spark.createDataFrame(rows, "data string, share double, selector string, accesses double, regret double")


add("selector_regret", selector_regret)


def selector_optimum(rel: str):
    """Least accesses over all sets of at most m views, mean over the collections."""
    def run(spark, d) -> DataFrame:
        r, views, base, heads = pool(spark, d, rel)
        cost = Costs(r, ask(r, 100), heads)
        best = measures.repeat(lambda s: {"best": min(cost(c) for m in range(1, len(r.attrs) + 1) for c in combinations([*[views[i] for i in collections()[s]], *base], m))}, SELECT_RUNS)
        return spark.createDataFrame([(rel, round(best["best"], 4))], "data string, accesses double")

    attrs = relation_ctes(rel)[1]
    m, w, limit = len(attrs), query_weights(attrs), 30_000
    ctes, _, lists = pool_ctes(rel, (100,), limit)
    base = [POOL + x for x in range(m)]
    needed = sorted({c for s in collections() for k in range(1, m + 1) for c in combinations([*s, *base], k)})
    parts = []
    for c in needed:
        mine = {i: lists[i] for i in c}
        parts.append(f"SELECT * FROM (WITH {within(list(c), corner_sql(attrs, mine, w), limit)} SELECT '{','.join(map(str, c))}' AS views, {len(c)} * {least_depth(100, 1 << 40)} AS a)")
    of = " UNION ALL ".join(f"SELECT {s} AS run, unnest([{', '.join(repr(','.join(map(str, c))) for k in range(1, m + 1) for c in combinations([*x, *base], k))}]) AS views" for s, x in enumerate(collections()))
    text = f"WITH {ctes}, a AS MATERIALIZED ({' UNION ALL '.join(parts)}), o AS ({of}) SELECT '{rel}' AS data, round(avg(best), 4) AS accesses FROM (SELECT run, CAST(min(a) AS DOUBLE) AS best FROM o JOIN a USING (views) GROUP BY run)"
    return run, text


for _rel in ("uniform2", "zipf2_1.2"):
    add(f"selector_optimum_{_rel}", *selector_optimum(_rel))


# ---- growth, times ---------------------------------------------------------------------------------------------

PARTS = (4, 2, 1)


def part_of(spark, d, rel: str, part: int) -> Relation:
    """The first rows of a relation, stored as one of its own."""
    from pyspark.sql import functions as F

    from .sources.ingest import as_relation

    key = ("part", spark.sparkContext.applicationId, d, rel, part)
    if key not in _cache:
        r = relation(spark, d, rel)
        small = as_relation(r.df.where(F.col("tid") <= r.n // part), {a: F.col(a) for a in r.attrs}, F.col("tid"), normalise=False, domains=r.domains)
        _cache[key] = small, [build_view(small, n, named(r.attrs, registry.VIEWS[2][n])) for n in "ab"]
    return _cache[key]


def accesses_in_n(spark, d) -> DataFrame:
    rows = []
    for part in PARTS:
        r, views = part_of(spark, d, "uniform2", part)
        for k in (50, 500):
            x = lp_merge(r, ask(r, k), views)[1]
            rows.append((r.n, k, x.depth, x.sorted))
    return spark.createDataFrame(rows, "n long, k int, depth long, sorted long")


def _in_n_sql() -> str:
    lists, out = registry.lists_of("uniform2", ["a", "b"]), []
    for part in PARTS:
        text = depth_sql("uniform2", lists, lambda attrs, w: corner_sql(attrs, lists, w), (50, 500))
        text = text.replace("FROM raw, span)", f"FROM raw, span WHERE tid <= (SELECT count(*) FROM raw) // {part})", 1)
        out.append(f"SELECT (SELECT count(*) // {part} FROM lineitem) AS n, k, depth, sorted FROM ({text})")
    return " UNION ALL ".join(out)


add("accesses_in_n", accesses_in_n, _in_n_sql())


def scale_in_n(spark, d) -> DataFrame:
    """Seconds of an answer as the relation grows (views stand already) beside those of a full sort."""
    import time

    rows = []
    for part in PARTS:
        r, views = part_of(spark, d, "uniform2", part)
        for k in (50, 500):
            lp_merge(r, ask(r, k), views)
            x = lp_merge(r, ask(r, k), views)[1]
            begun = time.perf_counter()
            brute_topk(r, ask(r, k)).collect()
            rows.append((r.n, k, x.depth, x.physical_rows, x.seconds, time.perf_counter() - begun, x.lp_share))
    return spark.createDataFrame(rows, "n long, k int, depth long, physical_rows long, seconds double, full_sort_seconds double, lp_share double")


add("scale_in_n", scale_in_n)


def by_dimension(rels, ks):
    """Accesses with as many views as attributes, by the number of attributes."""
    def run(spark, d) -> DataFrame:
        rows = []
        for rel in rels:
            r = relation(spark, d, rel)
            m = len(r.attrs)
            names = list("abc")[:m] if m <= 3 else [f"v{j}" for j in range(m)]
            for k in ks:
                x = lp_merge(r, ask(r, k), registry.views(spark, d, rel, names))[1]
                rows.append((rel, m, k, x.depth, x.sorted, x.lp_calls, x.lp_seconds, x.seconds))
        return spark.createDataFrame(rows, "data string, m int, k int, depth long, sorted long, lp_calls int, lp_seconds double, seconds double")

    return run


def accesses_by_dim(spark, d) -> DataFrame:
    return by_dimension(("uniform2", "uniform3", "uniform4", "embeddings2", "embeddings3", "embeddings4"), (100,))(spark, d).select("data", "m", "k", "depth", "sorted")


def _by_dim_sql() -> str:
    out = []
    for rel in ("uniform2", "uniform3", "uniform4", "embeddings2", "embeddings3", "embeddings4"):
        attrs = relation_ctes(rel)[1]
        m = len(attrs)
        lists = registry.lists_of(rel, list("abc")[:m] if m <= 3 else [f"v{j}" for j in range(m)])
        text = depth_sql(rel, lists, lambda at, w, lists=lists: corner_sql(at, lists, w), (100,))
        if m > 3:  # the corners of the first ranks are enough
            text = text.replace("FROM j, (VALUES", "FROM (SELECT * FROM j WHERE rank <= 12000) AS j, (VALUES", 1)
        out.append(f"SELECT '{rel}' AS data, {m} AS m, k, depth, sorted FROM ({text})")
    return " UNION ALL ".join(out)


add("accesses_by_dim", accesses_by_dim, _by_dim_sql())
add("scale_in_m", by_dimension((*[f"uniform{m}" for m in range(2, 7)], *[f"embeddings{m}" for m in range(2, 9)]), (500,)))


def running_times(spark, d) -> DataFrame:
    """Seconds of the three methods and of the full sort, mean over runs with views of their own (nothing is shared)."""
    import time

    rows, runs = [], 3
    for rel in ("orders", "lineitem", "uniform3", "zipf3_1.2"):
        chosen = draws(len(relation_ctes(rel)[1]), runs)
        r, views, base, _ = pool(spark, d, rel, {i for c in chosen for i in c})
        for k in (10, 100, 500):
            q = ask(r, k)

            def run(s, q=q, chosen=chosen, r=r, views=views, base=base):
                mine = [views[i] for i in chosen[s]]
                begun = time.perf_counter()
                brute_topk(r, q).collect()
                full = time.perf_counter() - begun
                return {"full_sort": full, "lp_merge": lp_merge(r, q, mine)[1].seconds, "single_view": single_view_scan(r, q, mine[0])[1].seconds, "threshold": threshold_scan(r, q, base)[1].seconds}

            run(0)
            rows += [(rel, m, k, runs, s) for m, s in measures.repeat(run, runs).items()]
    return spark.createDataFrame(rows, "data string, method string, k int, runs int, seconds double")


add("running_times", running_times)

#: Which queries make up each experiment.
EXPERIMENTS = {
    "W1": ("topk_example", "example_trace", "example_threshold_trace"),
    "W2": ("mean_accesses_orders", "mean_accesses_lineitem_qty", "running_times"),
    "W3": ("mean_accesses_lineitem", "mean_accesses_events", "running_times"),
    "W4": ("mean_accesses_uniform3", "mean_accesses_uniform2", "running_times"),
    "W5": tuple(f"mean_accesses_{x}" for x in ("zipf2_1.2", "zipf3_0.8", "zipf3_1.2", "zipf3_1.6", "zipf4_1.2", "zipf5_1.2")) + ("accesses_by_skew",),
    "W6": ("predict_coupled0.5", "predict_coupled0.1", "predict_accesses_grid", "chi_square_pair", "correlation_pair"),
    "W7": ("predict_accesses_grid", "predict_orders", "predict_uniform2"),
    "W8": ("selector_regret", "selector_optimum_uniform2", "selector_optimum_zipf2_1.2"),
    "W9": ("accesses_in_n", "scale_in_n"),
    "W10": ("accesses_by_dim", "scale_in_m"),
    "W11": ("prefix_feasibility", "topk_prefix_views", "topk_prefix_fallback"),
    "W12": ("topk_ranged_orders", "topk_ranged_lineitem", "topk_union_cover", "covering_views", "predict_ranged_orders"),
    "W13": ("histogram_grid",),
    "W14": tuple(f"mean_accesses_{x}" for x in ("documents", "part", "customer", "embeddings4")),
}


def experiment(spark: SparkSession, sf_dir: str, name: str) -> dict[str, DataFrame]:
    """All tables of one experiment."""
    every = registry.queries | queries
    return {n: every[n](spark, sf_dir) for n in EXPERIMENTS[name]}
