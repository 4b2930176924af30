"""The merge and its baselines on small relations: traces, equivalences, invariants, edge cases."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankviews import measures, registry
from rankviews.functions.scores import ceiling_base_col, ceiling_dual_col, ceiling_one_col
from rankviews.model import NotMonotone, RankQuery, Unanswerable, View
from rankviews.plans import lp
from rankviews.plans.answer import answer
from rankviews.plans.baselines import brute_topk, random_weights, single_view_scan, threshold_scan
from rankviews.plans.geometry import area_above, binding_views, cut_line, nearest_per_side_2d, predict_by_area_2d
from rankviews.plans.merge import lp_merge, unread_challengers
from rankviews.plans.predict import Stats, predict_accesses
from rankviews.plans.select import pick_views_angle, pick_views_exhaustive, pick_views_greedy, pick_views_sphere
from rankviews.sources.ingest import as_relation, from_vector
from rankviews.sources.relations import relation, table
from rankviews.sources.views import ViewCatalog, build_base_views, build_view, read_prefix, score_at


def small(spark, rows, attrs=("x", "y"), **options):
    df = spark.createDataFrame(rows, "tid long, " + ", ".join(f"{a} double" for a in attrs))
    return as_relation(df, {a: F.col(a) for a in attrs}, F.col("tid"), **options)


def tids(df):
    return [r["tid"] for r in df.orderBy("rank").collect()]


def test_worked_example(spark, sf_dir):
    r = relation(spark, sf_dir, "example")
    views = registry.example_views(spark, sf_dir)
    q = RankQuery(registry.named(r.attrs, (3, 10, 5)), 2)
    got, report = lp_merge(r, q, views, strategy="linear")
    assert [(x["tid"], x["score"]) for x in got.orderBy("rank").collect()] == [(7, 1248.0), (6, 996.0)]
    assert (report.depth, report.sorted, report.random, report.total) == (2, 4, 4, 8)
    assert report.ceiling == pytest.approx(953.5) and report.kth == 996
    any_ = RankQuery(q.weights, 2, ties="any")
    assert lp_merge(r, any_, views, strategy="linear", check="access")[1].sorted == 3
    assert lp_merge(r, q, views, strategy="linear", check="access")[1].sorted == 4
    scan = threshold_scan(r, q, build_base_views(r))[1]
    assert (scan.sorted, scan.random, scan.depth) == (12, 12, 4)
    assert measures.middleware_cost(scan, 1, 10) == 132


@pytest.mark.parametrize("k", [1, 7, 60])
def test_strategies_agree(spark, sf_dir, k):
    r = relation(spark, sf_dir, "orders")
    views = registry.views(spark, sf_dir, "orders", "ab")
    q = RankQuery(registry.named(r.attrs, (3, 2)), k)
    runs = [lp_merge(r, q, views, strategy=s, stats=registry.stats(spark, sf_dir, "orders", 50)) for s in ("linear", "gallop", "one_shot")]
    assert len({(x[1].depth, x[1].sorted) for x in runs}) == 1
    assert all(tids(x[0]) == tids(brute_topk(r, q)) for x in runs)


def test_base_views_are_the_threshold_scan(spark, sf_dir):
    r = relation(spark, sf_dir, "lineitem")
    base = registry.views(spark, sf_dir, "lineitem", ["base"])
    q = RankQuery(registry.named(r.attrs, (3, 2, 4)), 20)
    (a, ra), (b, rb) = lp_merge(r, q, base), threshold_scan(r, q, base)
    assert (ra.depth, ra.sorted) == (rb.depth, rb.sorted) and tids(a) == tids(b)


def test_no_unread_row_beats_the_answer(spark, sf_dir):
    r = relation(spark, sf_dir, "lineitem")
    views = registry.views(spark, sf_dir, "lineitem", "abc")
    q = RankQuery(registry.named(r.attrs, (3, 2, 4)), 30)
    report = lp_merge(r, q, views)[1]
    assert unread_challengers(r, q, views, report.depth, report.kth).count() == 0
    assert unread_challengers(r, q, views, 1, report.kth).count() > 0


def test_distributed_probes_give_the_same_depth(spark, sf_dir, monkeypatch):
    from rankviews.plans import merge

    r = relation(spark, sf_dir, "orders")
    views = [build_view(r, n, registry.named(r.attrs, registry.VIEWS[2][n]), rows_per_block=200) for n in "ab"]
    q = RankQuery(registry.named(r.attrs, (3, 2)), 20)
    local = lp_merge(r, q, views)
    monkeypatch.setattr(merge, "LOCAL_ROWS", 0)
    far = lp_merge(r, q, views)
    assert far[1].depth == local[1].depth and tids(far[0]) == tids(local[0])


def test_pages_grow_with_the_table(spark, monkeypatch):
    """Short pages in small tables; in larger ones longer, so that a full read has few of them, and reads stay right."""
    from pyspark.sql import functions as F

    from rankviews.sources import store
    from rankviews.sources.ingest import as_relation
    from rankviews.sources.views import read_prefix

    monkeypatch.setattr(store, "PAGES", 5, raising=False)
    df = spark.range(0, 6_000, 1, 3).select("id", ((F.col("id") * 7_919) % 6_000).cast("double").alias("x"))
    r = as_relation(df, {"x": F.col("x")}, F.col("id"))
    v = build_view(r, "x", {"x": 1.0})
    one = read_prefix(spark, v, 3_001, 3_001)
    assert [x["rank"] for x in one.collect()] == [3_001] and 200 < store.scanned_rows(one) <= 1_200
    assert read_prefix(spark, v, 1_195, 1_206).orderBy("rank").toPandas()["score"].tolist() == [(5_999 - i) / 5_999 for i in range(1_194, 1_206)]


@pytest.mark.parametrize("ties", ["canonical", "any"])
def test_deep_heads_bring_only_entering_rows(spark, sf_dir, monkeypatch, ties):
    """Deeper than the driver's rows: it gets those that are among the best k when read, and few jobs find the depth."""
    from rankviews.plans import merge

    r = relation(spark, sf_dir, "lineitem")
    views = [build_view(r, n, w) for n, w in (("x", {"tax": 1.0}), ("y", {"price": 1.0, "disc": 1.0}))]
    q, heads = RankQuery(registry.named(r.attrs, (3, 2, 4)), 20, ties=ties), merge.Heads(r)
    local = lp_merge(r, q, views)
    assert local[1].sorted > 700
    monkeypatch.setattr(merge, "LOCAL_ROWS", 700)
    far = lp_merge(r, q, views, heads=heads)
    assert far[1].depth == local[1].depth and far[1].kth == local[1].kth and far[1].ceiling == local[1].ceiling
    assert [tuple(x) for x in far[0].collect()] == [tuple(x) for x in local[0].collect()]
    assert all(len(x) <= 350 for x in heads.tid.values()) and far[1].jobs < 15


def test_binding_views_keep_the_depth(spark, sf_dir):
    r = relation(spark, sf_dir, "lineitem")
    views = registry.views(spark, sf_dir, "lineitem", "abcde")
    q = RankQuery(registry.named(r.attrs, (3, 2, 4)), 25)
    full = lp_merge(r, q, views)[1]
    few = binding_views(full, views)
    assert len(few) <= 3 and lp_merge(r, q, few)[1].depth == full.depth


def test_prefix_views(spark, sf_dir):
    r = relation(spark, sf_dir, "lineitem")
    cut = [build_view(r, n, registry.named(r.attrs, registry.VIEWS[3][n]), k=10) for n in "abc"]
    q = RankQuery(registry.named(r.attrs, (3, 2, 4)), 50)
    with pytest.raises(Unanswerable):
        lp_merge(r, q, cut)
    base = build_base_views(r)
    with pytest.raises(Unanswerable):
        lp_merge(r, q, cut, on_exhaust="fallback")
    got, report = lp_merge(r, q, cut, on_exhaust="fallback", base=base)
    assert report.exhausted and tids(got) == tids(brute_topk(r, q))
    assert not predict_accesses(q, cut, registry.stats(spark, sf_dir, "lineitem", 50)).feasible
    cat = ViewCatalog(r, cut)
    rows, _, chosen = answer(q, cat, registry.stats(spark, sf_dir, "lineitem", 50), always_views=True)
    assert tids(rows) == tids(brute_topk(r, q)) and not chosen and {v.kind for v in cat.list()} == {"view"}
    rows, _, chosen = answer(q, ViewCatalog(r, [*cut, *base]), registry.stats(spark, sf_dir, "lineitem", 50), always_views=True)
    assert tids(rows) == tids(brute_topk(r, q)) and chosen


def test_ranges(spark, sf_dir):
    r = relation(spark, sf_dir, "orders")
    box = {"price": (0.2, 0.8)}
    q = RankQuery(registry.named(r.attrs, (3, 2)), 15, box)
    narrow = View("n", {"price": 1.0}, "", 0, True, ranges={"price": (0.3, 0.8)})
    assert not narrow.covers(box) and View("w", {"price": 1.0}, "", 0, True, ranges={"price": (0.1, 0.8)}).covers(box)
    with pytest.raises(Unanswerable):
        lp_merge(r, q, [narrow])
    assert not View("v", {"price": 1.0}, "", 0, True, ranges=box).covers(None)


def test_edge_cases(spark):
    rows = [(1, 0.0, 5.0), (2, 1.0, 5.0), (3, 1.0, 5.0), (4, 0.5, 5.0)]
    r = small(spark, rows)
    a = build_view(r, "a", {"x": 1.0, "y": 1.0})
    assert tids(lp_merge(r, RankQuery({"x": 1.0, "y": 1.0}, 2), [a])[0]) == [2, 3]  # ties by tid, constant attribute
    assert tids(lp_merge(r, RankQuery({"x": 1.0}, 99), [a])[0]) == [2, 3, 4, 1]  # k beyond n
    assert tids(lp_merge(r, RankQuery({"x": 1.0}, 1), [a, a])[0]) == [2]  # the same view twice
    one = small(spark, [(9, 1.0, 2.0)])
    assert tids(lp_merge(one, RankQuery({"x": 1.0, "y": 2.0}, 1), build_base_views(one))[0]) == [9]
    assert tids(lp_merge(r, RankQuery({"x": 1.0}, 2, {"x": (2.0, 3.0)}), [a], on_exhaust="freeze")[0]) == []
    with pytest.raises(NotMonotone):
        lp_merge(r, RankQuery({"x": -1.0}, 1), [a])
    with pytest.raises(KeyError):
        lp_merge(r, RankQuery({"z": 1.0}, 1), [a])
    with pytest.raises(ValueError):
        lp_merge(r, RankQuery({"x": 1.0}, 0), [a])


def test_nulls_and_nan(spark):
    rows = [(1, None, 1.0), (2, 1.0, 0.0), (3, 0.5, None)]
    assert small(spark, rows).n == 1 and small(spark, rows, nulls="low").n == 3
    with pytest.raises(ValueError):
        small(spark, [(1, float("nan"), 1.0)])


def test_view_storage(spark, sf_dir):
    r = relation(spark, sf_dir, "orders")
    v = build_view(r, "a", registry.named(r.attrs, (1, 2)), rows_per_block=100)
    assert len(v.ladder) > 5 and v.ladder[-1].last_rank == r.n
    rows = read_prefix(spark, v, 95, 311).orderBy("rank").collect()
    assert [x["rank"] for x in rows] == list(range(95, 312))
    assert all(a["score"] >= b["score"] for a, b in zip(rows, rows[1:]))
    assert score_at(spark, v, 200) == rows[200 - 95]["score"]
    plan = read_prefix(spark, v, 1, 50)._jdf.queryExecution().toString()
    assert "LessThanOrEqual(place,49)" in plan and "Python" not in plan
    head = read_prefix(spark, v, 1, 50)
    assert head.count() == 50 and len(head.inputFiles()) == 1


def test_lookup_plan_is_native(spark, sf_dir):
    from rankviews.plans.merge import PrefixReader

    r = relation(spark, sf_dir, "orders")
    q = RankQuery(registry.named(r.attrs, (3, 2)), 5)
    plan = PrefixReader(r, q, registry.views(spark, sf_dir, "orders", "ab")).resolved(50)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan and "Python" not in plan and "Window" not in plan


def test_columns_of_bounds(spark):
    df = spark.createDataFrame([(0.7, 0.4)], "s double, t double")
    got = df.select(ceiling_one_col({"x": 3, "y": 2}, {"x": 1, "y": 2}, F.col("s"), ("x", "y")).alias("one"), ceiling_base_col({"x": 3, "y": 2}, {"x": F.col("s"), "y": F.col("t")}, {"x": 1.0, "y": 1.0}).alias("base"), ceiling_dual_col((1.0,), [F.col("s")], (3, 2), [(1, 2)], (0, 0), (1, 1)).alias("dual")).first()
    assert got["one"] == pytest.approx(lp.ceiling_one((3, 2), (1, 2), 0.7, (0, 0), (1, 1)))
    assert got["base"] == pytest.approx(3 * 0.7 + 2 * 0.4) and got["dual"] == pytest.approx(lp.ceiling_dual((3, 2), [(1, 2)], [0.7], (0, 0), (1, 1), [1.0]))


def test_prediction_and_selection(spark, sf_dir):
    r = relation(spark, sf_dir, "uniform2")
    views = registry.views(spark, sf_dir, "uniform2", ["a", "b", "d", "e", "base"])
    st = Stats.collect(r, 300)
    errors = []
    for k in (50, 500):
        q = RankQuery(registry.named(r.attrs, (3, 2)), k)
        exact = lp_merge(r, q, views[:2])[1].sorted
        guess = predict_accesses(q, views[:2], st)
        errors.append(measures.relative_error(exact, guess.accesses))
        linear = predict_accesses(q, views[:2], st, walk="linear")
        assert linear.accesses == pytest.approx(guess.accesses, rel=0.02)
    assert errors[0] < 0.25 and errors[1] < 0.1
    q = RankQuery(registry.named(r.attrs, (3, 2)), 100)
    cost = lambda v: float(lp_merge(r, q, v)[1].sorted)
    best, every = pick_views_exhaustive(q, views, st, by="actual", run=cost)
    greedy = pick_views_greedy(q, views, st)[0]
    assert len(greedy) <= 2 and cost(greedy) <= 1.3 * every["accesses"].min()
    assert cost(pick_views_angle(q, views, r)) >= cost(best) and cost(pick_views_sphere(q, views, r)) >= cost(best)
    many = pick_views_exhaustive(q, registry.views(spark, sf_dir, "uniform2", "abcde"), st)[0]
    assert cost(many) <= 1.3 * min(cost([v]) for v in registry.views(spark, sf_dir, "uniform2", "abcde"))


def test_geometry(spark, sf_dir):
    assert area_above((1, 1), 1.0) == pytest.approx(0.5) and area_above((1, 0), 0.25) == pytest.approx(0.75)
    assert len(cut_line((3, 2), 4.0)) == 2
    assert predict_by_area_2d((3, 2), (3, 2), 100, 10_000) == pytest.approx(100, rel=1e-3)
    assert predict_by_area_2d((3, 2), (1, 5), 100, 10_000) > 300
    r = relation(spark, sf_dir, "orders")
    q = RankQuery(registry.named(r.attrs, (3, 2)), 5)
    assert {v.view_id for v in nearest_per_side_2d(r, q, registry.views(spark, sf_dir, "orders", "abcde"))} == {"b", "c"}


def test_single_view_and_random_views(spark, sf_dir):
    r = relation(spark, sf_dir, "events")
    for name, w in random_weights(r.attrs, 2, 5).items():
        q = RankQuery(registry.named(r.attrs, (3, 2, 4)), 12)
        assert tids(single_view_scan(r, q, build_view(r, name, w))[0]) == tids(brute_topk(r, q))


def test_vectors(spark, sf_dir):
    r = from_vector(table(spark, sf_dir, "embeddings"), "embedding", 3, "vec_id")
    assert r.attrs == ("x1", "x2", "x3") and r.df.agg(F.min("x1")).first()[0] == 0.0


def test_repeat():
    assert measures.repeat(lambda s: {"x": float(s)}, runs=5) == {"x": 2.0}
    assert measures.regret({"a": 20.0}, 10.0) == {"a": 2.0} and np.isinf(measures.relative_error(0, 1))
