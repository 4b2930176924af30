"""What the experiments show: which method reads least, how errors and accesses move with each parameter."""

import numpy as np
import pytest

from rankviews import measures, registry, workloads
from rankviews.model import RankQuery
from rankviews.plans.merge import Heads, lp_merge
from rankviews.plans.predict import predict_accesses
from rankviews.sources.ingest import fetch
from rankviews.sources.relations import relation
from rankviews.sources.store import scanned_rows


def test_every_experiment_is_made_of_registered_queries():
    assert {n for names in workloads.EXPERIMENTS.values() for n in names} <= set(registry.queries)
    assert len(workloads.draws(3)) == 50 and all(len(set(c)) == 3 for c in workloads.draws(3))


@pytest.mark.parametrize("rel", ["orders", "uniform3", "zipf3_1.2"])
def test_merge_reads_less_than_the_others_and_more_with_k(spark, sf_dir, rel):
    got = registry.queries[f"mean_accesses_{rel}"](spark, sf_dir).toPandas().pivot(index="k", columns="method", values="accesses")
    small = got[got.index <= 100]  # the relation has 1,500 rows here: k = 500 makes every method read most of them
    assert (small["lp_merge"] < small["threshold"]).all()
    assert all(got[m].is_monotonic_increasing for m in got.columns)


def test_errors_fall_with_k_and_buckets_and_grow_with_correlation(spark, sf_dir):
    got = registry.queries["predict_accesses_grid"](spark, sf_dir).toPandas()
    assert (got["error"] < np.inf).all()
    flat = got[got["data"].isin(["uniform2", "zipf2_1.2", "uniform3", "zipf3_1.2"])]
    by_k = flat.groupby("k")["error"].mean()
    assert by_k[500] < by_k[50]
    by_share = flat.groupby("share")["error"].mean()
    assert by_share[0.01] <= by_share[0.005]
    assert set(flat["m"]) == {2, 3}
    loose, tight = (got[got["data"] == f"coupled{s}"]["error"].mean() for s in ("0.5", "0.1"))
    assert tight > loose


def test_selectors_in_their_order(spark, sf_dir):
    got = registry.queries["selector_regret"](spark, sf_dir).toPandas()
    mean = got.groupby("selector")["regret"].mean()
    assert mean["exhaustive"] == pytest.approx(1.0) and mean["greedy"] < 1.5
    assert mean["greedy"] < mean["sphere"] and mean["greedy"] < mean["angle"]


def test_prediction_on_cut_and_ranged_views(spark, sf_dir):
    r = relation(spark, sf_dir, "orders")
    q = RankQuery(registry.named(r.attrs, (3, 2)), 20)
    cut, stats = registry.views(spark, sf_dir, "orders", "ab", k=400), registry.stats(spark, sf_dir, "orders", 100)
    exact, guess = lp_merge(r, q, cut)[1].sorted, predict_accesses(q, cut, stats)
    assert guess.feasible and measures.relative_error(exact, guess.accesses) < 0.3
    coarse = predict_accesses(q, cut, stats, refine="none")
    assert coarse.accesses >= guess.accesses


def test_random_access_reads_pages_not_the_relation(spark, sf_dir, monkeypatch):
    from rankviews.sources import ingest

    monkeypatch.setattr(ingest, "SCAN_PRICE", 0)
    r = relation(spark, "/root/testdata/sf0.01", "lineitem")
    tids = np.array([5, 17_000, 17_001, 59_999])
    frames = list(fetch(r, tids))
    assert sorted(x["tid"] for df in frames for x in df.collect()) == tids.tolist()
    assert [len(list(f.inputFiles())) for f in frames] == [1]
    frames = list(fetch(r, tids))
    assert sum(df.toArrow().num_rows for df in frames) == 4 and sum(scanned_rows(df) for df in frames) <= 4 * 200
    assert sum(df.count() for df in fetch(r, np.array([-1, 10**9]))) == 0


def test_rows_read_depend_on_k_and_not_on_n(spark, monkeypatch):
    from rankviews.sources import ingest

    monkeypatch.setattr(ingest, "SCAN_PRICE", 0)
    read = {}
    for sf in ("sf0.01", "sf0.1"):
        d = f"/root/testdata/{sf}"
        r = relation(spark, d, "orders")
        x = lp_merge(r, RankQuery(registry.named(r.attrs, (3, 2)), 5), registry.views(spark, d, "orders", "ab"), first_depth=32)[1]
        read[sf] = x.physical_rows
        assert x.physical_rows < r.n
    assert read["sf0.1"] < 3 * read["sf0.01"]


def test_heads_are_read_once(spark, sf_dir):
    r = relation(spark, sf_dir, "uniform2")
    q, views, heads = RankQuery(registry.named(r.attrs, (3, 2)), 10), registry.views(spark, sf_dir, "uniform2", "ab"), Heads(r)
    first, again = (lp_merge(r, q, views, heads=heads)[1] for _ in range(2))
    assert again.physical_rows == 0 and again.jobs == 0 < first.jobs and first.depth == again.depth


def test_prefix_views_hold_their_rows_only(spark, sf_dir):
    from rankviews.sources.views import build_view, read_prefix

    r = relation(spark, sf_dir, "lineitem")
    for k in (10, 1500):
        v = build_view(r, "t", {"disc": 1.0}, k=k)  # eleven values: thousands of ties
        stored = spark.read.parquet(v.path)
        assert v.n_rows == stored.count() == k
        want = [x["tid"] for x in r.df.orderBy(r.df["disc"].desc(), "tid").limit(k).collect()]
        assert [x["tid"] for x in read_prefix(spark, v, 1, k).orderBy("rank").collect()] == want


def test_least_cost_without_following_dear_sets(spark, sf_dir, monkeypatch):
    r, views, base, heads = workloads.pool(spark, sf_dir, "uniform2", {0, 1, 2})
    assert views[3] is None
    sets = [(v,) for v in (*views[:3], *base)] + [(views[0], base[0]), tuple(base), (views[1], views[2])]
    q, merges = workloads.ask(r, 20), []
    want = min(workloads.Costs(r, q, heads)(c) for c in sets)
    monkeypatch.setattr(workloads, "lp_merge", lambda *a, **b: merges.append(1) or lp_merge(*a, **b))
    cost = workloads.Costs(r, q, Heads(r))
    assert cost.least(sets) == want and len(merges) < len(sets)
    assert cost.least(sets[::-1]) == want


def test_views_and_buckets_of_the_grid(spark, sf_dir):
    from rankviews.plans import histo

    _, views, base, _ = workloads.pool(spark, sf_dir, "part", {4}, base=False)
    assert [v is not None for v in views] == [False] * 4 + [True, False] and base == []
    r = relation(spark, sf_dir, "orders")
    h = histo.attr_hist(r, 20_000)
    assert all(len(x.bounds) == 20_001 and (np.diff(x.bounds) >= 0).all() for x in h.values())
