"""Histogram algebra."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankviews.plans import histo
from rankviews.plans.histo import Hist
from rankviews.sources.relations import relation


def flat(n=100):
    return Hist(np.linspace(0, 1, 11), np.full(10, 0.1), n)


def test_sum_of_uniforms():
    h = histo.convolve_all({"a": flat(), "b": flat(), "c": flat()}, {"a": 1, "b": 1, "c": 1})
    assert h.masses.sum() == pytest.approx(1) and h.mean() == pytest.approx(1.5, abs=2e-3)
    assert float(h.cdf(1.0)) == pytest.approx(1 / 6, abs=2e-3)
    two = histo.convolve(flat(), flat())
    assert float(two.cdf(0.5)) == pytest.approx(0.125, abs=2e-3)


def test_split_is_unbiased_and_upper_is_not():
    two = [histo.convolve(flat(), flat(), cells=40, assign=a).mean() for a in ("split", "upper")]
    assert two[0] == pytest.approx(1.0, abs=1e-9) and two[1] > two[0]


def test_weights_scale():
    assert histo.convolve_all({"a": flat(), "b": flat()}, {"a": 3, "b": 2}).mean() == pytest.approx(2.5, abs=5e-3)


def test_truncation_order():
    cut, kept = histo.truncate_attr(flat(), 0.5, 1.0)
    assert kept == pytest.approx(0.5) and cut.mean() == pytest.approx(0.75)
    top = histo.truncate_score(flat(), 25)
    assert top.n == 25 and top.bounds[0] == pytest.approx(0.75)
    assert histo.kth_from_hist(flat(), 10) == pytest.approx(0.9) and histo.kth_from_hist(flat(), 101) == -np.inf


def test_point_masses():
    h = Hist(np.array([0.0, 0.5, 0.5, 1.0]), np.array([0.25, 0.5, 0.25]), 100)
    assert float(h.cdf(0.49)) < 0.26 and float(h.cdf(0.5)) == pytest.approx(0.75)


def test_equidepth_of_a_table(spark, sf_dir):
    r = relation(spark, sf_dir, "orders")
    h = histo.attr_hist(r, 10)["price"]
    for lo, hi in zip(h.bounds[:-1], h.bounds[1:]):
        assert abs(r.df.where((F.col("price") > lo) & (F.col("price") <= hi)).count() - r.n / 10) <= 2
    for other in (histo.attr_hist(r, 10, exact=False), histo.attr_hist_sketch(r, 10)):
        assert np.abs(other["price"].bounds - h.bounds).max() < 0.02
    assert histo.attr_hist(r, 10, "equiwidth")["price"].masses.sum() == pytest.approx(1)
    assert histo.attr_hist(r, 10, "top")["price"].masses.sum() == pytest.approx(1)
    sample = histo.score_hist_sample(r, {"price": 1.0}, 10, 0.5)
    assert np.abs(sample.bounds - h.bounds).max() < 0.1
    assert histo.to_equidepth(h, 5).masses == pytest.approx(np.full(5, 0.2))


def test_exact_quantiles_never_hold_a_column(spark, sf_dir, monkeypatch):
    """Values at ranks, by counts of cells alone: copies, one value, values closer than any cell."""
    import pandas as pd
    from pyspark.sql import functions as F

    from rankviews.sources.ingest import as_relation

    monkeypatch.setattr(histo, "TOLD_ROWS", 20)
    monkeypatch.setattr(histo.F, "percentile", None)
    rng = np.random.default_rng(5)
    x = {"even": rng.random(3000), "few": rng.integers(0, 4, 3000) / 3, "near": np.where(rng.random(3000) < 0.9, 0.5 + rng.integers(0, 50, 3000) * 1e-16, rng.random(3000)), "one": np.full(3000, 0.25)}
    df = spark.createDataFrame(pd.DataFrame({"tid": np.arange(3000)} | x))
    r = as_relation(df, {a: F.col(a) for a in x}, F.col("tid"), normalise=False)
    got = histo.attr_hist(r, 40, exact=True)
    for a, v in x.items():
        assert got[a].bounds == pytest.approx(np.quantile(v, np.linspace(0, 1, 41)), abs=1e-15)


def test_many_bounds_are_at_their_ranks(spark, monkeypatch):
    """More bounds than percentile_approx tells apart: copies, one value, rows dealt in chunks, and no literal of them."""
    import pandas as pd

    from rankviews.sources.ingest import as_relation

    rng = np.random.default_rng(6)
    n, buckets = 60_000, 15_000
    x = {"even": rng.random(n), "few": rng.integers(0, 4, n) / 3, "low": rng.random(n) ** 9, "one": np.full(n, 0.25)}
    r = as_relation(spark.createDataFrame(pd.DataFrame({"tid": np.arange(n)} | x)), {a: F.col(a) for a in x}, F.col("tid"), normalise=False)
    monkeypatch.setattr(histo, "GROUP_ROWS", 7_000)
    monkeypatch.setattr(histo, "CHUNK_ROWS", 9_000)
    asked, lit = [], histo.F.lit
    monkeypatch.setattr(histo.F, "lit", lambda v: asked.append(np.size(v)) or lit(v))
    got = histo.attr_hist(r, buckets)
    assert max(asked, default=0) < 100
    for a, v in x.items():
        ranks = np.maximum(-(-np.arange(buckets + 1) * n // buckets), 1)
        assert (got[a].bounds == np.sort(v)[ranks - 1]).all() and len(got[a].masses) == buckets
