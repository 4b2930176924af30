"""Bounds on unread rows: four solvers agree, the bound is safe and monotone."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rankviews.plans import lp


@pytest.mark.parametrize("seed", range(60))
def test_simplex_equals_corners_and_dual(seed):
    rng = np.random.default_rng(seed)
    m, r = int(rng.integers(2, 4)), int(rng.integers(1, 4))
    w, a = rng.integers(0, 6, m) + (rng.integers(0, 6, m) == 0), rng.integers(0, 6, (r, m)).astype(float)
    a[:, 0] += (a.sum(1) == 0)
    s = a.sum(1) * rng.random(r)
    lo, hi = np.zeros(m), np.ones(m)
    value, point, duals = lp.ceiling(w, a, s, lo, hi)
    assert value == pytest.approx(lp.ceiling_vertices(w, a, s, lo, hi), abs=1e-7)
    assert value == pytest.approx(lp.ceiling_dual(w, a, s, lo, hi, duals), abs=1e-7)
    assert (a @ point <= s + 1e-9).all() and (point >= -1e-12).all() and (point <= 1 + 1e-12).all()
    if r == 1:
        assert value == pytest.approx(lp.ceiling_one(w, a[0], s[0], lo, hi), abs=1e-9)


@settings(max_examples=50, deadline=None)
@given(st.lists(st.floats(0, 1), min_size=2, max_size=2), st.lists(st.floats(0, 5), min_size=2, max_size=2))
def test_any_multipliers_bound_safely(s, y):
    a, w = np.array([[1.0, 2.0], [3.0, 1.0]]), np.array([2.0, 2.0])
    assert lp.ceiling_dual(w, a, s, np.zeros(2), np.ones(2), y) >= lp.ceiling(w, a, s, np.zeros(2), np.ones(2))[0] - 1e-9


def test_worked_example_ceilings():
    w, a = (3, 10, 5), [(2, 5, 0), (0, 1, 2)]
    assert lp.ceiling(w, a, (527, 219), [0] * 3, [100] * 3)[0] == pytest.approx(1338)
    assert lp.ceiling(w, a, (299, 202), [0] * 3, [100] * 3)[0] == pytest.approx(953.5)
    assert lp.ceiling(w, a, (299, 219), [0] * 3, [100] * 3)[0] == pytest.approx(996)


def test_special_regions():
    assert lp.ceiling((1, 1), [(1, 1)], [-1.0], [0, 0], [1, 1])[0] == -np.inf
    assert lp.ceiling((1, 0), [(0, 1)], [0.5], [0, 0], [1, 1])[0] == pytest.approx(1)  # no view bounds it
    assert lp.ceiling((1, 1), [(1, 1)], [np.inf], [0, 0], [1, 1])[0] == pytest.approx(2)  # nothing read yet
    assert lp.ceiling((2, 1), [(1, 0), (0, 1)], [0.3, 0.8], [0, 0], [1, 1])[0] == pytest.approx(lp.ceiling_base((2, 1), (0.3, 0.8), np.ones(2)))


def test_ceiling_never_rises():
    s = [np.array([3.0, 3.0]) * f for f in np.linspace(1, 0, 30)]
    values = [lp.ceiling((3, 2), [(1, 2), (2, 1)], x, [0, 0], [1, 1])[0] for x in s]
    assert all(b <= a + 1e-12 for a, b in zip(values, values[1:]))
