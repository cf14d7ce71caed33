"""Worked examples and kernels."""

from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from seqsig.functions.distance import euclid_matrix, lower_bounds, subsequence_warp, warp_matrix, warp_pair, warp_rows
from seqsig.operators import collision as P
from seqsig.operators.segment import segment_count


@pytest.mark.parametrize("n,w,s,expected", [(400, 8, 4, 99), (400, 8, 1, 393), (50, 8, 1, 43), (50, 32, 1, 19), (7, 8, 1, 0), (12, 6, 2, 4), (0, 8, 1, 0)])
def test_window_counts(n, w, s, expected):
    assert segment_count(n, w, s) == expected


def one(a, b):
    return warp_matrix(np.array([a]), np.array([b]))[0, 0]


def test_warp_fixtures():
    assert one([1, 1, 3], [1, 3, 3]) == 0
    assert one([1, 2, 3], [2, 2, 2]) == 2
    x, y, z = [0, 0, 0], [0, 0, 1], [0, 1, 1]
    assert one(x, z) == 2 and one(x, y) == 1 and one(y, z) == 0  # no triangle inequality
    assert warp_pair([], []) == 0 and warp_pair([], [1]) == float("inf")


short = st.lists(st.integers(0, 12), min_size=1, max_size=7)


@settings(max_examples=150, deadline=None)
@given(short, short)
def test_warp_agrees_and_is_symmetric(a, b):
    d = one(a, b)
    assert d == warp_pair(a, b) == one(b, a)
    assert (lower_bounds(np.array([a]), np.array([b])) <= d).all()
    if len(a) == len(b):
        assert warp_rows(np.array([a]), np.array([b]))[0] == d
    squash = lambda s: [x for i, x in enumerate(s) if i == 0 or x != s[i - 1]]
    assert (d == 0) == (squash(a) == squash(b))


@settings(max_examples=60, deadline=None)
@given(short, st.lists(st.lists(st.integers(0, 12), max_size=9), min_size=1, max_size=4))
def test_subsequence_warp_is_the_best_part(q, lines):
    got = subsequence_warp(np.array(q), [np.array(x) for x in lines])
    for x, d in zip(lines, got):
        if x:
            assert d == min(warp_pair(q, x[i:j]) for i in range(len(x)) for j in range(i + 1, len(x) + 1))


def test_contained_query_is_at_zero():
    assert subsequence_warp(np.array([3, 4, 4, 9]), [np.array([1, 3, 4, 4, 9, 2])])[0] == 0


def test_band_never_lowers():
    r = np.random.default_rng(0)
    a, b = r.integers(0, 9, (20, 8)), r.integers(0, 9, (20, 8))
    assert (warp_matrix(a, b, 2) >= warp_matrix(a, b)).all()
    assert (euclid_matrix(a, a).diagonal() == 0).all()


@pytest.mark.parametrize("x,y,d,p", [(2, 1, 2, Fraction(3, 4)), (3, 2, 2, Fraction(5, 8)), (4, 2, 3, Fraction(133, 243)), (1, 2, 3, 0), (5, 2, 1, 1)])
def test_false_cover_exact(x, y, d, p):
    assert P.false_cover_exact(x, y, d) == p
    assert P.false_cover(x, y, d) == pytest.approx(float(p), abs=1e-12)


def test_false_cover_shape():
    assert P.false_cover(6, 3, 4) == pytest.approx(float(P.false_cover_exact(6, 3, 4)))
    assert P.false_cover(393, 43, 400) == pytest.approx(3.5e-10, rel=0.05)
    assert 3e-8 < P.false_cover_indep(393, 43, 400) < 1.2e-7
    assert P.false_cover(393, 10, 400) < 0.01 < P.false_cover(393, 9, 400)
    over_d = [P.false_cover(393, 20, d) for d in (100, 200, 400)]
    over_y = [P.false_cover(393, y, 300) for y in (5, 10, 20)]
    assert over_d == sorted(over_d, reverse=True) and over_y == sorted(over_y, reverse=True)
    assert sum(P.occupancy_pmf(20, i, 7) for i in range(21)) == pytest.approx(1)
