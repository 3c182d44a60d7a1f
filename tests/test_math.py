"""Kernels, rules, clipping, integration: exact algebra, closed forms, random polygons."""

from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from trisift.functions import basis, clip, integrate, kernel


@pytest.mark.parametrize("k", [0, 1, 2, 3, 4])
def test_moments(k):
    m = [kernel.moment(k, i) for i in range(2 * k + 2)]
    assert m == [1] + [0] * (2 * k + 1)


@pytest.mark.parametrize("k,shift", [(1, Fraction(2)), (1, Fraction(-1, 3)), (2, Fraction(5, 2)), (3, Fraction(5))])
def test_one_sided_moments(k, shift):
    assert [kernel.moment(k, i, shift) for i in range(2 * k + 1)] == [1] + [0] * (2 * k)
    got = kernel.one_sided_arrays(k, np.array([float(shift)]))[0]
    assert np.allclose(got, [[float(c) for c in p] for p in kernel.kernel_pieces(k, shift)], atol=1e-9)


def test_known_coefficients():
    assert kernel.kernel_coefficients(1) == (Fraction(-1, 12), Fraction(7, 6), Fraction(-1, 12))
    assert kernel.kernel_coefficients(3)[3] == Fraction(12223, 7560)
    assert kernel.kernel_coefficients(1, Fraction(2)) == (Fraction(35, 12), Fraction(-17, 6), Fraction(11, 12))


def test_splines_join_smoothly():
    for order in (2, 3, 4):
        p = kernel.bspline_pieces(order)
        assert sum(sum(c / (i + 1) for i, c in enumerate(q)) for q in p) == 1
        for a, b in zip(p, p[1:], strict=False):
            assert sum(a) == b[0]


@pytest.mark.parametrize("degree", range(1, 10))
def test_rule_is_exact(degree):
    r, t, w = basis.triangle_rule(degree)
    for i in range(degree + 1):
        for j in range(degree + 1 - i):
            assert abs((w * r**i * t**j).sum() - basis.monomial_integral(i, j)) < 1e-14


@pytest.mark.parametrize("degree,exact", [(1, 2), (2, 4), (3, 6)])
def test_grid_rule(degree, exact):
    rule = basis.grid_rule(degree)
    for i in range(exact + 1):
        for j in range(exact + 1 - i):
            assert abs(sum(w * r**i * t**j for r, t, w in rule) / 2 - basis.monomial_integral(i, j)) < 1e-12


def convex(angles, cx, cy, radius):
    a = np.sort(np.array(angles))
    return cx + radius * np.cos(a), cy + radius * np.sin(a)


def area(x, y, n):
    row, tx, ty = clip.fan(x, y, n, 0.0)
    return np.bincount(row, weights=clip.doubled_area(tx, ty), minlength=len(x)) / 2


polygons = st.tuples(st.lists(st.floats(0, 6.28), min_size=3, max_size=7, unique=True), st.floats(-1, 1), st.floats(-1, 1), st.floats(0.2, 2))


@settings(max_examples=150, deadline=None)
@given(polygons, polygons)
def test_convex_clip_is_symmetric(p, q):
    (ax, ay), (bx, by) = convex(*p), convex(*q)
    one = lambda v: v[None]
    na, nb = np.array([len(ax)]), np.array([len(bx)])
    first = area(*clip.clip_convex(one(ax), one(ay), na, one(bx), one(by), nb))[0]
    second = area(*clip.clip_convex(one(bx), one(by), nb, one(ax), one(ay), na))[0]
    assert abs(first - second) < 1e-9
    assert first <= min(area(one(ax), one(ay), na)[0], area(one(bx), one(by), nb)[0]) + 1e-9
    again = clip.clip_convex(*clip.clip_convex(one(ax), one(ay), na, one(bx), one(by), nb), one(bx), one(by), nb)
    assert abs(area(*again)[0] - first) < 1e-9


@pytest.mark.parametrize(
    "tri,expected",
    [
        (((0.1, 0.1), (0.9, 0.1), (0.1, 0.9)), 0.32),  # inside
        (((2, 2), (3, 2), (2, 3)), 0.0),  # outside
        (((-3, -3), (5, -3), (-3, 5)), 1.0),  # covers the box
        (((-0.5, -0.5), (1, 0), (0, 1)), 0.5),  # cuts a corner
        (((1, 0), (2, 0), (1, 1)), 0.0),  # shares an edge
        (((1, 1), (2, 1), (2, 2)), 0.0),  # shares a vertex
    ],
)
def test_box_cases(tri, expected):
    x, y = np.array([[p[0] for p in tri]], float), np.array([[p[1] for p in tri]], float)
    x, y, n = clip.clip_box(x, y, np.array([3]), np.zeros(1), np.zeros(1), np.ones(1), np.ones(1))
    assert abs(area(x, y, n)[0] - expected) < 1e-12 and n[0] <= 7


@settings(max_examples=60, deadline=None)
@given(st.lists(st.floats(-0.4, 0.4), min_size=6, max_size=6), st.lists(st.floats(-2, 2), min_size=10, max_size=10), st.sampled_from([1, 2, 3]))
def test_rule_equals_moments(corners, coef, degree):
    c = np.array([corners])
    if abs(clip.doubled_area(c[:, 0::2], c[:, 1::2])[0]) < 1e-3:
        return
    if clip.doubled_area(c[:, 0::2], c[:, 1::2])[0] < 0:
        c = c[:, [0, 1, 4, 5, 2, 3]]
    s = integrate.Stencil(degree, degree, 0.25)
    m = np.array([coef[: basis.n_modes(degree)]])
    zero = np.zeros(1)
    assert abs(integrate.pair_sums(s, zero, zero, c, m).value[0] - integrate.moment_sums(s, zero, zero, c, m)[0]) < 1e-9
