"""The filter kernel: a combination of shifted B-splines that reproduces polynomials.

Everything symmetric is derived in exact fractions; only one-sided kernels with a continuous shift are
solved in floating point, many points at once.
"""

from __future__ import annotations

from fractions import Fraction
from functools import lru_cache, reduce
from math import comb

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Poly = tuple[Fraction, ...]


def _antiderivative(p: Poly) -> Poly:
    return (Fraction(0), *(c / (i + 1) for i, c in enumerate(p)))


def _add(p: Poly, q: Poly, times: Fraction = Fraction(1)) -> Poly:
    n = max(len(p), len(q))
    get = lambda x, i: x[i] if i < len(x) else Fraction(0)
    return tuple(get(p, i) + times * get(q, i) for i in range(n))


@lru_cache
def bspline_pieces(order: int) -> tuple[Poly, ...]:
    """The central B-spline of this order: a polynomial in the distance from the left knot for each of its
    unit intervals, by repeated integration of the unit box."""
    pieces: tuple[Poly, ...] = ((Fraction(1),),)
    zero: Poly = (Fraction(0),)
    for _ in range(order - 1):
        wide = (zero, *pieces, zero)
        # a unit window over the spline so far: what it has of its right piece, and what is left of its left one
        new = []
        for left, right in zip(wide, wide[1:], strict=False):
            a, b = _antiderivative(left), _antiderivative(right)
            new.append(_add(_add(b, (sum(a, Fraction(0)),)), a, Fraction(-1)))
        pieces = tuple(new)
    return pieces


def kernel_nodes(k: int) -> list[int]:
    """Positions of the 2k + 1 B-splines."""
    return [g - k for g in range(2 * k + 1)]


@lru_cache
def bspline_moments(order: int, most: int) -> tuple[Fraction, ...]:
    """Raw moments 0..most of the central B-spline, convolving those of the unit box."""
    box = [Fraction(0) if j % 2 else Fraction(1, (j + 1) * 2**j) for j in range(most + 1)]
    m = box
    for _ in range(order - 1):
        m = [sum((comb(j, i) * m[i] * box[j - i] for i in range(j + 1)), Fraction(0)) for j in range(most + 1)]
    return tuple(m)


@lru_cache
def kernel_coefficients(k: int, shift: Fraction = Fraction(0)) -> tuple[Fraction, ...]:
    """Weights of the B-splines such that the kernel, its nodes moved by shift, has the moments 1, 0, .., 0
    up to degree 2k. A shift gives a one-sided kernel."""
    mu, n = bspline_moments(k + 1, 2 * k), 2 * k + 1
    rows = [[sum((comb(m, j) * (x + shift) ** (m - j) * mu[j] for j in range(m + 1)), Fraction(0)) for x in kernel_nodes(k)] + [Fraction(int(m == 0))] for m in range(n)]
    for c in range(n):  # elimination in fractions
        pivot = next(r for r in range(c, n) if rows[r][c])
        rows[c], rows[pivot] = rows[pivot], rows[c]
        rows[c] = [v / rows[c][c] for v in rows[c]]
        for r in range(n):
            if r != c and rows[r][c]:
                rows[r] = [v - rows[r][c] * w for v, w in zip(rows[r], rows[c], strict=True)]
    return tuple(r[-1] for r in rows)


@lru_cache
def kernel_pieces(k: int, shift: Fraction = Fraction(0)) -> tuple[Poly, ...]:
    """The kernel's 3k + 1 polynomials, each in the distance from its left knot -(3k+1)/2 + shift + j."""
    c, p = kernel_coefficients(k, shift), bspline_pieces(k + 1)
    zero: Poly = (Fraction(0),) * (k + 1)
    return tuple(reduce(lambda total, g: _add(total, p[j - g], c[g]) if 0 <= j - g <= k else total, range(2 * k + 1), zero) for j in range(3 * k + 1))


def piece_array(k: int) -> np.ndarray:
    """(3k+1) x (k+1) coefficients of the symmetric kernel."""
    return np.array([[float(c) for c in p] for p in kernel_pieces(k)])


def one_sided_arrays(k: int, shifts: np.ndarray) -> np.ndarray:
    """len(shifts) x (3k+1) x (k+1) coefficients of kernels whose nodes are moved by each shift."""
    mu, n = [float(m) for m in bspline_moments(k + 1, 2 * k)], 2 * k + 1
    x = np.array(kernel_nodes(k), float)[None] + shifts[:, None]
    a = np.stack([sum(comb(m, j) * mu[j] * x ** (m - j) for j in range(m + 1)) for m in range(n)], 1)
    b = np.zeros((len(shifts), n, 1))
    b[:, 0] = 1
    c = np.linalg.solve(a, b)[:, :, 0]
    p = np.array([[float(v) for v in q] for q in bspline_pieces(k + 1)])
    out = np.zeros((len(shifts), 3 * k + 1, k + 1))
    for g in range(n):
        out[:, g : g + k + 1] += c[:, g, None, None] * p[None]
    return out


def boundary_shift(x: np.ndarray, k: int, h: float) -> np.ndarray:
    """How far, in units of h, the support at x must move to stay in [0, 1]."""
    half = (3 * k + 1) / 2
    if (3 * k + 1) * h > 1:
        raise ValueError("the kernel is wider than the domain: both sides would bind")
    return np.maximum(0, half - x / h) + np.minimum(0, (1 - x) / h - half)


def horner(coefficients: list, t: Column) -> Column:
    out = F.lit(float(coefficients[-1]))
    for c in reversed(coefficients[:-1]):
        out = out * t + F.lit(float(c))
    return out


def kernel_value(t: Column, k: int, shift: Fraction = Fraction(0)) -> Column:
    """K(t) as one expression of branches and multiplications, compiled with the rest of its stage."""
    half = Fraction(3 * k + 1, 2)
    out = F.lit(0.0)
    for j, p in reversed(list(enumerate(kernel_pieces(k, shift)))):
        left = float(shift - half + j)
        out = F.when((t >= left) & (t < left + 1), horner(list(p), t - F.lit(left))).otherwise(out)
    return out


def kernel_value_2d(dx: Column, dy: Column, k: int) -> Column:
    """The tensor product."""
    return kernel_value(dx, k) * kernel_value(dy, k)


def stencil_width(k: int, h: float) -> float:
    return (3 * k + 1) * h


def stencil_squares(x: Column, y: Column, k: int, h: float) -> Column:
    """The (3k+1)^2 squares (i, j, x0, y0, x1, y1) between the knot lines of the stencil at (x, y)."""
    n, half = 3 * k + 1, (3 * k + 1) / 2 * h
    at = lambda v, i: v - half + i * F.lit(h)
    index = F.sequence(F.lit(0), F.lit(n * n - 1))
    return F.transform(index, lambda q: F.struct((q / n).cast("int").alias("i"), (q % n).cast("int").alias("j"), at(x, (q / n).cast("int")).alias("x0"), at(y, q % n).alias("y0"), at(x, (q / n).cast("int") + 1).alias("x1"), at(y, q % n + 1).alias("y1")))


def nodes_table(spark: SparkSession, degrees: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(k, gamma, node, coef)."""
    rows = [(k, g, x, float(c)) for k in degrees for g, (x, c) in enumerate(zip(kernel_nodes(k), kernel_coefficients(k), strict=True))]
    return spark.createDataFrame(rows, "k int, gamma int, node int, coef double")


def pieces_table(spark: SparkSession, degrees: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(k, j, lo, hi, poly): what a join needs of the kernel; a few rows for each k."""
    rows = [(k, j, -(3 * k + 1) / 2 + j, -(3 * k + 1) / 2 + j + 1, [float(c) for c in p]) for k in degrees for j, p in enumerate(kernel_pieces(k))]
    return spark.createDataFrame(rows, "k int, j int, lo double, hi double, poly array<double>")


def moment(k: int, m: int, shift: Fraction = Fraction(0)) -> Fraction:
    """The kernel's m-th moment, integrated piece by piece."""
    half, total = Fraction(3 * k + 1, 2), Fraction(0)
    for j, p in enumerate(kernel_pieces(k, shift)):
        left = shift - half + j
        for i, c in enumerate(p):
            total += sum((c * comb(m, q) * left ** (m - q) / (i + q + 1) for q in range(m + 1)), Fraction(0))
    return total
