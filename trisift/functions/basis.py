"""Quadrature on triangles and the monomial basis of an element.

Modes are coefficients of r^i t^j in the element's affine coordinates, (x, y) = a + r (b - a) + t (c - a),
in the order of total degree; the mass matrix is then the same for all elements.
"""

from __future__ import annotations

from functools import lru_cache
from math import factorial

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def n_modes(degree: int) -> int:
    return (degree + 1) * (degree + 2) // 2


def exponents(degree: int) -> list[tuple[int, int]]:
    return [(d - j, j) for d in range(degree + 1) for j in range(d + 1)]


@lru_cache
def triangle_rule(degree: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(r, t, weight) on the unit triangle, weights summing to 1/2, exact to this degree: products of Gauss
    points on a square collapsed to the triangle."""
    n = degree // 2 + 1
    g, w = np.polynomial.legendre.leggauss(n)
    g2, w2 = np.polynomial.legendre.leggauss((degree + 1) // 2 + 1)
    g, w, g2, w2 = (g + 1) / 2, w / 2, (g2 + 1) / 2, w2 / 2
    a, b = np.meshgrid(g, g2, indexing="ij")
    return (a * (1 - b)).ravel(), b.ravel(), (w[:, None] * (w2 * (1 - g2))[None]).ravel()


#: Nodes (r, t) of symmetric rules for grid points, 3, 6 and 12 in the inside of an element
#: for degrees 1, 2, 3, from classes of barycentric coordinates (a, a, 1 - 2a) and (a, b, 1 - a - b).
GRID_CLASSES: dict[int, tuple[list[tuple[float, float]], list[tuple[float, float, float]]]] = {
    1: ([(1 / 6, 1 / 3)], []),
    2: ([(0.445948490915965, 0.223381589678011), (0.091576213509771, 0.109951743655322)], []),
    3: ([(0.249286745170910, 0.116786275726379), (0.063089014491502, 0.050844906370207)], [(0.310352451033785, 0.053145049844816, 0.082851075618374)]),
}


@lru_cache
def grid_rule(degree: int) -> list[tuple[float, float, float]]:
    """(r, t, weight) of an element's grid points, weights summing to 1."""
    out = []
    pairs, triples = GRID_CLASSES[degree]
    for a, w in pairs:
        out += [(a, a, w), (1 - 2 * a, a, w), (a, 1 - 2 * a, w)]
    for a, b, w in triples:
        c = 1 - a - b
        out += [(a, b, w), (b, a, w), (a, c, w), (c, a, w), (b, c, w), (c, b, w)]
    return out


def monomial_integral(i: int, j: int) -> float:
    """Of r^i t^j over the unit triangle."""
    return factorial(i) * factorial(j) / factorial(i + j + 2)


@lru_cache
def inverse_mass(degree: int) -> np.ndarray:
    e = exponents(degree)
    return np.linalg.inv(np.array([[monomial_integral(a + c, b + d) for c, d in e] for a, b in e]))


def eval_modes(coef: list[Column], r: Column, t: Column, degree: int) -> Column:
    """The field at affine coordinates, flat arithmetic in the order of the modes."""
    powers = lambda x, n: [F.lit(1.0), *(_times(x, i) for i in range(1, n + 1))]
    pr, pt = powers(r, degree), powers(t, degree)
    out = coef[0]
    for c, (i, j) in list(zip(coef, exponents(degree), strict=True))[1:]:
        term = c
        if i:
            term = term * pr[i]
        if j:
            term = term * pt[j]
        out = out + term
    return out


def _times(x: Column, n: int) -> Column:
    out = x
    for _ in range(n - 1):
        out = out * x
    return out
