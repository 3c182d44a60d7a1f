"""The contribution of one element to one grid point, for many pairs at once.

A pair's triangle is moved to kernel coordinates z = (corner - point) / h, in which the area factor
cancels the kernel's 1/h^2. It is cut along the knot lines into the squares that its bounding box touches,
each polygon is fanned into triangles, and on each of them the integrand is one polynomial, integrated
exactly by a rule of its degree, or from the polygon's monomial moments. Without clipping, the same comes from the
triangle's edges (edge_sums).
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

import numpy as np

from . import basis, clip
from .kernel import boundary_shift, kernel_pieces, one_sided_arrays, piece_array


@dataclass(frozen=True)
class Stencil:
    """Degree of the field, smoothness of the kernel, kernel scale, and what happens at the border."""

    degree: int
    k: int
    h: float
    one_sided: bool = False
    moments: bool = False
    edges: bool = False

    @property
    def width(self) -> float:
        return (3 * self.k + 1) * self.h

    @property
    def search(self) -> float:
        """Twice the reach of the support to either side: a one-sided support may lie all on one side."""
        return self.width * (2 if self.one_sided else 1)


@dataclass
class Sums:
    """What a batch of pairs gave: by pair its value, whether it truly overlaps, and pieces; work in all."""

    value: np.ndarray
    hit: np.ndarray
    pieces: np.ndarray
    flops: int


@lru_cache
def _primitives(k: int, most: int) -> list[np.ndarray]:
    """For p = 0 .. most the integral of K(t) t^p from the support's left end, as polynomials in the distance
    from a square's left knot: (3k+2) x (k+p+2) coefficients, the last row (right of the support) constant."""
    from fractions import Fraction

    out, half = [], Fraction(3 * k + 1, 2)
    for p in range(most + 1):
        rows, start = [], Fraction(0)
        for j, piece in enumerate(kernel_pieces(k)):
            q = list(piece)
            for _ in range(p):  # times t = left + distance
                q = [(q[m] * (j - half) if m < len(q) else 0) + (q[m - 1] if m else 0) for m in range(len(q) + 1)]
            rows.append([start, *[c / (m + 1) for m, c in enumerate(q)]])
            start = sum(rows[-1], Fraction(0))
        rows.append([start] + [Fraction(0)] * (k + p + 1))
        out.append(np.array([[float(c) for c in row] for row in rows]))
    return out


@lru_cache
def _gauss(n: int):
    return np.polynomial.legendre.leggauss(n)


def _stencil_field(degree: int, coef: np.ndarray, ex: np.ndarray, ey: np.ndarray) -> dict[tuple[int, int], np.ndarray]:
    """An element's polynomial by powers of the stencil's coordinates. coef: pairs x modes."""
    ux, uy, vx, vy = ex[:, 1] - ex[:, 0], ey[:, 1] - ey[:, 0], ex[:, 2] - ex[:, 0], ey[:, 2] - ey[:, 0]
    det = ux * vy - uy * vx
    a = {(0, 0): (ey[:, 0] * vx - ex[:, 0] * vy) / det, (1, 0): vy / det, (0, 1): -vx / det}
    b = {(0, 0): (ex[:, 0] * uy - ey[:, 0] * ux) / det, (1, 0): -uy / det, (0, 1): ux / det}
    power: dict = {(0, 0): {(0, 0): 1.0}}
    field: dict = {}
    for m, (p, s) in enumerate(basis.exponents(degree)):
        if m:
            power[p, s] = _product(power[p - 1, s], a) if p else _product(power[0, s - 1], b)
        for e, c in power[p, s].items():
            field[e] = field[e] + coef[:, m] * c if e in field else coef[:, m] * c
    return field


def edge_sums(st: Stencil, px: np.ndarray, py: np.ndarray, corners: np.ndarray, coef: np.ndarray) -> Sums:
    """The values of pair_sums without clipping: by the divergence theorem the integral over a triangle is that of
    the integrand's primitive in x along its three edges (against dy). An edge is cut where it crosses knot
    lines; on each part the primitive is one polynomial, which a Gauss rule integrates exactly. Symmetric
    kernels only; pieces are parts of edges."""
    n, half, squares = len(px), (3 * st.k + 1) / 2, 3 * st.k + 1
    value, hit, pieces = np.zeros(n), np.zeros(n, bool), np.zeros(n, np.int64)
    flops, reach = 30 * n, half * st.h
    x, y = np.ascontiguousarray(corners[:, 0::2].T), np.ascontiguousarray(corners[:, 1::2].T)
    near = np.flatnonzero((x.max(0) - px > -reach) & (x.min(0) - px < reach) & (y.max(0) - py > -reach) & (y.min(0) - py < reach))
    zx, zy = (x[:, near] - px[near]) / st.h, (y[:, near] - py[near]) / st.h
    meets = np.ones(len(near), bool)
    for a, b in ((0, 1), (1, 2), (2, 0)):  # no edge separates the triangle from the support
        dx, dy = zx[b] - zx[a], zy[b] - zy[a]
        meets &= dy * zx[a] - dx * zy[a] + half * (np.abs(dx) + np.abs(dy)) > 0
    near, zx, zy = near[meets], zx[:, meets], zy[:, meets]
    if not len(near):
        return Sums(value, hit, pieces, flops)
    hit[near] = True
    field = _stencil_field(st.degree, coef[near], zx.T, zy.T)
    prim, kern = _primitives(st.k, st.degree), piece_array(st.k)
    nodes, weights = _gauss(st.k + (st.degree + 1) // 2 + 1)  # exact to degree 2k + P + 1
    total, parts = np.zeros(len(near)), np.zeros(len(near), np.int64)
    for a, b in ((0, 1), (1, 2), (2, 0)):
        x0, y0, dx, dy = zx[a], zy[a], zx[b] - zx[a], zy[b] - zy[a]
        cuts = []
        with np.errstate(divide="ignore", invalid="ignore"):
            for z, d in ((x0, dx), (y0, dy)):
                lo, hi = np.minimum(z, z + d) + half, np.maximum(z, z + d) + half
                first = np.maximum(np.floor(lo) + 1, 0)
                for c in range(int(np.max(np.minimum(np.ceil(hi) - 1, squares) - first, initial=-1)) + 1):
                    t = (first + c - half - z) / d
                    cuts.append(np.where(first + c < hi, t, 1.0).clip(0, 1))
        if len(cuts) == 2:
            cuts = [np.minimum(*cuts), np.maximum(*cuts)]
        elif len(cuts) > 2:
            cuts = list(np.sort(np.stack(cuts), 0))
        t = [np.zeros(len(near)), *cuts, np.ones(len(near))]
        for t0, t1 in zip(t, t[1:], strict=False):
            mid = (t0 + t1) / 2
            i, j = np.floor(x0 + mid * dx + half), np.floor(y0 + mid * dy + half)
            # nothing left of the support nor below or above it; right of it primitives are constant
            k = np.flatnonzero((t1 > t0) & (i >= 0) & (j >= 0) & (j < squares))
            if not len(k):
                continue
            parts[k] += 1
            i, j = np.minimum(i[k], squares).astype(np.int64), j[k].astype(np.int64)
            c, r, ddx, ddy = mid[k], (t1[k] - t0[k]) / 2, dx[k], dy[k]
            own = {e: v[k] for e, v in field.items()}
            g, q = [np.take(m, i, axis=0).T.copy() for m in prim], np.take(kern, j, axis=0).T.copy()
            part = np.zeros(len(k))
            for node, weight in zip(nodes, weights, strict=True):
                at = c + node * r
                xx, yy = x0[k] + at * ddx, y0[k] + at * ddy
                dist, low = xx - (i - half), yy - (j - half)
                ky = _horner(q, low)
                by_y: list = []
                for p in range(st.degree + 1):
                    f = _horner([own[p, s] for s in range(st.degree + 1 - p)], yy) if p < st.degree else own[p, 0]
                    by_y.append(f * _horner(g[p], dist))
                part += weight * ky * sum(by_y[1:], by_y[0])
            total[k] += part * r * ddy
    value[near], pieces[near] = total, parts
    flops += int(parts.sum()) * (len(nodes) * (8 + 2 * st.k + (st.degree + 1) * (2 * st.k + 3 * st.degree + 6)) + 20)
    return Sums(value, hit, pieces, flops)


def _horner(coef, t: np.ndarray) -> np.ndarray:
    """coef: an array for each power, lowest first."""
    out = coef[-1]
    for c in coef[-2::-1] if not isinstance(coef, list) else reversed(coef[:-1]):
        out = out * t + c
    return out


@lru_cache
def _rule(degree: int):
    return basis.triangle_rule(degree)


def _polynomials(coef: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Horner: coef rows x (k+1), t rows x nodes."""
    out = np.broadcast_to(coef[:, -1:], t.shape).copy()
    for j in range(coef.shape[1] - 2, -1, -1):
        out *= t
        out += coef[:, j : j + 1]
    return out


def pair_sums(st: Stencil, px: np.ndarray, py: np.ndarray, corners: np.ndarray, coef: np.ndarray, eps: float = 1e-12) -> Sums:
    """px, py: the pairs' points (pairs); corners: pairs x 6 (ax ay bx by cx cy); coef: pairs x modes."""
    if st.edges and not st.one_sided:
        return edge_sums(st, px, py, corners, coef)
    n, half, squares = len(px), (3 * st.k + 1) / 2, 3 * st.k + 1
    zx = (corners[:, 0::2] - px[:, None]) / st.h
    zy = (corners[:, 1::2] - py[:, None]) / st.h
    if st.one_sided:
        sx, sy = boundary_shift(px, st.k, st.h), boundary_shift(py, st.k, st.h)
        zx, zy = zx - sx[:, None], zy - sy[:, None]
    # from here on the support is [-half, half]^2 again, the kernel's polynomials depend on the shift
    lo_x, hi_x, lo_y, hi_y = zx.min(1), zx.max(1), zy.min(1), zy.max(1)
    near = np.flatnonzero((hi_x > -half) & (lo_x < half) & (hi_y > -half) & (lo_y < half))
    value, hit, pieces = np.zeros(n), np.zeros(n, bool), np.zeros(n, np.int64)
    flops = 30 * n
    if not len(near):
        return Sums(value, hit, pieces, flops)
    cell = lambda v: np.clip(np.floor(v + half), 0, squares - 1).astype(np.int64)
    i0, i1, j0, j1 = cell(lo_x[near]), cell(hi_x[near]), cell(lo_y[near]), cell(hi_y[near])
    ni, nj = i1 - i0 + 1, j1 - j0 + 1
    each = ni * nj
    pair = np.repeat(near, each)
    q = np.arange(len(pair)) - np.repeat(np.cumsum(each) - each, each)
    i, j = np.repeat(i0, each) + q // np.repeat(nj, each), np.repeat(j0, each) + q % np.repeat(nj, each)
    x, y, count = clip.clip_box(zx[pair], zy[pair], np.full(len(pair), 3), i - half, j - half, i + 1 - half, j + 1 - half)
    row, tx, ty = clip.fan(x, y, count)
    flops += 60 * len(pair)
    if not len(row):
        return Sums(value, hit, pieces, flops)
    area2 = clip.doubled_area(tx, ty)
    owner = pair[row]
    total = np.bincount(owner, weights=area2, minlength=n)
    hit = total > 2 * eps
    pieces = np.bincount(owner, minlength=n)
    r, t, w = _rule(2 * st.k + st.degree)
    # nodes in z, relative to the square's corner: rows x nodes
    left, low = (i[row] - half)[:, None], (j[row] - half)[:, None]
    nx = tx[:, :1] + (tx[:, 1:2] - tx[:, :1]) * r + (tx[:, 2:] - tx[:, :1]) * t
    ny = ty[:, :1] + (ty[:, 1:2] - ty[:, :1]) * r + (ty[:, 2:] - ty[:, :1]) * t
    if st.one_sided:
        kx = one_sided_arrays(st.k, sx)[owner, i[row]]
        ky = one_sided_arrays(st.k, sy)[owner, j[row]]
    else:
        pa = piece_array(st.k)
        kx, ky = pa[i[row]], pa[j[row]]
    out = _polynomials(kx, nx - left)
    out *= _polynomials(ky, ny - low)
    # the field at the nodes, in the element's affine coordinates
    ex, ey = zx[owner], zy[owner]
    ux, uy, vx, vy = ex[:, 1] - ex[:, 0], ey[:, 1] - ey[:, 0], ex[:, 2] - ex[:, 0], ey[:, 2] - ey[:, 0]
    det = ux * vy - uy * vx
    dx, dy = nx - ex[:, :1], ny - ey[:, :1]
    a = (dx * (vy / det)[:, None]) - (dy * (vx / det)[:, None])
    b = (dy * (ux / det)[:, None]) - (dx * (uy / det)[:, None])
    c = coef[owner]
    field = np.broadcast_to(c[:, :1], a.shape).copy()
    powers = {(0, 0): None}
    for m, (p, s) in enumerate(basis.exponents(st.degree)):
        if m:
            base = powers.get((p - 1, s)) if p else None
            mono = (a if p == 1 and s == 0 else base * a) if p else (b if s == 1 else powers[0, s - 1] * b)
            powers[p, s] = mono
            field += c[:, m : m + 1] * mono
    out *= field
    v = (out @ w) * area2
    value = np.bincount(owner, weights=v, minlength=n)
    flops += len(row) * (len(w) * (4 * st.k + 3 * len(basis.exponents(st.degree)) + 14) + 20)
    return Sums(value, hit, pieces, flops)


def moment_sums(st: Stencil, px: np.ndarray, py: np.ndarray, corners: np.ndarray, coef: np.ndarray) -> np.ndarray:
    """The same values without a quadrature rule: the product of kernel pieces and field is expanded into
    monomials about each square's corner, and each piece's monomial moments come from closed sums over its
    edges. For cross-checks; symmetric kernels only."""
    n, half, squares = len(px), (3 * st.k + 1) / 2, 3 * st.k + 1
    zx, zy = (corners[:, 0::2] - px[:, None]) / st.h, (corners[:, 1::2] - py[:, None]) / st.h
    pa, most = piece_array(st.k), st.degree + st.k
    value = np.zeros(n)
    for i in range(squares):
        for j in range(squares):
            x, y, count = clip.clip_box(zx, zy, np.full(n, 3), np.full(n, i - half), np.full(n, j - half), np.full(n, i + 1 - half), np.full(n, j + 1 - half))
            row, tx, ty = clip.fan(x, y, count)
            if not len(row):
                continue
            mom = triangle_moments(tx - (i - half), ty - (j - half), most)
            # the field in coordinates about the square's corner: a polynomial product, mode by mode
            ex, ey = zx[row] - (i - half), zy[row] - (j - half)
            ux, uy, vx, vy = ex[:, 1] - ex[:, 0], ey[:, 1] - ey[:, 0], ex[:, 2] - ex[:, 0], ey[:, 2] - ey[:, 0]
            det = ux * vy - uy * vx
            a = {(1, 0): vy / det, (0, 1): -vx / det, (0, 0): -(ex[:, 0] * vy - ey[:, 0] * vx) / det}
            b = {(1, 0): -uy / det, (0, 1): ux / det, (0, 0): -(ey[:, 0] * ux - ex[:, 0] * uy) / det}
            field: dict[tuple[int, int], np.ndarray] = {}
            for m, (p, s) in enumerate(basis.exponents(st.degree)):
                term = {(0, 0): coef[row, m]}
                for f, times in ((a, p), (b, s)):
                    for _ in range(times):
                        term = _product(term, f)
                for e, c in term.items():
                    field[e] = field.get(e, 0) + c
            whole = _product(field, {(e, 0): np.full(len(row), pa[i, e]) for e in range(st.k + 1)})
            whole = _product(whole, {(0, e): np.full(len(row), pa[j, e]) for e in range(st.k + 1)})
            np.add.at(value, row, sum(c * mom[e] for e, c in whole.items()))
    return value


def _product(f: dict, g: dict) -> dict:
    out: dict = {}
    for (a, b), c in f.items():
        for (d, e), v in g.items():
            out[a + d, b + e] = out.get((a + d, b + e), 0) + c * v
    return out


def triangle_moments(x: np.ndarray, y: np.ndarray, most: int) -> dict[tuple[int, int], np.ndarray]:
    """Integrals of x^p y^q over triangles (rows x 3), p and q up to what a kernel times a field needs, by
    the closed sum over corners of a triangle's barycentric monomials."""
    from math import factorial

    d2 = clip.doubled_area(x, y)
    out = {}
    dx1, dx2, dy1, dy2 = x[:, 1] - x[:, 0], x[:, 2] - x[:, 0], y[:, 1] - y[:, 0], y[:, 2] - y[:, 0]

    def expand(v0, v1, v2, n):
        """Coefficients by (i, j) of (v0 + r v1 + t v2)^n."""
        return {(i, j): factorial(n) / (factorial(i) * factorial(j) * factorial(n - i - j)) * v0 ** (n - i - j) * v1**i * v2**j for i in range(n + 1) for j in range(n + 1 - i)}

    for p in range(most + 1):
        ex = expand(x[:, 0], dx1, dx2, p)
        for q in range(most + 1):
            ey = expand(y[:, 0], dy1, dy2, q)
            out[p, q] = d2 * sum(c * e * basis.monomial_integral(i + k, j + m) for (i, j), c in ex.items() for (k, m), e in ey.items())
    return out
