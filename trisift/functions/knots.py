"""The contributions of elements to points, with what depends on the element alone worked out once for it.

Across a knot line a kernel changes by a jump times a power of the distance. So the kernel on an element is its
polynomial at the element's middle corners (by x and by y), plus a change beyond each knot line that cuts a tip off.
The polynomial meets the element's moments; a tip's integral is a polynomial in the line's distance from the tip's
corner, the same for all points; only where tips in x and in y meet do edges have to be walked. All is exact, as in
integrate.edge_sums, which treats every edge for every point.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import factorial

import numpy as np

from . import basis
from .integrate import Stencil, Sums, _gauss, _rule, _stencil_field
from .kernel import piece_array


@dataclass
class Prepared:
    """By element, lengths in units of the kernel's scale: the middle corner's place (at), corners relative to it
    (x, y: 3 x n), extents below and above it (low, high: by axis), moments by powers of x and y, the field's coefficients
    in the same coordinates, and the tips' polynomials by axis and end (power of the other axis x degree x n); spans: by
    end of x, the corner's y and how far the whole tip goes up and down from there."""

    at: tuple[np.ndarray, np.ndarray]
    x: np.ndarray
    y: np.ndarray
    low: list[np.ndarray]
    high: list[np.ndarray]
    moments: np.ndarray
    field: dict[tuple[int, int], np.ndarray]
    tips: dict[tuple[int, int], np.ndarray]
    spans: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]


def _times(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Product of polynomials, (degree + 1) x n each."""
    out = np.zeros((len(p) + len(q) - 1, p.shape[1]))
    for i, a in enumerate(p):
        out[i : i + len(q)] += a * q
    return out


def _powers(p: np.ndarray, most: int) -> list[np.ndarray]:
    out = [np.ones((1, p.shape[1]))]
    for _ in range(most):
        out.append(_times(out[-1], p))
    return out


def _tip(st: Stencil, field: dict, z: np.ndarray, w: np.ndarray, order: np.ndarray, swapped: bool) -> tuple[np.ndarray, tuple]:
    """The tip at corner order[2], seen from order[1], the middle one: z the corners along the axis, w across it. By
    m and r the coefficients of the integral of (distance beyond a line)^k w^m times the field over what lies
    beyond the line, s^(k + 2 + r), s the line's distance from the corner over the middle corner's; and its span in w."""
    far, mid, end = (np.take_along_axis(z, o[None], 0)[0] for o in order)
    wfar, wmid, wend = (np.take_along_axis(w, o[None], 0)[0] for o in order)
    reach = end - mid  # signed
    share = reach / (end - far)
    one, two = wmid - wend, share * (wfar - wend)
    along = np.stack([end, -reach])
    nodes, weights = _gauss((st.k + st.degree) // 2 + 1)
    out = np.zeros((st.k + 1, st.k + st.degree + 1, len(end)))
    for g, weight in zip(nodes, weights, strict=True):
        a, b = _powers(along, st.degree), _powers(np.stack([wend, one + (g + 1) / 2 * (two - one)]), st.degree + st.k)
        for (i, j), c in field.items():
            if swapped:
                i, j = j, i
            for m in range(st.k + 1):
                t = _times(a[i], b[j + m])
                out[m, : len(t)] += weight / 2 * c * t
    # twice integrated along the axis, k times more for the power: s^r gives s^(r + k + 2) r' ! k! / (r' + k + 1)!, r' = r + 1
    for r in range(out.shape[1]):
        out[:, r] *= factorial(r + 1) * factorial(st.k) / factorial(r + st.k + 2)
    span = (wend, np.maximum(np.maximum(one, two), 0), np.minimum(np.minimum(one, two), 0))
    return out * np.abs(two - one) * np.abs(reach) ** (st.k + 1), span


def prepare(st: Stencil, corners: np.ndarray, coef: np.ndarray) -> Prepared:
    """corners: elements x 6, counter-clockwise; coef: elements x modes."""
    x, y = np.ascontiguousarray(corners[:, 0::2].T) / st.h, np.ascontiguousarray(corners[:, 1::2].T) / st.h
    by_x, by_y = np.argsort(x, 0, kind="stable"), np.argsort(y, 0, kind="stable")
    at = (np.take_along_axis(x, by_x[1:2], 0)[0], np.take_along_axis(y, by_y[1:2], 0)[0])
    x, y = x - at[0], y - at[1]
    field = {e: np.broadcast_to(c, at[0].shape) for e, c in _stencil_field(st.degree, coef, x.T, y.T).items()}
    r, t, weight = _rule(2 * st.k + st.degree)
    double = (x[1] - x[0]) * (y[2] - y[0]) - (x[2] - x[0]) * (y[1] - y[0])
    moments = np.zeros((st.k + 1, st.k + 1, len(double)))
    for a, b, c in zip(r, t, weight, strict=True):
        xx, yy = x[0] + a * (x[1] - x[0]) + b * (x[2] - x[0]), y[0] + a * (y[1] - y[0]) + b * (y[2] - y[0])
        u = c * double * sum(field[e] * xx ** e[0] * yy ** e[1] for e in basis.exponents(st.degree))
        for i in range(st.k + 1):
            for j in range(st.k + 1):
                moments[i, j] += u * xx**i * yy**j
    tips, spans = {}, {}
    clean = lambda v: np.nan_to_num(v, nan=0.0, posinf=0.0, neginf=0.0)
    with np.errstate(divide="ignore", invalid="ignore"):
        for axis, (z, w, by) in enumerate(((x, y, by_x), (y, x, by_y))):
            for sign, order in ((1, by), (-1, by[::-1])):
                tip, span = _tip(st, field, z, w, order, axis == 1)
                tips[axis, sign] = clean(tip)
                if axis == 0:
                    spans[sign] = tuple(clean(v) for v in span)
    return Prepared(at, x, y, [-x.min(0), -y.min(0)], [x.max(0), y.max(0)], moments, field, tips, spans)


def _jumps(k: int) -> np.ndarray:
    """By knot the change of the kernel's coefficient of degree k, and zeros outside: place j + 1 has knot j."""
    top = np.concatenate([[0.0], piece_array(k)[:, k], [0.0]])
    return np.concatenate([[0.0], np.diff(top), [0.0]])


def _shifted(pieces: np.ndarray, i: np.ndarray, f: np.ndarray) -> list[np.ndarray]:
    """Coefficients of the polynomials of pieces i about the place f right of their left knots."""
    p = [np.take(c, i) for c in pieces]
    for a in range(len(p) - 1):
        for b in range(len(p) - 2, a - 1, -1):
            p[b] = p[b] + f * p[b + 1]
    return p


def prepared_sums(st: Stencil, prep: Prepared, e: np.ndarray, px: np.ndarray, py: np.ndarray) -> Sums:
    """The values of pair_sums for the pairs of elements e and points (in units of the kernel's scale); pieces are
    the element itself, its tips and the places where tips meet. Symmetric kernels only."""
    n, k, half, squares = len(e), st.k, (3 * st.k + 1) / 2, 3 * st.k + 1
    pieces = np.concatenate([np.zeros((1, k + 1)), piece_array(k), np.zeros((1, k + 1))]).T.copy()
    jumps = _jumps(k)
    place, poly, tips, outside = [], [], [], []
    for axis, p in enumerate((px, py)):
        z = np.take(prep.at[axis], e) - p + half  # from the support's lower end
        low, high = np.take(prep.low[axis], e), np.take(prep.high[axis], e)
        i = np.floor(z)
        f = z - i
        outside.append(((z + high <= 0) | (z - low >= squares), (z - low < 0) | (z + high > squares)))
        i = i.astype(np.int32)
        place.append((i, f))
        poly.append(_shifted(pieces, np.clip(i, -1, squares) + 1, f))
        own = []  # (sign, lines beyond the first, the line's distance from the tip's corner)
        for sign, extent, first in ((1, high, high + (f - 1)), (-1, low, low - f)):
            for more in range(int(np.ceil(extent.max(initial=0)))):
                d = first - more if more else first
                cut = d > 0
                knot = i + (1 + more) if sign > 0 else i - more
                cut &= (knot >= 0) & (knot <= squares)
                if cut.any():
                    own.append((sign, more, d, cut, extent))
        tips.append(own)
    (p, q) = poly
    value = np.zeros(n)
    for a in range(k + 1):
        inner = q[0] * np.take(prep.moments[a, 0], e)
        for b in range(1, k + 1):
            inner += q[b] * np.take(prep.moments[a, b], e)
        value += p[a] * inner
    hit = ~(outside[0][0] | outside[1][0])
    parts = hit.astype(np.int64)
    for axis, (own, other) in enumerate(zip(tips, (q, p), strict=True)):
        for sign, more, d, cut, extent in own:
            s = np.flatnonzero(cut)
            es, i = e[s], place[axis][0][s]
            c = np.take(jumps, (i + 2 + more) if sign > 0 else (i + 1 - more))
            if sign < 0 and k % 2 == 0:
                c = -c
            t = d[s] / extent[s]
            total, table = np.zeros(len(s)), prep.tips[axis, sign]
            for m in range(k + 1):
                g = np.take(table[m, m + st.degree], es)
                for r in range(m + st.degree - 1, -1, -1):
                    g *= t
                    g += np.take(table[m, r], es)
                g *= other[m][s]
                total += g
            for _ in range(k + 2):
                total *= t
            value[s] += c * total
            parts[s] += 1
    flops = n * (20 + 2 * (k + 1) ** 2) + int(parts.sum()) * (k + 1) * (4 * st.degree + 4 * k)
    met = []
    for sx, mx, d, cut_x, extent in tips[0]:
        for sy, my, _, cut_y, _ in tips[1]:
            s = np.flatnonzero(cut_x & cut_y)
            f = place[1][1][s]
            start, up, down = prep.spans[sx]
            # the tip in x ends before the line in y, mostly
            end = np.take(start, e[s]) + d[s] / extent[s] * np.take(up if sy > 0 else down, e[s])
            s = s[end + f > 1 + my if sy > 0 else end + f < -my]
            # where the lines are, from the middle corners, and the product of their jumps
            at, jump = [], 1.0
            for (i, f), sign, more in zip(place, (sx, sy), (mx, my), strict=True):
                at.append(1 + more - f[s] if sign > 0 else -more - f[s])
                jump = jump * np.take(jumps, i[s] + (2 + more) if sign > 0 else i[s] + (1 - more))
            met.append((s, *at, np.full(len(s), float(sx)), np.full(len(s), float(sy)), -jump if sx * sy < 0 and k % 2 else jump))
    if met:
        flops += _corners(st, prep, e, *(np.concatenate(v) for v in zip(*met, strict=True)), value, parts)
    # boxes meet; only a corner of the support may still be beyond an edge
    s = np.flatnonzero(hit & outside[0][1] & outside[1][1])
    if len(s):
        zx, zy = np.take(prep.x, e[s], 1) + (np.take(prep.at[0], e[s]) - px[s]), np.take(prep.y, e[s], 1) + (np.take(prep.at[1], e[s]) - py[s])
        meets = np.ones(len(s), bool)
        for a, b in ((0, 1), (1, 2), (2, 0)):
            dx, dy = zx[b] - zx[a], zy[b] - zy[a]
            meets &= dy * zx[a] - dx * zy[a] + half * (np.abs(dx) + np.abs(dy)) > 0
        hit[s[~meets]] = False
    parts[~hit] = 0
    return Sums(value, hit, parts, flops)


def _corners(st: Stencil, prep: Prepared, e: np.ndarray, s: np.ndarray, qx: np.ndarray, qy: np.ndarray, sx: np.ndarray, sy: np.ndarray, jump: np.ndarray, value: np.ndarray, parts: np.ndarray) -> int:
    """Adds to the pairs s what lies beyond lines at qx and qy, on the sides sx and sy: the integral over the edges' parts
    there, against dy, of the primitive in x that is zero on the line."""
    k, own = st.k, e[s]
    x, y = sx * (np.take(prep.x, own, 1) - qx), sy * (np.take(prep.y, own, 1) - qy)
    # edges' parts beyond both lines: 3 x pairs; an edge along a line lies either wholly beyond it or nowhere
    ends, lo, hi = [], np.zeros(x.shape), np.ones(x.shape)
    for z in (x, y):
        d = z[[1, 2, 0]] - z
        ends += [z, d]
        d = np.where(d == 0, 1e-300, d)
        with np.errstate(over="ignore"):
            t = -z / d
        up = d > 0
        np.maximum(lo, np.where(up, t, 0.0), out=lo)
        np.minimum(hi, np.where(up, 1.0, t), out=hi)
    go = np.flatnonzero(hi > lo)
    x0, dx, y0, dy, lo, hi = (v.ravel()[go] for v in (*ends, lo, hi))
    pair = go - len(s) * ((go >= len(s)).astype(np.int64) + (go >= 2 * len(s)))
    field = {d: np.take(c, own) for d, c in prep.field.items()}
    for j in range(st.degree + 1):  # about the point where the lines meet, first in x, then in y
        for first in range(st.degree - j):
            for i in range(st.degree - j - 1, first - 1, -1):
                field[i, j] = field[i, j] + qx * field[i + 1, j]
    for i in range(st.degree + 1):
        for first in range(st.degree - i):
            for j in range(st.degree - i - 1, first - 1, -1):
                field[i, j] = field[i, j] + qy * field[i, j + 1]
    for i, j in field:
        side = (sx if i % 2 else 1.0) * (sy if j % 2 else 1.0) * jump
        field[i, j] = (field[i, j] * (side / (i + k + 1)))[pair]
    mid, wide, total = (lo + hi) / 2, (hi - lo) / 2, np.zeros(len(pair))
    nodes, weights = _gauss(k + (st.degree + 1) // 2 + 1)
    for node, weight in zip(nodes, weights, strict=True):
        t = mid + node * wide
        xx, yy = x0 + t * dx, y0 + t * dy
        for i in range(st.degree, -1, -1):
            u = field[i, st.degree - i]
            for j in range(st.degree - i - 1, -1, -1):
                u = u * yy + field[i, j]
            v = v * xx + u if i < st.degree else u
        v = weight * xx * v
        both = xx * yy
        for _ in range(k):
            v *= both
        total += v
    total *= wide * dy
    sums = np.bincount(pair, total, len(s))
    np.add.at(value, s, sums)  # a pair may have several such places
    np.add.at(parts, s, 1)
    return len(pair) * (30 + len(nodes) * (8 + 2 * k + 4 * st.degree))
