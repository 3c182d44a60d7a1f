"""Counts over pairs of grid points and elements without the pairs: the domain is cut into squares, and a task
has one square's elements with the copies that reach into it.

Only elements are shuffled, as lattice integers, once for each square that they are near (1.3 times on large
meshes); a task makes the grid points itself, by the same operations in the same order as `grid_points`, so that
numbers agree to the last bit. Tests are sums over boxes of cells by local prefix sums. True overlaps are points
in the element's grown box, counted by ranks, without the few behind one of its edges at a corner of that box.
"""

from __future__ import annotations

from collections.abc import Callable
from math import ceil

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import basis
from ..sources.mesh import CORNERS, STEP, Mesh
from .tiles import box_pairs, cells_of, element_boxes, touches

#: Lattice steps to a side of a square, about.
SIDE = 120


def node_points(corners: np.ndarray, ex: np.ndarray, ey: np.ndarray, degree: int, periodic: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Grid points of elements shifted by whole periods: x, y, wrapped if periodic, and the periods that move them to
    where they appear."""
    ax, ay, bx, by, cx, cy = (c[:, None] for c in corners.T)
    r, t, _ = np.array(basis.grid_rule(degree), float).T
    x, y = (ax + r * (bx - ax) + t * (cx - ax)).ravel(), (ay + r * (by - ay) + t * (cy - ay)).ravel()
    kx, ky = np.repeat(ex, len(r)), np.repeat(ey, len(r))
    if periodic:
        fx, fy = np.floor(x), np.floor(y)
        x, y, kx, ky = x - fx, y - fy, kx + fx.astype(np.int64), ky + fy.astype(np.int64)
    return x, y, kx, ky


class Square:
    """Elements of a square and copies near it, shifted by whole periods (ex, ey): corners as they are in the mesh,
    centroids, and which elements the square owns (copies shifted are never its own)."""

    def __init__(self, pdf: pd.DataFrame, n: int, periodic: bool, squares: int, tile: int):
        g = pdf[list(CORNERS)].to_numpy().astype(np.int64)
        self.corners = g / float(n * STEP)
        self.ints, self.eid = g, pdf["eid"].to_numpy()
        self.ex, self.ey = pdf["ex"].to_numpy().astype(np.int64), pdf["ey"].to_numpy().astype(np.int64)
        self.periodic, self.squares, self.tile = periodic, squares, tile
        x, y = self.corners[:, 0::2], self.corners[:, 1::2]
        self.mx, self.my = (x[:, 0] + x[:, 1] + x[:, 2]) / 3, (y[:, 0] + y[:, 1] + y[:, 2]) / 3
        self.own = (self.ex == 0) & (self.ey == 0) & self._inside(self.mx, self.my)

    def _inside(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        at = lambda v: np.clip(np.floor(v * self.squares), 0, self.squares - 1).astype(np.int64)
        return at(x) * self.squares + at(y) == self.tile

    def points(self, degree: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Grid points of all elements here: wrapped x, y, the periods kx, ky that move them to where they appear,
        and which of them the square owns."""
        x, y, kx, ky = node_points(self.corners, self.ex, self.ey, degree, self.periodic)
        return x, y, kx, ky, (kx == 0) & (ky == 0) & self._inside(x, y)


def dealt(mesh: Mesh, margin: float) -> tuple[DataFrame, int]:
    """(elements with their copies: tile, eid, corners as lattice integers, ex, ey; squares to a side): a square gets
    the elements whose centroids lie in it or within the margin."""
    periodic, m = mesh.periodic, max(1, ceil(mesh.n / SIDE))
    middle = lambda c: (F.col(f"a{c}") + F.col(f"b{c}") + F.col(f"c{c}")) / 3
    span = lambda c: F.sequence(*[F.floor((middle(c) + sign * margin) * m).cast("int") for sign in (-1, 1)])
    e = mesh.elements.select("eid", *[F.col(c).cast("int").alias(c) for c in CORNERS], F.explode(span("x")).alias("tx"), span("y").alias("ys"))
    e = e.select("eid", *CORNERS, "tx", F.explode("ys").alias("ty"))
    if not periodic:
        e = e.where(F.col("tx").between(0, m - 1) & F.col("ty").between(0, m - 1))
    off = lambda t: (-F.floor(F.col(t) / m)).cast("int")
    return e.select((F.pmod("tx", F.lit(m)) * m + F.pmod("ty", F.lit(m))).alias("tile"), "eid", *CORNERS, off("tx").alias("ex"), off("ty").alias("ey")), m


def by_square(mesh: Mesh, margin: float, run: Callable[[Square], pd.DataFrame], schema: str) -> DataFrame:
    """run's rows for every square."""
    (e, m), n, periodic = dealt(mesh, margin), mesh.n, mesh.periodic

    def task(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        return run(Square(pdf, n, periodic, m, int(key[0])))

    return e.groupBy("tile").applyInPandas(task, schema)


def overlapping(mesh: Mesh, points: DataFrame, w: float) -> DataFrame:
    """(pid, elements): how many elements' insides the box of width w around each point (pid, x, y in the unit
    square) meets. Points are shuffled once, elements once for each square that they are near; pairs stay in a
    task, in chunks."""
    (e, m), n, periodic = dealt(mesh, w / 2 + 3 * mesh.s), mesh.n, mesh.periodic
    at = lambda c: F.least(F.greatest(F.floor(F.col(c) * m), F.lit(0)), F.lit(m - 1)).cast("int")
    p = points.select((at("x") * m + at("y")).alias("tile"), "pid", "x", "y")

    def task(key: tuple, ee: pd.DataFrame, pp: pd.DataFrame) -> pd.DataFrame:
        x, y, out = pp["x"].to_numpy(), pp["y"].to_numpy(), np.zeros(len(pp), np.int64)
        if len(ee) and len(pp):
            q = Square(ee, n, periodic, m, int(key[0]))
            c, size = q.corners.copy(), w / 8
            c[:, 0::2] += q.ex[:, None]
            c[:, 1::2] += q.ey[:, None]
            for k, i in box_pairs(cells_of(x, y, size), element_boxes(c, w + size / 16, size)):
                out += np.bincount(i[touches(q.corners[k], x[i] - q.ex[k], y[i] - q.ey[k], w / 2, True)], minlength=len(out))
        out_of = out > 0
        return pd.DataFrame({"pid": pp["pid"].to_numpy()[out_of], "elements": out[out_of]})

    return e.groupBy("tile").cogroup(p.groupBy("tile")).applyInPandas(task, "pid long, elements long").groupBy("pid").agg(F.sum("elements").alias("elements"))


def floors(v: np.ndarray, c: float) -> np.ndarray:
    return np.floor(v / c).astype(np.int64)


def boxed(cells: tuple[np.ndarray, np.ndarray], boxes: tuple[np.ndarray, ...]) -> int:
    """How many (stored object, box) there are with the object's cell in the box (left, right, bottom, top)."""
    x, y = cells
    if not len(x) or not len(boxes[0]):
        return 0
    x0, y0 = x.min(), y.min()
    wide, high = int(x.max() - x0) + 1, int(y.max() - y0) + 1
    sums = np.zeros((wide + 1, high + 1), np.int64)
    sums[1:, 1:] = np.bincount((x - x0) * high + (y - y0), minlength=wide * high).reshape(wide, high).cumsum(0).cumsum(1)
    l, r = np.clip(boxes[0] - x0, 0, wide), np.clip(boxes[1] - x0 + 1, 0, wide)  # noqa: E741
    b, t = np.clip(boxes[2] - y0, 0, high), np.clip(boxes[3] - y0 + 1, 0, high)
    r, t = np.maximum(l, r), np.maximum(b, t)
    return int((sums[r, t] - sums[l, t] - sums[r, b] + sums[l, b]).sum())


def point_tests(q: Square, degree: int, w: float, cell: float) -> tuple[int, int]:
    """Point-major tests of the square's points, and those of them in the stencils' own cells (without the ring)."""
    x, y, _, _, own = q.points(degree)
    x, y = x[own], y[own]
    stored = floors(q.mx + q.ex, cell), floors(q.my + q.ey, cell)
    inner = tuple(floors(v + s * w / 2, cell) for v in (x, y) for s in (-1, 1))
    return boxed(stored, tuple(b + s for b, s in zip(inner, (-1, 1, -1, 1), strict=True))), boxed(stored, inner)


def element_tests(q: Square, degree: int, w: float, cell: float) -> int:
    """Element-major tests of the square's elements."""
    x, y, kx, ky, _ = q.points(degree)
    c = q.corners[q.own]
    cx, cy = c[:, 0::2], c[:, 1::2]
    box = tuple(floors(v + s * w / 2, cell) for v, s in ((cx.min(1), -1), (cx.max(1), 1), (cy.min(1), -1), (cy.max(1), 1)))
    return boxed((floors(x + kx, cell), floors(y + ky, cell)), box)


class Ranks:
    """Points by their ranks in either direction: counts in boxes of ranks, level by level of the bits of a
    point's rank in y."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.n, by_x, by_y = len(x), np.argsort(x, kind="stable"), np.argsort(y, kind="stable")
        self.x, self.y = x[by_x], y[by_y]
        self.rx, self.ry = np.empty(self.n, np.int64), np.empty(self.n, np.int64)
        self.rx[by_x], self.ry[by_y] = np.arange(self.n), np.arange(self.n)
        v, self.levels = self.ry[by_x], []
        for bit in reversed(range(max(1, int(self.n).bit_length()))):
            one = (v >> bit) & 1
            zeros = np.concatenate([[0], np.cumsum(1 - one)])
            self.levels.append((bit, zeros))
            v = np.concatenate([v[one == 0], v[one == 1]])

    def below(self, l: np.ndarray, r: np.ndarray, top: np.ndarray) -> np.ndarray:  # noqa: E741
        """Points with l <= rank in x < r and rank in y < top (at most n)."""
        out = np.zeros(len(l), np.int64)
        for bit, zeros in self.levels:
            zl, zr, one = zeros[l], zeros[r], ((top >> bit) & 1).astype(bool)
            out += np.where(one, zr - zl, 0)
            l, r = np.where(one, zeros[-1] + l - zl, zl), np.where(one, zeros[-1] + r - zr, zr)  # noqa: E741
        return out

    def count(self, l, r, b, t) -> np.ndarray:  # noqa: E741
        r, t = np.maximum(l, r), np.maximum(b, t)
        return self.below(l, r, t) - self.below(l, r, b)


def _first(holds: Callable[[np.ndarray], np.ndarray], guess: np.ndarray, n: int) -> np.ndarray:
    """The first rank where a condition that stays true once true holds, by steps from a guess."""
    at = guess.copy()
    while True:
        back = (at > 0) & holds(np.clip(at - 1, 0, n - 1))
        if not back.any():
            break
        at[back] -= 1
    while True:
        on = (at < n) & ~holds(np.clip(at, 0, n - 1))
        if not on.any():
            return at
        at[on] += 1


def true_hits(q: Square, x: np.ndarray, y: np.ndarray, w: float, cell: float | None = None) -> tuple[int, int]:
    """(pairs of a point and an element here whose stencil's box meets the element's inside, as `overlap` tells;
    those whose element's cell is one of the stencil's own): points (x, y) are where they are, elements shifted."""
    if not len(x) or not len(q.eid):
        return 0, 0
    p, half, n = Ranks(x, y), w / 2, len(x)
    ends = []
    for v, e, c in ((p.x, q.ex, q.corners[:, 0::2]), (p.y, q.ey, q.corners[:, 1::2])):
        lo, hi = c.min(1), c.max(1)
        first = _first(lambda i, v=v, e=e, lo=lo: lo - (v[i] - e) < half, np.searchsorted(v, lo - half + e), n)
        last = _first(lambda i, v=v, e=e, hi=hi: ~(hi - (v[i] - e) > -half), np.searchsorted(v, hi + half + e), n)
        ends.append((first, np.maximum(first, last)))
    (l, r), (b, t) = ends
    hits = int(p.count(l, r, b, t).sum())
    inner, cells = 0, None
    if cell is not None:
        cells = []
        for v, m in ((p.x, floors(q.mx + q.ex, cell)), (p.y, floors(q.my + q.ey, cell))):
            cells += [np.searchsorted(floors(v + half, cell), m, "left"), np.searchsorted(floors(v - half, cell), m, "right")]
        inner = int(p.count(np.maximum(l, cells[0]), np.minimum(r, cells[1]), np.maximum(b, cells[2]), np.minimum(t, cells[3])).sum())
    # behind an edge are only points that the box's corner in the direction of its outward normal is near
    size = max(float(np.ptp(q.corners[:, 0::2], axis=1).max()), float(np.ptp(q.corners[:, 1::2], axis=1).max())) / 4 or 1.0
    stored = cells_of(x, y, size)
    normals = [(q.corners[:, 2 * i + 1] - q.corners[:, 2 * j + 1], q.corners[:, 2 * j] - q.corners[:, 2 * i]) for i, j in ((0, 1), (1, 2), (2, 0))]
    x0, x1, y0, y1 = (f(q.corners[:, k::2], 1) for k in (0, 1) for f in (np.min, np.max))
    for sx in (-1, 1):
        for sy in (-1, 1):
            here = [((nx <= 0) == (sx > 0)) & ((ny <= 0) == (sy > 0)) for nx, ny in normals]
            k = np.flatnonzero(here[0] | here[1] | here[2])
            mx, my, slack = sx * half + q.ex[k], sy * half + q.ey[k], size / 64
            boxes = np.stack([floors(v, size) for v in (x0[k] + mx - slack, x1[k] + mx + slack, y0[k] + my - slack, y1[k] + my + slack)], 1)
            for e, i in box_pairs(stored, boxes):
                e = k[e]
                within = (p.rx[i] >= l[e]) & (p.rx[i] < r[e]) & (p.ry[i] >= b[e]) & (p.ry[i] < t[e])
                e, i = e[within], i[within]
                px, py, gone = x[i] - q.ex[e], y[i] - q.ey[e], np.zeros(len(e), bool)
                for a, ((nx, ny), own) in enumerate(zip(normals, here, strict=True)):
                    dx, dy, ux, uy = q.corners[e, 2 * a] - px, q.corners[e, 2 * a + 1] - py, nx[e], ny[e]
                    gone |= own[e] & ~(ux * (0.0 - dx) + uy * (0.0 - dy) + half * (np.abs(ux) + np.abs(uy)) > 0)
                hits -= int(gone.sum())
                if cells is not None:
                    e, i = e[gone], i[gone]
                    inner -= int(((p.rx[i] >= cells[0][e]) & (p.rx[i] < cells[1][e]) & (p.ry[i] >= cells[2][e]) & (p.ry[i] < cells[3][e])).sum())
    return hits, inner


def around(i: np.ndarray, j: np.ndarray, at: tuple[np.ndarray, np.ndarray], reach: int) -> np.ndarray:
    """Whether any of the cells (i, j) lies within reach cells, in both directions, of each of the cells at."""
    x0, y0 = i.min(), j.min()
    wide, high = int(i.max() - x0) + 1, int(j.max() - y0) + 1
    sums = np.zeros((wide + 1, high + 1), np.int64)
    sums[1:, 1:] = np.bincount((i - x0) * high + (j - y0), minlength=wide * high).reshape(wide, high).cumsum(0).cumsum(1)
    l, r = np.clip(at[0] - reach - x0, 0, wide), np.clip(at[0] + reach + 1 - x0, 0, wide)  # noqa: E741
    b, t = np.clip(at[1] - reach - y0, 0, high), np.clip(at[1] + reach + 1 - y0, 0, high)
    return sums[r, t] - sums[l, t] - sums[r, b] + sums[l, b] > 0


def held(q: Square, x: np.ndarray, y: np.ndarray, members: np.ndarray, w: float, s: float) -> np.ndarray:
    """For points where they are whether the box, grown by half a stencil on all sides, of any of the members (rows of
    the square) holds them. Near a centroid they are held, far from all they are not, which cells of a quarter of the
    longest edge tell; between, at the rim of the members, boxes are compared."""
    half, c = w / 2, s / 4
    inner, outer = int(np.floor(half / c - 0.5)) - 1, int(np.floor((half + s) / c + 0.5)) + 1
    i, j = floors(q.mx[members] + q.ex[members], c), floors(q.my[members] + q.ey[members], c)
    at = floors(x, c), floors(y, c)
    out = around(i, j, at, inner) if inner >= 0 else np.zeros(len(x), bool)
    open_ = np.flatnonzero(~out & around(i, j, at, outer))
    if len(open_):
        k = members[around(at[0][open_], at[1][open_], (i, j), outer)]
        corners, px, py = q.corners[k].copy(), x[open_], y[open_]
        corners[:, 0::2] += q.ex[k, None]
        corners[:, 1::2] += q.ey[k, None]
        size = s / 2
        for e, p in box_pairs(cells_of(px, py, size), element_boxes(corners, w + size / 16, size)):
            e = k[e]
            out[open_[p[touches(q.corners[e], px[p] - q.ex[e], py[p] - q.ey[e], half, False)]]] = True
    return out


def partials_of(q: Square, patch: np.ndarray, coarse: tuple[int, ...], x: np.ndarray, y: np.ndarray, w: float, s: float) -> dict[int, list[int]]:
    """By coarse: how many of the points lie in no, one, two .. patches' footprints, for the elements here and their
    patches, taken together by as many as coarse says."""
    order = np.argsort(patch, kind="stable")
    names, first = np.unique(patch[order], return_index=True)
    partials, group, inside = ({c: z() for c in coarse} for z in (lambda: np.zeros(len(x), np.int64), lambda: -1, lambda: np.zeros(len(x), bool)))
    for name, members in zip(names.tolist(), np.split(order, first[1:]), strict=True):
        h = held(q, x, y, members, w, s)
        for c in coarse:
            if name // c != group[c]:
                partials[c] += inside[c]
                group[c], inside[c] = name // c, np.zeros(len(x), bool)
            inside[c] |= h
    return {c: np.bincount(partials[c] + inside[c]).tolist() for c in coarse}


def footprints(mesh: Mesh, patch_of: Callable[..., np.ndarray], coarse: tuple[int, ...], degree: int, w: float) -> DataFrame:
    """(coarse, partials, points): how many grid points lie in so many patches' footprints (the boxes of a patch's
    elements, grown by half a stencil), for patches taken together by as many as coarse says. patch_of: patches by the sums
    of corners and the element's id."""
    s = mesh.s

    def run(q: Square) -> pd.DataFrame:
        x, y, _, _, own = q.points(degree)
        x, y = x[own], y[own]
        patch = patch_of(q.ints[:, 0::2].sum(1), q.ints[:, 1::2].sum(1), q.eid)
        rows = [(c, k, v) for c, m in partials_of(q, patch, coarse, x, y, w, s).items() for k, v in enumerate(m) if v and k]
        return pd.DataFrame(rows, columns=["coarse", "partials", "points"])

    rows = by_square(mesh, w / 2 + 2 * s, run, "coarse int, partials long, points long")
    return rows.groupBy("coarse", "partials").agg(F.sum("points").alias("points"))
