"""Clipping of convex polygons, in numpy for many rows at once, and as SQL expressions over arrays.

The numpy form keeps polygons of a batch in padded arrays with a count per row. Each half-plane looks at
all vertices together: which stay, which edges cross, and where in the new polygon each kept vertex and
crossing goes (a running count); rows that lie inside as a whole are left alone.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def clip_half_plane(x: np.ndarray, y: np.ndarray, count: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Polygons (rows x vertices, padded; count vertices each) cut to where the affine function with the
    vertex values d is not negative."""
    rows, width = x.shape
    real = np.arange(width)[None] < count[:, None]
    inside = (d >= 0) & real
    out = inside.sum(1)
    touched = np.flatnonzero((out < count) & (count > 0))
    if not len(touched):
        return x, y, count
    xs, ys, ds, ins, rl, n = x[touched], y[touched], d[touched], inside[touched], real[touched], count[touched]
    nxt = np.where(np.arange(width)[None] + 1 < n[:, None], np.arange(1, width + 1)[None], 0)
    nx, ny, nd = (np.take_along_axis(v, nxt, 1) for v in (xs, ys, ds))
    cross = (ins != np.take_along_axis(ins, nxt, 1)) & rl
    with np.errstate(divide="ignore", invalid="ignore"):
        f = np.where(cross, ds / (ds - nd), 0)
    emit = ins.astype(np.int64) + cross
    first = np.cumsum(emit, 1) - emit
    new = int(emit.sum(1).max()) if len(emit) else 0
    wide = max(width, new)
    if wide > width:
        x, y = (np.pad(v, ((0, 0), (0, wide - width))) for v in (x, y))
    else:
        x, y = x.copy(), y.copy()
    r, c = np.nonzero(ins)
    ox, oy = np.zeros((len(touched), wide)), np.zeros((len(touched), wide))
    ox[r, first[r, c]], oy[r, first[r, c]] = xs[r, c], ys[r, c]
    r, c = np.nonzero(cross)
    at = first[r, c] + ins[r, c]
    ox[r, at] = xs[r, c] + f[r, c] * (nx[r, c] - xs[r, c])
    oy[r, at] = ys[r, c] + f[r, c] * (ny[r, c] - ys[r, c])
    x[touched], y[touched] = ox, oy
    count = count.copy()
    count[touched] = emit.sum(1)
    return x, y, count


def clip_box(x: np.ndarray, y: np.ndarray, count: np.ndarray, x0, y0, x1, y1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Polygons cut to one axis-parallel box each: four half-planes that need no cross product."""
    for axis, sign, bound in ((0, 1, x0), (0, -1, x1), (1, 1, y0), (1, -1, y1)):
        v = (x, y)[axis]
        x, y, count = clip_half_plane(x, y, count, sign * (v - np.asarray(bound)[..., None]))
    return x, y, count


def clip_convex(x: np.ndarray, y: np.ndarray, count: np.ndarray, cx: np.ndarray, cy: np.ndarray, c_count: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Polygons cut to one counter-clockwise convex polygon each."""
    for k in range(cx.shape[1]):
        j = np.where(k + 1 < c_count, k + 1, 0)
        ax, ay = cx[:, k], cy[:, k]
        bx, by = cx[np.arange(len(cx)), j], cy[np.arange(len(cy)), j]
        d = (bx - ax)[:, None] * (y - ay[:, None]) - (by - ay)[:, None] * (x - ax[:, None])
        x, y, count = clip_half_plane(x, y, count, np.where((k < c_count)[:, None], d, 0.0))
    return x, y, count


def fan(x: np.ndarray, y: np.ndarray, count: np.ndarray, least: float = 1e-14) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, 3 corners' x, 3 corners' y) of the triangles that fan out from each polygon's first vertex,
    without those of a doubled area below `least`."""
    rows, xs, ys = [], [], []
    for k in range(1, x.shape[1] - 1):
        r = np.flatnonzero(count > k + 1)
        if not len(r):
            break
        rows.append(r)
        xs.append(np.stack([x[r, 0], x[r, k], x[r, k + 1]], 1))
        ys.append(np.stack([y[r, 0], y[r, k], y[r, k + 1]], 1))
    if not rows:
        return np.empty(0, np.int64), np.empty((0, 3)), np.empty((0, 3))
    row, px, py = np.concatenate(rows), np.concatenate(xs), np.concatenate(ys)
    keep = doubled_area(px, py) > least
    return row[keep], px[keep], py[keep]


def doubled_area(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x[:, 1] - x[:, 0]) * (y[:, 2] - y[:, 0]) - (x[:, 2] - x[:, 0]) * (y[:, 1] - y[:, 0])


# ---- as SQL expressions: polygon array<struct<x, y>> in and out ----


def polygon(*corners: tuple[Column, Column]) -> Column:
    return F.array(*[F.struct(F.col(x).alias("x") if isinstance(x, str) else x.alias("x"), F.col(y).alias("y") if isinstance(y, str) else y.alias("y")) for x, y in corners])


def sql_clip_planes(poly: Column, planes: Column) -> Column:
    """poly cut to a x + b y + c >= 0 for each struct (a, b, c) of planes; one fold over the planes, so that
    no pass is written into the next."""

    def cut(p: Column, plane: Column) -> Column:
        side = lambda v: plane["a"] * v["x"] + plane["b"] * v["y"] + plane["c"]

        def step(v: Column, i: Column) -> Column:
            w = F.element_at(p, F.when(i + 1 < F.size(p), i + 2).otherwise(F.lit(1)))
            dv, dw = side(v), side(w)
            f = dv / (dv - dw)
            meet = F.struct((v["x"] + f * (w["x"] - v["x"])).alias("x"), (v["y"] + f * (w["y"] - v["y"])).alias("y"))
            return F.when(dv >= 0, F.when(dw >= 0, F.array(v)).otherwise(F.array(v, meet))).otherwise(F.when(dw >= 0, F.array(meet)).otherwise(F.filter(F.array(v), lambda _: F.lit(False))))

        return F.flatten(F.transform(p, step))

    return F.aggregate(planes, poly, cut)


def box_planes(x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    plane = lambda a, b, c: F.struct(F.lit(float(a)).alias("a"), F.lit(float(b)).alias("b"), c.cast("double").alias("c"))
    return F.array(plane(1, 0, -x0), plane(-1, 0, x1), plane(0, 1, -y0), plane(0, -1, y1))


def sql_clip_box(poly: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    return sql_clip_planes(poly, box_planes(x0, y0, x1, y1))


def sql_clip_convex(poly: Column, clip: Column) -> Column:
    """poly cut to the counter-clockwise convex polygon clip."""

    def plane(v: Column, i: Column) -> Column:
        w = F.element_at(clip, F.when(i + 1 < F.size(clip), i + 2).otherwise(F.lit(1)))
        a, b = v["y"] - w["y"], w["x"] - v["x"]
        return F.struct(a.alias("a"), b.alias("b"), (-(a * v["x"] + b * v["y"])).alias("c"))

    return sql_clip_planes(poly, F.transform(clip, plane))


def sql_area(poly: Column) -> Column:
    """Signed area (the sum over edges of half their cross product)."""

    def term(v: Column, i: Column) -> Column:
        w = F.element_at(poly, F.when(i + 1 < F.size(poly), i + 2).otherwise(F.lit(1)))
        return v["x"] * w["y"] - w["x"] * v["y"]

    return F.when(F.size(poly) < 3, F.lit(0.0)).otherwise(F.aggregate(F.transform(poly, term), F.lit(0.0), lambda s, v: s + v) * 0.5)


def sql_fan(poly: Column) -> Column:
    """Triangles (array of three points) that fan out from the first vertex."""
    return F.when(F.size(poly) < 3, F.array().cast("array<array<struct<x:double,y:double>>>")).otherwise(F.transform(F.sequence(F.lit(2), F.size(poly) - 1), lambda i: F.array(poly[0], F.element_at(poly, i), F.element_at(poly, i + 1))))
