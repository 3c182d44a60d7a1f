"""Search through trees built in the task: k-d tree of points, hierarchy of bounding boxes of elements.

The larger structure is dealt into strips of the unit square by an equi-join; each strip's task builds a
tree of its own side and walks it for all queries of the strip together, level by level in numpy.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

STRIPS, LEAF = 8, 16


def split_medians(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """(order, level by level the starts of nodes): points sorted by recursive medians of the wider side."""
    order, bounds, levels = np.arange(len(x)), [(0, len(x))], []
    while True:
        levels.append(np.array([b[0] for b in bounds] + [len(x)]))
        if max((b - a for a, b in bounds), default=0) <= LEAF:
            return order, levels
        new = []
        for a, b in bounds:
            o = order[a:b]
            v = x if np.ptp(x[o]) >= np.ptp(y[o]) else y
            m = (b - a) // 2
            order[a:b] = o[np.argpartition(v[o], m)] if b - a > 1 else o
            new += [(a, a + m), (a + m, b)]
        bounds = [b for b in new if b[1] > b[0]]


def walk(boxes_lo: list[np.ndarray], boxes_hi: list[np.ndarray], levels: list[np.ndarray], lo: np.ndarray, hi: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (query, stored position) whose leaf boxes meet the queries' boxes."""
    q, node = np.arange(len(lo)), np.zeros(len(lo), np.int64)
    for depth in range(len(levels)):
        meets = ((boxes_lo[depth][node] <= hi[q]) & (boxes_hi[depth][node] >= lo[q])).all(1)
        q, node = q[meets], node[meets]
        if depth + 1 < len(levels):
            first = np.searchsorted(levels[depth + 1], levels[depth][node])
            last = np.searchsorted(levels[depth + 1], levels[depth][node + 1])
            n = last - first
            q = np.repeat(q, n)
            node = np.repeat(first, n) + np.arange(len(q)) - np.repeat(np.cumsum(n) - n, n)
    n = levels[-1][node + 1] - levels[-1][node]
    yield np.repeat(q, n), np.repeat(levels[-1][node], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)


def search_tree(points: DataFrame, elements: DataFrame, w: float, index: str) -> DataFrame:
    strip = lambda c: F.floor(c * STRIPS).cast("int")
    p = points.select("pid", (F.col("x") + F.col("shift_x")).alias("px"), (F.col("y") + F.col("shift_y")).alias("py"), "shift_x", "shift_y").withColumn("strip", strip(F.col("px")))
    e = elements.withColumn("strip", F.explode(F.sequence(strip(F.col("x0")), strip(F.col("x1")))))

    def solve(pp: pd.DataFrame, ee: pd.DataFrame) -> pd.DataFrame:
        cols = ["pid", "eid", "shift_x", "shift_y"]
        if not len(pp) or not len(ee):
            return pd.DataFrame({c: [] for c in cols})
        pts, lo, hi = pp[["px", "py"]].to_numpy(), ee[["x0", "y0"]].to_numpy(), ee[["x1", "y1"]].to_numpy()
        if index == "kd":
            order, levels = split_medians(pts[:, 0], pts[:, 1])
            s_lo = s_hi = pts[order]
            q_lo, q_hi = lo, hi
        else:
            order, levels = split_medians((lo + hi)[:, 0], (lo + hi)[:, 1])
            s_lo, s_hi = lo[order], hi[order]
            q_lo = q_hi = pts
        b_lo = [np.minimum.reduceat(s_lo, s[:-1], axis=0) for s in levels]
        b_hi = [np.maximum.reduceat(s_hi, s[:-1], axis=0) for s in levels]
        q, at = next(walk(b_lo, b_hi, levels, q_lo, q_hi))
        i, j = (order[at], q) if index == "kd" else (q, order[at])
        t = ee[["ax", "ay", "bx", "by", "cx", "cy"]].to_numpy()[j]
        x, y = t[:, 0::2] - pts[i, :1], t[:, 1::2] - pts[i, 1:]
        half = w / 2
        ok = (x.min(1) < half) & (x.max(1) > -half) & (y.min(1) < half) & (y.max(1) > -half)
        for a, b in ((0, 1), (1, 2), (2, 0)):
            nx, ny = y[:, a] - y[:, b], x[:, b] - x[:, a]
            ok &= nx * (0.0 - x[:, a]) + ny * (0.0 - y[:, a]) + half * (np.abs(nx) + np.abs(ny)) > 0
        return pd.DataFrame(dict(zip(cols, [pp["pid"].to_numpy()[i[ok]], ee["eid"].to_numpy()[j[ok]], pp["shift_x"].to_numpy()[i[ok]], pp["shift_y"].to_numpy()[i[ok]]], strict=True)))

    return p.groupBy("strip").cogroup(e.groupBy("strip")).applyInPandas(solve, "pid long, eid long, shift_x int, shift_y int")
