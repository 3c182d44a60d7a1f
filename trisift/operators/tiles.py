"""What a task does with one tile: find the pairs of its elements and grid points, and sum their values.

The same search serves both orders of evaluation. Stored objects are sorted by cell, so that a box of cells
is one run of positions for each of its columns; pairs are made in chunks of bounded size and never leave
the task.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

from ..functions.integrate import Stencil, pair_sums
from ..functions.knots import prepare, prepared_sums

#: Pairs looked at together; bounds a task's memory (some kilobytes a pair at degree 3).
CHUNK = 40_000
#: The same where elements are prepared, which needs less: arrays of a chunk stay in a core's cache.
PREPARED_CHUNK = 16_000


@dataclass
class TileSums:
    """By point of the tile: value, tests, true overlaps, pieces; and counted floating-point operations."""

    value: np.ndarray
    tests: np.ndarray
    hits: np.ndarray
    pieces: np.ndarray
    flops: int = 0


def box_pairs(cells: np.ndarray, boxes: np.ndarray, chunk: int = CHUNK) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(box, stored object) of all stored objects (cells: objects x 2) in boxes (left, right, bottom, top)."""
    if not len(cells) or not len(boxes):
        return
    low = cells[:, 1].min()
    height = int(cells[:, 1].max() - low) + 1
    code = cells[:, 0].astype(np.int64) * height + (cells[:, 1] - low)
    order = np.argsort(code, kind="stable")
    code = code[order]
    columns = boxes[:, 1] - boxes[:, 0] + 1
    box = np.repeat(np.arange(len(boxes)), columns)
    col = np.arange(len(box)) - np.repeat(np.cumsum(columns) - columns, columns) + boxes[box, 0]
    bottom, top = np.clip(boxes[box, 2] - low, 0, height), np.clip(boxes[box, 3] - low, -1, height - 1)
    first = np.searchsorted(code, col * height + bottom)
    n = np.maximum(np.searchsorted(code, col * height + top, "right") - first, 0)
    total = np.cumsum(n)
    i = 0
    while i < len(n):
        j = max(i + 1, int(np.searchsorted(total, (total[i - 1] if i else 0) + chunk, "right")))
        m = n[i:j]
        at = np.repeat(first[i:j], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
        yield np.repeat(box[i:j], m), order[at]
        i = j


def cells_of(x: np.ndarray, y: np.ndarray, c: float) -> np.ndarray:
    return np.stack([np.floor(x / c), np.floor(y / c)], 1).astype(np.int64)


def element_boxes(corners: np.ndarray, w: float, c: float) -> np.ndarray:
    x, y = corners[:, 0::2], corners[:, 1::2]
    return np.stack([np.floor((x.min(1) - w / 2) / c), np.floor((x.max(1) + w / 2) / c), np.floor((y.min(1) - w / 2) / c), np.floor((y.max(1) + w / 2) / c)], 1).astype(np.int64)


def point_boxes(x: np.ndarray, y: np.ndarray, w: float, c: float) -> np.ndarray:
    return np.stack([np.floor((x - w / 2) / c) - 1, np.floor((x + w / 2) / c) + 1, np.floor((y - w / 2) / c) - 1, np.floor((y + w / 2) / c) + 1], 1).astype(np.int64)


def touches(corners: np.ndarray, x: np.ndarray, y: np.ndarray, half: float, exact: bool) -> np.ndarray:
    """For pairs of an element and a point whether the element's box, grown by half a stencil, holds the point
    or, if exact, the stencil's square and the element overlap (separating axes)."""
    cx, cy = corners[:, 0::2], corners[:, 1::2]
    if not exact:
        return (x >= cx.min(1) - half) & (x <= cx.max(1) + half) & (y >= cy.min(1) - half) & (y <= cy.max(1) + half)
    out = (cx.min(1) - x < half) & (cx.max(1) - x > -half) & (cy.min(1) - y < half) & (cy.max(1) - y > -half)
    for a, b in ((0, 1), (1, 2), (2, 0)):
        dx, dy = cx[:, b] - cx[:, a], cy[:, a] - cy[:, b]
        out &= dy * (x - cx[:, a]) + dx * (y - cy[:, a]) + half * (np.abs(dy) + np.abs(dx)) > 0
    return out


def tile_sums(st: Stencil, order: str, corners: np.ndarray, coef: np.ndarray, px: np.ndarray, py: np.ndarray, cell: float, in_order: bool = False) -> TileSums:
    """Sums over a tile in element-major order (elements ask for points) or point-major order (points ask for
    elements). Corners and points are in one frame: copies are already shifted. in_order: points are treated in the
    order given, else in any."""
    n = len(px)
    if st.edges and not st.one_sided and n and len(corners):
        return _prepared_tile(st, order, corners, coef, px, py, cell, in_order)
    out = TileSums(np.zeros(n), np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64))
    if order == "element":
        pairs = box_pairs(cells_of(px, py, cell), element_boxes(corners, st.search, cell))
    else:
        pairs = ((e, p) for p, e in box_pairs(cells_of(corners[:, 0::2].mean(1), corners[:, 1::2].mean(1), cell), point_boxes(px, py, st.search, cell)))
    for e, p in pairs:
        s = pair_sums(st, px[p], py[p], corners[e], coef[e])
        out.value += np.bincount(p, weights=s.value, minlength=n)
        out.tests += np.bincount(p, minlength=n)
        out.hits += np.bincount(p[s.hit], minlength=n)
        out.pieces += np.bincount(p, weights=s.pieces, minlength=n).astype(np.int64)
        out.flops += s.flops
    return out


def _prepared_tile(st: Stencil, order: str, corners: np.ndarray, coef: np.ndarray, px: np.ndarray, py: np.ndarray, cell: float, in_order: bool) -> TileSums:
    """The same with what depends on an element alone worked out once. Elements and points are put in the order of
    their cells, so that pairs that follow one another lie close together in memory."""
    n = len(px)
    at, mid = cells_of(px, py, cell), cells_of(corners[:, 0::2].mean(1), corners[:, 1::2].mean(1), cell)
    by_point, by_element = np.arange(n) if in_order else np.lexsort((at[:, 1], at[:, 0])), np.lexsort((mid[:, 1], mid[:, 0]))
    px, py, corners, coef = px[by_point], py[by_point], corners[by_element], coef[by_element]
    if order == "element":
        pairs = box_pairs(at[by_point], element_boxes(corners, st.search, cell), PREPARED_CHUNK)
    else:
        pairs = ((e, p) for p, e in box_pairs(mid[by_element], point_boxes(px, py, st.search, cell), PREPARED_CHUNK))
    origin = corners[:, :2].min(0)  # keeps coordinates small, and so exact
    prep = prepare(st, corners - np.tile(origin, 3), coef)
    ux, uy = (px - origin[0]) / st.h, (py - origin[1]) / st.h
    value, tests, hits, pieces, flops = np.zeros(n), np.zeros(n, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64), 0
    for e, p in pairs:
        s = prepared_sums(st, prep, e, ux[p], uy[p])
        # a chunk's points are a part of the tile's
        first, most = int(p.min()), int(p.max()) + 1
        q = p - first
        value[first:most] += np.bincount(q, s.value, most - first)
        # three counts in the 53 bits of one sum: a chunk has less than 2^16 pairs unless one box alone has more
        if len(q) < 1 << 16 and s.pieces.max(initial=0) < 1 << 4:
            c = np.bincount(q, 1.0 + s.hit * 65536.0 + s.pieces * 4294967296.0, most - first).astype(np.int64)
            tests[first:most] += c & 65535
            hits[first:most] += c >> 16 & 65535
            pieces[first:most] += c >> 32
        else:
            tests[first:most] += np.bincount(q, minlength=most - first)
            hits[first:most] += np.bincount(q[s.hit], minlength=most - first)
            pieces[first:most] += np.bincount(q, s.pieces, most - first).astype(np.int64)
        flops += s.flops
    back = np.argsort(by_point)
    return TileSums(value[back], tests[back], hits[back], pieces[back], flops)


def filter_local(st: Stencil, order: str, corners: np.ndarray, coef: np.ndarray, px: np.ndarray, py: np.ndarray, s: float, periodic: bool = True, factor: float | None = None) -> TileSums:
    """The single-thread versions: no Spark, one tile with all periodic copies."""
    cell = s * (factor or (0.5 if order == "element" else 1.0))
    shifts = [(i, j) for i in (-1, 0, 1) for j in (-1, 0, 1)] if periodic else [(0, 0)]
    m = st.search / 2 + 3 * s
    if order == "element":
        ids, gx, gy = [], [], []
        for i, j in shifts:
            x, y = px + i, py + j
            k = np.flatnonzero((x >= -m) & (x < 1 + m) & (y >= -m) & (y < 1 + m))
            ids.append(k)
            gx.append(x[k])
            gy.append(y[k])
        k = np.concatenate(ids)
        t = tile_sums(st, order, corners, coef, np.concatenate(gx), np.concatenate(gy), cell)
        fold = lambda v: np.bincount(k, weights=v, minlength=len(px))
        return TileSums(fold(t.value), fold(t.tests).astype(np.int64), fold(t.hits).astype(np.int64), fold(t.pieces).astype(np.int64), t.flops)
    cs, fs = [], []
    for i, j in shifts:
        c = corners + np.array([i, j] * 3)
        x, y = c[:, 0::2].mean(1), c[:, 1::2].mean(1)
        k = np.flatnonzero((x >= -m) & (x < 1 + m) & (y >= -m) & (y < 1 + m))
        cs.append(c[k])
        fs.append(coef[k])
    return tile_sums(st, order, np.concatenate(cs), np.concatenate(fs), px, py, cell)
