"""Spatial search by uniform hash grids.

Point-major search stores element centroids in cells no smaller than the longest edge and widens a point's
box of cells by a ring; element-major search stores grid points in cells of any size and needs no ring. On
the torus the stored side gets copies shifted by whole periods within reach of the border, keyed by the
unwrapped cell: exact for any cell size, where wrapping cell numbers would not be.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.mesh import FLAT, Mesh
from .stats import with_bbox

BOUNDS = ("left", "right", "bottom", "top")


def ghosts(stored: DataFrame, x: str, y: str, margin: float, periodic: bool = True) -> DataFrame:
    """Adds shift_x, shift_y: a row for each copy inside [-margin, 1 + margin)^2."""
    shifts = [-1, 0, 1] if periodic else [0]
    image = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in shifts for j in shifts])
    g = stored.withColumn("_g", F.explode(image)).withColumns({"shift_x": F.col("_g.i"), "shift_y": F.col("_g.j")}).drop("_g")
    inside = lambda c, s: (F.col(c) + F.col(s) >= -margin) & (F.col(c) + F.col(s) < 1 + margin)
    return g.where(inside(x, "shift_x") & inside(y, "shift_y"))


def cell(x: Column, c: float) -> Column:
    return F.floor(x / F.lit(c)).cast("int")


def grid_of_elements(mesh: Mesh, w: float, cp: float | None = None) -> DataFrame:
    """Elements by the cell of their centroid, with copies; cells of at least the longest edge."""
    cp = cp or mesh.s
    if cp < mesh.s:
        raise ValueError("cells smaller than the longest edge would miss elements")
    g = ghosts(with_bbox(mesh.elements), "mx", "my", w / 2 + 3 * cp, mesh.periodic)
    return g.withColumns({"cell_x": cell(F.col("mx") + F.col("shift_x"), cp), "cell_y": cell(F.col("my") + F.col("shift_y"), cp)})


def grid_of_points(points: DataFrame, s: float, w: float, ce: float | None = None, periodic: bool = True) -> DataFrame:
    """Grid points by cell, with copies."""
    ce = ce or s / 2
    g = ghosts(points, "x", "y", w / 2 + 3 * max(s, ce), periodic)
    return g.withColumns({"cell_x": cell(F.col("x") + F.col("shift_x"), ce), "cell_y": cell(F.col("y") + F.col("shift_y"), ce)})


def point_bounds(points: DataFrame, w: float, cp: float) -> DataFrame:
    """Adds a point's box of cells: those of its stencil and a ring around them."""
    b = lambda c, sign: cell(F.col(c) + F.lit(sign * w / 2), cp) + sign
    return points.withColumns({"left": b("x", -1), "right": b("x", 1), "bottom": b("y", -1), "top": b("y", 1)})


def element_bounds(elements: DataFrame, w: float, ce: float) -> DataFrame:
    """Adds an element's box of cells: its bounding box and half a stencil on each side."""
    e = elements if "x0" in elements.columns else with_bbox(elements)
    b = lambda c, sign: cell(F.col(c) + F.lit(sign * w / 2), ce)
    return e.withColumns({"left": b("x0", -1), "right": b("x1", 1), "bottom": b("y0", -1), "top": b("y1", 1)})


def in_cells(boxes: DataFrame) -> DataFrame:
    """A row for each cell of each box."""
    return boxes.withColumn("cell_x", F.explode(F.sequence("left", "right"))).withColumn("cell_y", F.explode(F.sequence("bottom", "top"))).drop(*BOUNDS)


def candidates_by_point(points: DataFrame, mesh: Mesh, w: float, cp: float | None = None) -> DataFrame:
    """(pid, x, y, eid, shift_x, shift_y, ax .. cy) of all tests of the point-major search."""
    cp = cp or mesh.s
    stored = grid_of_elements(mesh, w, cp).select("cell_x", "cell_y", "eid", "shift_x", "shift_y", *FLAT)
    asked = in_cells(point_bounds(points.select("pid", "x", "y"), w, cp))
    return asked.join(stored, ["cell_x", "cell_y"]).drop("cell_x", "cell_y")


def candidates_by_element(points: DataFrame, mesh: Mesh, w: float, ce: float | None = None) -> DataFrame:
    """(eid, ax .. cy, pid, x, y, shift_x, shift_y) of all tests of the element-major search; the shift moves
    the point to the element."""
    ce = ce or mesh.s / 2
    stored = grid_of_points(points.select("pid", "x", "y"), mesh.s, w, ce, mesh.periodic)
    asked = in_cells(element_bounds(mesh.elements, w, ce).select("eid", *FLAT, *BOUNDS))
    return asked.join(stored, ["cell_x", "cell_y"]).drop("cell_x", "cell_y")


def candidates_of_few(points: DataFrame, mesh: Mesh, w: float, ce: float | None = None) -> DataFrame:
    """The same tests for a few points, whose copies are broadcast: an element's box of cells is compared with
    a point's cell, so no element gets a row for each of its cells and none is shuffled."""
    ce = ce or mesh.s / 2
    stored = F.broadcast(grid_of_points(points.select("pid", "x", "y"), mesh.s, w, ce, mesh.periodic))
    boxes = element_bounds(mesh.elements, w, ce).select("eid", *FLAT, *BOUNDS)
    return boxes.join(stored, F.col("cell_x").between(F.col("left"), F.col("right")) & F.col("cell_y").between(F.col("bottom"), F.col("top"))).drop("cell_x", "cell_y", *BOUNDS)


def candidates_brute(points: DataFrame, mesh: Mesh, w: float) -> DataFrame:
    """All points with all elements and images in reach, for checks on small meshes."""
    p = ghosts(points.select("pid", "x", "y"), "x", "y", w / 2 + 3 * mesh.s, mesh.periodic)
    return mesh.elements.select("eid", *FLAT).crossJoin(p)


def overlap(w: float, px: Column, py: Column) -> Column:
    """Whether the stencil's box at (px, py) meets the inside of the triangle: no axis of the box or normal
    of the triangle separates them."""
    half = F.lit(w / 2)
    x = {v: F.col(f"{v}x") - px for v in "abc"}
    y = {v: F.col(f"{v}y") - py for v in "abc"}
    meets = (F.least(*x.values()) < half) & (F.greatest(*x.values()) > -half) & (F.least(*y.values()) < half) & (F.greatest(*y.values()) > -half)
    for a, b in (("a", "b"), ("b", "c"), ("c", "a")):
        nx, ny = y[a] - y[b], x[b] - x[a]  # inward normal of a counter-clockwise edge
        # the box's farthest corner along it must lie inside
        meets = meets & (nx * (F.lit(0.0) - x[a]) + ny * (F.lit(0.0) - y[a]) + half * (F.abs(nx) + F.abs(ny)) > 0)
    return meets


def hits(candidates: DataFrame, w: float, by: str = "element") -> DataFrame:
    """The true positives among candidates: (pid, eid, shift_x, shift_y) with the shift of the point."""
    sign = 1 if by == "element" else -1
    px, py = F.col("x") + sign * F.col("shift_x"), F.col("y") + sign * F.col("shift_y")
    return candidates.where(overlap(w, px, py)).select("pid", "eid", (sign * F.col("shift_x")).alias("shift_x"), (sign * F.col("shift_y")).alias("shift_y"))


def cell_histogram(stored: DataFrame) -> DataFrame:
    return stored.groupBy("cell_x", "cell_y").agg(F.count("*").alias("k"))


def prefix_sums(histogram: DataFrame, lo: int, hi: int) -> DataFrame:
    """(cell_x, cell_y, total) of the dense square of cells lo..hi: total counts all cells not beyond in
    either direction. Two running sums, each within a row or column."""
    spark, m = histogram.sparkSession, hi - lo + 1
    dense = spark.range(m * m).select((F.floor(F.col("id") / m) + lo).cast("int").alias("cell_x"), (F.pmod(F.col("id"), F.lit(m)) + lo).cast("int").alias("cell_y"))
    d = dense.join(histogram, ["cell_x", "cell_y"], "left").withColumn("k", F.coalesce("k", F.lit(0).cast("long")))
    d = d.withColumn("row", F.sum("k").over(Window.partitionBy("cell_x").orderBy("cell_y").rowsBetween(Window.unboundedPreceding, 0)))
    return d.select("cell_x", "cell_y", F.sum("row").over(Window.partitionBy("cell_y").orderBy("cell_x").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


def count_boxes(boxes: DataFrame, histogram: DataFrame, lo: int, hi: int) -> DataFrame:
    """Adds to each box `tests`, how many stored objects its cells hold, by four look-ups in the prefix
    sums: no pair is ever made. A box's four corners are looked up by one join of exploded corners that is
    summed again by box."""
    sums = prefix_sums(histogram, lo, hi)
    r, l, t, b = (F.greatest(F.least(F.col(c), F.lit(hi)), F.lit(lo - 1)) for c in ("right", "left", "top", "bottom"))  # noqa: E741
    corner = lambda x, y, sign: F.struct(x.cast("int").alias("cell_x"), y.cast("int").alias("cell_y"), F.lit(sign).alias("sign"))
    c = boxes.select("id", F.explode(F.array(corner(r, t, 1), corner(l - 1, t, -1), corner(r, b - 1, -1), corner(l - 1, b - 1, 1))).alias("c")).select("id", "c.*")
    return c.join(sums, ["cell_x", "cell_y"]).groupBy("id").agg(F.sum(F.col("sign") * F.col("total")).alias("tests"))


def _search(mesh: Mesh, points: DataFrame, w: float, side: str, factor: float | None) -> tuple[DataFrame, DataFrame, int, int]:
    """Boxes of cells, by id, the cells of the stored objects, and the range of cells."""
    if side == "point":
        c = mesh.s * (factor or 1.0)
        stored, reach = grid_of_elements(mesh, w, c).select("cell_x", "cell_y"), w / 2 + 3 * c
        boxes = point_bounds(points, w, c).withColumnRenamed("pid", "id")
    else:
        c = mesh.s * (factor or 0.5)
        stored, reach = grid_of_points(points.select("x", "y"), mesh.s, w, c, mesh.periodic).select("cell_x", "cell_y"), w / 2 + 3 * max(mesh.s, c)
        boxes = element_bounds(mesh.elements, w, c).withColumnRenamed("eid", "id")
    from math import floor

    return boxes, stored, floor(-reach / c) - 1, floor((1 + reach) / c) + 1


def count_tests(mesh: Mesh, points: DataFrame, w: float, side: str, factor: float | None = None) -> DataFrame:
    """(id, tests) by point (side 'point') or element: the size of the search without its pairs. factor: cell
    size over the longest edge (1 and 1/2 unless given)."""
    boxes, stored, lo, hi = _search(mesh, points, w, side, factor)
    return count_boxes(boxes, cell_histogram(stored), lo, hi)


#: Cells to a side of the squares in which sums of tests are taken.
BLOCK = 256


def total_tests(mesh: Mesh, points: DataFrame, w: float, side: str, factor: float | None = None) -> DataFrame:
    """One row (tests): the sum of count_tests over all boxes. Only cells are shuffled: a stored object counts in
    its cell, a box at its four corners, with signs, in a table of differences. A task has one square of cells
    with the margin that boxes reach into: it sums the differences to how many boxes hold each cell."""
    boxes, stored, lo, hi = _search(mesh, points, w, side, factor)
    r, l, t, b = (F.greatest(F.least(F.col(c), F.lit(hi)), F.lit(lo - 1)) for c in ("right", "left", "top", "bottom"))  # noqa: E741
    block = lambda v: F.floor(v / BLOCK).cast("int")
    # a box goes to every square that it touches, cut to it: four at most unless boxes are wider than squares
    cut = boxes.select(l.alias("l"), r.alias("r"), b.alias("b"), t.alias("t")).where("l <= r AND b <= t")
    cut = cut.withColumn("u", F.explode(F.sequence(block(F.col("l")), block(F.col("r"))))).withColumn("v", F.explode(F.sequence(block(F.col("b")), block(F.col("t")))))
    at = lambda c, o: F.greatest(F.lit(0), F.least(F.lit(BLOCK), F.col(c) - F.col(o) * BLOCK)).cast("int")
    x0, x1, y0, y1 = at("l", "u"), at("r", "u"), at("b", "v"), at("t", "v")
    x1, y1 = F.least(x1 + 1, F.lit(BLOCK)), F.least(y1 + 1, F.lit(BLOCK))
    corner = lambda x, y, sign: F.struct((x * (BLOCK + 1) + y).alias("cell"), F.lit(sign).cast("long").alias("boxes"), F.lit(0).cast("long").alias("objects"))
    c = cut.select("u", "v", F.explode(F.array(corner(x0, y0, 1), corner(x1, y0, -1), corner(x0, y1, -1), corner(x1, y1, 1))).alias("c")).select("u", "v", "c.*")
    h = stored.where(F.col("cell_x").between(lo, hi) & F.col("cell_y").between(lo, hi)).select(block(F.col("cell_x")).alias("u"), block(F.col("cell_y")).alias("v"), "cell_x", "cell_y")
    h = h.select("u", "v", (F.pmod("cell_x", F.lit(BLOCK)) * (BLOCK + 1) + F.pmod("cell_y", F.lit(BLOCK))).cast("int").alias("cell"), F.lit(0).cast("long").alias("boxes"), F.lit(1).cast("long").alias("objects"))
    sums = lambda d: d.groupBy("u", "v", "cell").agg(F.sum("boxes").alias("boxes"), F.sum("objects").alias("objects"))

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        k, n = rows["cell"].to_numpy(), (BLOCK + 1) ** 2
        hold = np.zeros(n, np.int64)
        np.add.at(hold, k, rows["boxes"].to_numpy())
        hold = hold.reshape(BLOCK + 1, -1).cumsum(0).cumsum(1).ravel()
        return pd.DataFrame({"tests": [int((hold[k] * rows["objects"].to_numpy()).sum())]})

    return sums(c.unionByName(h)).groupBy("u", "v").applyInPandas(run, "tests long").agg(F.coalesce(F.sum("tests"), F.lit(0)).cast("long").alias("tests"))


def hits_by_index(points: DataFrame, mesh: Mesh, w: float, index: str) -> DataFrame:
    """True positives found through another index: 'hash', 'quadtree' (cells of the levels that fit each
    element), 'kd' (recursive medians of the points) or 'bvh' (boxes of boxes in the task). All agree."""
    if index == "hash":
        return hits(candidates_by_element(points, mesh, w), w)
    p = ghosts(points.select("pid", "x", "y"), "x", "y", w / 2 + 3 * mesh.s, mesh.periodic)
    e = with_bbox(mesh.elements).select("eid", *FLAT, (F.col("x0") - w / 2).alias("x0"), (F.col("x1") + w / 2).alias("x1"), (F.col("y0") - w / 2).alias("y0"), (F.col("y1") + w / 2).alias("y1"))
    if index == "quadtree":
        # an element is stored at the level whose cells are at least as wide as its reach: 4 cells at most
        level = F.floor(-F.log2(F.greatest(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")))).cast("int")
        e = e.withColumn("level", level)
        at = lambda v: F.floor(v * F.pow(F.lit(2.0), F.col("level"))).cast("int")
        stored = e.withColumn("cell_x", F.explode(F.sequence(at(F.col("x0")), at(F.col("x1"))))).withColumn("cell_y", F.explode(F.sequence(at(F.col("y0")), at(F.col("y1")))))
        levels = e.agg(F.min("level"), F.max("level")).first()
        asked = p.withColumn("level", F.explode(F.sequence(F.lit(levels[0]), F.lit(levels[1])))).withColumns({"cell_x": at(F.col("x") + F.col("shift_x")), "cell_y": at(F.col("y") + F.col("shift_y"))})
        return hits(stored.join(asked, ["level", "cell_x", "cell_y"]), w)
    from .trees import search_tree

    return search_tree(p, e, w, index)
