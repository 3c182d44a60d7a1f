"""Patches of a mesh, their footprints, and the reduction of their partial solutions."""

from __future__ import annotations

from collections.abc import Generator, Iterator
from dataclasses import dataclass
from math import floor

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.mesh import FLAT, Mesh
from .grid import cell, candidates_by_element, hits
from .stats import with_bbox

SUMS = ("v", "tests", "hits", "pieces")


@dataclass(frozen=True)
class Cuts:
    """A recursive bisection as its cuts: node i sends elements with (sum of corners along its axis, eid) up to
    (at, eid) to low, others to high; a negative child -1 - p is patch p. A few numbers for each patch, whatever
    the mesh."""

    axis: np.ndarray
    at: np.ndarray
    eid: np.ndarray
    low: np.ndarray
    high: np.ndarray

    def of(self, sx: np.ndarray, sy: np.ndarray, eid: np.ndarray) -> np.ndarray:
        """Patches of elements, told by the sums of their corners' lattice coordinates and their ids."""
        out = np.zeros(len(eid), np.int64)
        todo = np.arange(len(eid)) if len(self.at) else np.arange(0)
        if not len(self.at):
            return out
        node = np.zeros(len(eid), np.int64)
        while len(todo):
            i = node[todo]
            v = np.where(self.axis[i] == 0, sx[todo], sy[todo])
            up = (v > self.at[i]) | ((v == self.at[i]) & (eid[todo] > self.eid[i]))
            node[todo] = np.where(up, self.high[i], self.low[i])
            todo = todo[node[todo] >= 0]
        return -1 - node


#: Cells to a side, at most, and elements of a cell, about, of the histogram that places the cuts.
CUT_CELLS, CUT_EACH = 512, 16


def cells_to_side(count: int) -> int:
    return int(min(CUT_CELLS, max(1, (count / CUT_EACH) ** 0.5)))


def bisected(cell: np.ndarray, n: np.ndarray, least: list[np.ndarray], most: list[np.ndarray], low: tuple[int, int], step: tuple[int, int], side: int, k: int) -> Generator[np.ndarray, np.ndarray, Cuts]:
    """The cuts from a histogram by cell (side to a side, from low on, step wide): elements, least and most sums of
    corners in x and y. Yields, for each level, the cells whose elements it must know, and is sent their rows (cell, sum in x, sum in y, eid)."""
    nodes: list[list[int]] = []
    column = (cell // side, cell % side)
    row_of = np.full(side * side, -1)
    row_of[cell] = np.arange(len(cell))
    # a part: its first patch, its number of patches, who refers to it, its whole cells, its elements known one by one
    parts, none = [(0, k, None, np.arange(len(cell)), np.zeros((0, 3), np.int64))], np.zeros((0, 3), np.int64)
    while parts:
        ready, wanted = [], []
        for first, size, parent, cells, own in parts:
            total = int(n[cells].sum()) + len(own)
            if size < 2 or not total:
                if parent is not None:
                    nodes[parent[0]][parent[1]] = -1 - first
                continue
            wide = [max([v.max() for v in (most[i][cells], own[:, i]) if len(v)]) - min([v.min() for v in (least[i][cells], own[:, i]) if len(v)]) for i in (0, 1)]
            axis, half = (0 if wide[0] >= wide[1] else 1), size // 2
            take = floor(total * half / size + 0.5)
            own_column = (own[:, axis] - low[axis]) // step[axis]
            sums = np.cumsum(np.bincount(column[axis][cells], n[cells], side) + np.bincount(own_column, minlength=side)).astype(np.int64)
            c = int(np.searchsorted(sums, take)) if take else -1
            hit = column[axis][cells] == c
            ready.append((first, size, parent, cells, own, own_column, axis, half, take - (int(sums[c - 1]) if c > 0 else 0), c, hit))
            wanted.append(cells[hit])
        rows = np.concatenate([*wanted, np.zeros(0, np.int64)]).astype(np.int64)
        found, found_row = none, np.zeros(0, np.int64)
        if len(rows):
            f = yield cell[rows]
            found, found_row = f[:, 1:], row_of[f[:, 0]]
            order = np.argsort(found_row, kind="stable")
            found, found_row = found[order], found_row[order]
        parts = []
        for first, size, parent, cells, own, own_column, axis, half, rank, c, hit in ready:
            # found elements stand together by cell
            lo, hi = (np.searchsorted(found_row, cells[hit], s) for s in ("left", "right"))
            new = np.concatenate([found[i:j] for i, j in zip(lo, hi, strict=True)] or [none])
            near = np.concatenate([own[own_column == c], new])
            near = near[np.lexsort((near[:, 2], near[:, axis]))]
            limit = (int(near[rank - 1, axis]), int(near[rank - 1, 2])) if c >= 0 else (low[axis] - 1, -1)
            if parent is not None:
                nodes[parent[0]][parent[1]] = len(nodes)
            nodes.append([axis, *limit, 0, 0])
            below, above, rest = column[axis][cells] < c, column[axis][cells] > c, own[own_column != c]
            rest_below = (rest[:, axis] - low[axis]) // step[axis] < c
            parts.append((first, half, (len(nodes) - 1, 3), cells[below], np.concatenate([rest[rest_below], near[:rank] if c >= 0 else none])))
            parts.append((first + half, size - half, (len(nodes) - 1, 4), cells[above], np.concatenate([rest[~rest_below], near[rank:] if c >= 0 else near])))
    return Cuts(*np.array(nodes, np.int64).reshape(-1, 5).T)


def cuts(elements: DataFrame, k: int) -> Cuts:
    """Recursive bisection at exact ranks of the centroids, along the wider side of each part's box, ties by
    element id; k need not be a power of two. The driver has a histogram of the elements by cell (a bounded
    number of rows, with the extremes of each cell) and, level by level, the elements of those cells that a cut goes
    through: no sort and no shuffle of the mesh, one scan for each level."""
    spark = elements.sparkSession
    d = elements.select("eid", (F.col("agx") + F.col("bgx") + F.col("cgx")).alias("sx"), (F.col("agy") + F.col("bgy") + F.col("cgy")).alias("sy"))
    x0, x1, y0, y1, count = d.agg(F.min("sx"), F.max("sx"), F.min("sy"), F.max("sy"), F.count("*")).first()
    if k < 2 or not count:
        return Cuts(*(np.zeros(0, np.int64) for _ in range(5)))
    side = cells_to_side(count)
    low, step = (x0, y0), ((x1 - x0) // side + 1, (y1 - y0) // side + 1)
    at = lambda i, c: F.floor((F.col(c) - low[i]) / F.lit(step[i])).cast("int")
    d = d.withColumn("cell", at(0, "sx") * side + at(1, "sy"))
    h = d.groupBy("cell").agg(F.count("*").alias("n"), *[f(c).alias(f"{f.__name__}_{c}") for c in ("sx", "sy") for f in (F.min, F.max)]).toArrow()
    cell, n = h["cell"].to_numpy(), h["n"].to_numpy()
    least, most = ([h[f"{f}_{c}"].to_numpy() for c in ("sx", "sy")] for f in ("min", "max"))
    search = bisected(cell, n, least, most, low, step, side, k)
    try:
        wanted = next(search)
        while True:
            table = spark.createDataFrame([(int(v),) for v in wanted], "cell int")
            f = d.join(F.broadcast(table), "cell").select("cell", "sx", "sy", "eid").toArrow()
            wanted = search.send(np.stack([f[v].to_numpy() for v in ("cell", "sx", "sy", "eid")], 1))
    except StopIteration as end:
        return end.value


def bisect(elements: DataFrame, k: int) -> DataFrame:
    """(eid, patch) by cuts; a map over the elements."""
    tree = cuts(elements, k)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"eid": b["eid"], "patch": tree.of(*(b[c].to_numpy() for c in ("sx", "sy", "eid")))})

    d = elements.select("eid", (F.col("agx") + F.col("bgx") + F.col("cgx")).alias("sx"), (F.col("agy") + F.col("bgy") + F.col("cgy")).alias("sy"))
    return d.mapInPandas(run, "eid long, patch int")


def patch_cells(mesh: Mesh, k: int, cells: int | None = None) -> tuple[DataFrame, int]:
    """(a table (cell_x, cell_y, patch), cells to a side): a histogram of centroids over coarse cells, some for
    each patch and a bounded number, is bisected on the driver."""
    m = cells or int(min(1000, max(16, 8 * k**0.5)))
    h = _cells(with_bbox(mesh.elements), m).groupBy("cell_x", "cell_y").count().toPandas()  # at most (m + 2)^2 rows
    x, y, n = (h[c].to_numpy() for c in ("cell_x", "cell_y", "count"))
    patch = np.zeros(len(x), int)
    todo = [(np.arange(len(x)), 0, k)]
    while todo:
        rows, first, parts = todo.pop()
        patch[rows] = first
        if parts < 2 or len(rows) < 2:
            continue
        a, b = (x, y) if np.ptp(x[rows]) >= np.ptp(y[rows]) else (y, x)
        rows = rows[np.lexsort((b[rows], a[rows]))]
        half = parts // 2
        cut = int(np.clip(np.searchsorted(np.cumsum(n[rows]), n[rows].sum() * half / parts) + 1, 1, len(rows) - 1))
        todo += [(rows[:cut], first, half), (rows[cut:], first + half, parts - half)]
    return mesh.elements.sparkSession.createDataFrame(list(zip(x.tolist(), y.tolist(), patch.tolist(), strict=True)), "cell_x int, cell_y int, patch int"), m


def _cells(elements: DataFrame, m: int) -> DataFrame:
    return elements.withColumns({"cell_x": cell(F.col("mx") * m, 1.0), "cell_y": cell(F.col("my") * m, 1.0)})


def with_patch(mesh: Mesh, k: int) -> DataFrame:
    """The elements with their patch, for large meshes: each looks its coarse cell up in the broadcast table of
    patch_cells; no shuffle of the mesh."""
    table, m = patch_cells(mesh, k)
    return _cells(with_bbox(mesh.elements), m).join(F.broadcast(table), ["cell_x", "cell_y"]).select(*mesh.elements.columns, "patch")


def bisect_histogram(mesh: Mesh, k: int) -> DataFrame:
    """(eid, patch) of with_patch."""
    return with_patch(mesh, k).select("eid", "patch")


def coverage(elements: DataFrame, grow: float, c: float) -> DataFrame:
    """(patch, cell_x, cell_y), once each: the coarse cells that the boxes of a patch's elements, grown on all
    sides, touch. elements: patch, ax .. cy."""
    e = with_bbox(elements)
    span = lambda lo, hi: F.explode(F.sequence(cell(F.col(lo) - grow, c), cell(F.col(hi) + grow, c)))
    return e.select("patch", span("x0", "x1").alias("cell_x"), "y0", "y1").select("patch", "cell_x", span("y0", "y1").alias("cell_y")).distinct()


def footprint(mesh: Mesh, points: DataFrame, patches: DataFrame, w: float, variant: str = "candidate") -> DataFrame:
    """(patch, pid), once each: the grid points that a patch's elements may touch (their boxes grown by half a
    stencil hold them) or, variant 'true', that they do touch."""
    c = candidates_by_element(points, mesh, w)
    if variant == "true":
        pairs = hits(c, w).select("pid", "eid")
    else:
        x, y = F.col("x") + F.col("shift_x"), F.col("y") + F.col("shift_y")
        half = F.lit(w / 2)
        inside = (x >= F.least("ax", "bx", "cx") - half) & (x <= F.greatest("ax", "bx", "cx") + half) & (y >= F.least("ay", "by", "cy") - half) & (y <= F.greatest("ay", "by", "cy") + half)
        pairs = c.where(inside).select("pid", "eid")
    return pairs.join(patches, "eid").select("patch", "pid").distinct()


def border_points(feet: DataFrame) -> DataFrame:
    """(pid, patches) of the points that lie in more than one footprint."""
    return feet.groupBy("pid").agg(F.count("*").alias("patches")).where("patches > 1")


def reduce_partials(partials: DataFrame, stages: int = 1, group: Column | None = None, owners: DataFrame | None = None) -> DataFrame:
    """(pid, v, tests, hits, pieces): partial solutions (patch, pid, ..) summed by point. Two stages sum within
    groups of patches (devices) first. With owners (pid, owner) only the points of several patches are
    shuffled, to their owner; the others pass through."""
    sums = [F.sum(c).alias(c) for c in SUMS]
    if owners is not None:
        shared = border_points(partials.select("patch", "pid"))
        inner = partials.join(shared, "pid", "left_anti").select("pid", *SUMS)
        border = partials.join(shared.select("pid"), "pid").join(owners, "pid").repartition("owner").groupBy("owner", "pid").agg(*sums).select("pid", *SUMS)
        return inner.unionByName(border)
    if stages == 2:
        partials = partials.groupBy((group if group is not None else F.lit(0)).alias("_group"), "pid").agg(*sums)
    return partials.groupBy("pid").agg(*sums)


def patch_shape(mesh: Mesh, patches: DataFrame) -> DataFrame:
    """(patch, area, perimeter, elements): perimeters are the edges whose two elements differ in patch. An edge
    is told by its lattice corners, taken modulo the period."""
    period = F.lit(mesh.period)
    e = mesh.elements.join(patches, "eid")
    ends = [("a", "b"), ("b", "c"), ("c", "a")]
    at = lambda v: F.struct(F.pmod(F.col(f"{v}gx"), period).alias("x"), F.pmod(F.col(f"{v}gy"), period).alias("y"))
    length = lambda a, b: F.sqrt(((F.col(f"{a}gx") - F.col(f"{b}gx")) * (F.col(f"{a}gx") - F.col(f"{b}gx")) + (F.col(f"{a}gy") - F.col(f"{b}gy")) * (F.col(f"{a}gy") - F.col(f"{b}gy"))).cast("double")) / float(mesh.period)
    sides = e.select("patch", F.explode(F.array(*[F.struct(F.least(at(a), at(b)).alias("lo"), F.greatest(at(a), at(b)).alias("hi"), length(a, b).alias("len")) for a, b in ends])).alias("s")).select("patch", "s.*")
    border = sides.groupBy("lo", "hi").agg(F.collect_list("patch").alias("p"), F.max("len").alias("len")).where((F.size("p") == 2) & (F.element_at("p", 1) != F.element_at("p", 2))).select(F.explode("p").alias("patch"), "len")
    area = e.groupBy("patch").agg((F.sum((F.col("bgx") - F.col("agx")) * (F.col("cgy") - F.col("agy")) - (F.col("cgx") - F.col("agx")) * (F.col("bgy") - F.col("agy"))) / 2.0 / float(mesh.period) ** 2).alias("area"), F.count("*").alias("elements"))
    return area.join(border.groupBy("patch").agg(F.sum("len").alias("perimeter")), "patch", "left").select("patch", "area", F.coalesce("perimeter", F.lit(0.0)).alias("perimeter"), "elements")


def balance(partials: DataFrame) -> DataFrame:
    """One row: the largest and the mean work (tests) of a patch, and their ratio."""
    return partials.groupBy("patch").agg(F.sum("tests").alias("t")).agg(F.max("t").alias("most"), F.avg("t").alias("mean"), (F.max("t") / F.avg("t")).alias("ratio"))


def assign_strided(points: DataFrame, workers: int) -> DataFrame:
    """Point i to worker i mod workers: even in number, without regard to place."""
    return points.withColumn("worker", F.pmod("pid", F.lit(workers))).repartition(workers, "worker")


def assign_local(points: DataFrame, workers: int, bits: int = 10) -> DataFrame:
    """Points to workers by ranges of their Morton code: neighbours stay together."""
    return points.withColumn("morton", morton(F.col("x"), F.col("y"), bits)).repartitionByRange(workers, "morton")


def morton(x: Column, y: Column, bits: int = 10) -> Column:
    ix, iy = (F.floor(v * (1 << bits)).cast("long") for v in (x, y))
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out + F.shiftleft(F.shiftright(ix, b).bitwiseAND(F.lit(1).cast("long")), 2 * b) + F.shiftleft(F.shiftright(iy, b).bitwiseAND(F.lit(1).cast("long")), 2 * b + 1)
    return out


__all__ = ["FLAT", "Cuts", "assign_local", "assign_strided", "balance", "bisect", "bisect_histogram", "border_points", "coverage", "cuts", "footprint", "morton", "patch_cells", "patch_shape", "reduce_partials", "with_patch"]
