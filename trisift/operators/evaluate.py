"""Filtering a broken field: point-major, element-major, and their variants.

Elements and grid points are dealt to patches by equi-joins on coarse cells, and each patch's task does all
of its pairs (see tiles); what is shuffled is the elements once, the points once for each patch that may
touch them, and one partial sum for each of those, summed in two steps.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import basis
from ..functions.integrate import Stencil, moment_sums, pair_sums
from ..functions.kernel import stencil_width
from ..sources.mesh import FLAT, Mesh, grid_points
from .delaunay import cut_lineage
from .grid import candidates_brute, candidates_by_element, candidates_by_point, ghosts
from .patches import bisect_histogram, coverage, reduce_partials, with_patch
from .stats import with_bbox
from .tiles import TileSums, box_pairs, cells_of, element_boxes, tile_sums, touches

#: Elements of a patch, about, and the least number of patches: what one task holds doesn't grow with the mesh.
PER_PATCH, LEAST_PATCHES = 4000, 16

PARTIAL = "patch int, pid long, v double, tests long, hits long, pieces long, flops long"


@dataclass(frozen=True)
class Config:
    """degree of the field; smoothness k and scale h of the kernel (degree and longest edge unless given);
    boundary 'periodic' or 'one_sided'; patches (by default as many as keep PER_PATCH elements in each); cell
    sizes over the longest edge; integrator 'rule', 'moments' or, fastest, 'edges'; deal: point-major points by 'patch' or, as the
    plain baseline has it, 'strided' over as many blocks."""

    degree: int = 1
    k: int | None = None
    h: float | None = None
    boundary: str = "periodic"
    patches: int | None = None
    stages: int = 1
    reduce_by: str = "point"
    cp_factor: float = 1.0
    ce_factor: float = 0.5
    integrator: str = "rule"
    deal: str = "patch"

    def stencil(self, s: float) -> Stencil:
        k = self.degree if self.k is None else self.k
        return Stencil(self.degree, k, self.h or s, self.boundary == "one_sided", self.integrator == "moments", self.integrator == "edges")


def sized(mesh: Mesh, cfg: Config) -> Config:
    """cfg with its number of patches; stencils as wide as the periodic domain are refused, as they would meet
    themselves."""
    width = cfg.stencil(mesh.s).search
    if mesh.periodic and width >= 1:
        raise ValueError(f"a stencil of width {width:.2f} doesn't fit the unit square: take a finer mesh")
    return cfg if cfg.patches else replace(cfg, patches=max(LEAST_PATCHES, -(-2 * mesh.n * mesh.n // PER_PATCH)))


def _patched(mesh: Mesh, cfg: Config, patches: DataFrame | None) -> DataFrame:
    """Elements (eid, patch, ax .. cy): patches as given (eid, patch), or by look-up of coarse cells."""
    if patches is None:
        return with_patch(mesh, cfg.patches).select("eid", "patch", *FLAT)
    return mesh.elements.select("eid", *FLAT).join(patches.select("eid", "patch"), "eid")


def _blocks(mesh: Mesh, patched: DataFrame, patches: int | None) -> tuple[DataFrame, int]:
    """Where so few patches are asked for that a task could not hold one: elements by block of a patch, in the column
    patch, as patch times the second result plus a number; else as they are, and 1."""
    per = -(-2 * mesh.n * mesh.n // PER_PATCH)
    if per <= max(patches or 0, LEAST_PATCHES):
        return patched, 1
    block = with_patch(mesh, per).select("eid", F.col("patch").alias("_block"))
    return patched.join(block, "eid").withColumn("patch", F.col("patch").cast("long") * per + F.col("_block")).drop("_block"), per


def _run(st: Stencil, order: str, cell: float, per: int = 1, strided: bool = False):
    def run(key: tuple, ee: pd.DataFrame, pp: pd.DataFrame) -> pd.DataFrame:
        n = len(pp)
        if not n or not len(ee):
            return pd.DataFrame({"patch": pd.Series([], dtype="int32"), "pid": [], "v": [], "tests": [], "hits": [], "pieces": [], "flops": []})
        if strided:  # block after block
            pp = pp.sort_values(["block", "pid"])
        t: TileSums = tile_sums(st, order, ee[list(FLAT)].to_numpy(), np.stack(ee["coef"].to_numpy()), pp["x"].to_numpy(), pp["y"].to_numpy(), cell, strided)
        keep = (t.tests > 0) if order == "element" else np.ones(n, bool)
        flops = np.zeros(n, np.int64)
        flops[np.flatnonzero(keep)[:1]] = t.flops
        return pd.DataFrame({"patch": pp["block"].to_numpy() if strided else np.full(n, key[0] // per, np.int32), "pid": pp["pid"].to_numpy(), "v": t.value, "tests": t.tests, "hits": t.hits, "pieces": t.pieces, "flops": flops})[keep]

    return run


def partials_element_major(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, patches: DataFrame | None = None) -> DataFrame:
    """Partial solutions (patch, pid, v, tests, hits, pieces, flops) in element-major order: each patch's task
    holds its elements and pushes to the points of its scratch solution; a patch that is too large for a task has one
    for each of its blocks. A point that several copies or blocks bring to a patch has several rows."""
    cfg = sized(mesh, cfg)
    st = cfg.stencil(mesh.s)
    elements, per = _blocks(mesh, _patched(mesh, cfg, patches), cfg.patches)
    points = points if points is not None else grid_points(mesh, cfg.degree)
    owned = elements.join(modes.select("eid", "coef"), "eid")
    ce = mesh.s * cfg.ce_factor
    c = max(ce, st.search / 2)
    p = ghosts(points.select("pid", "x", "y"), "x", "y", st.search / 2 + 3 * max(mesh.s, ce), mesh.periodic)
    p = p.select("pid", (F.col("x") + F.col("shift_x")).alias("x"), (F.col("y") + F.col("shift_y")).alias("y"))
    p = p.withColumns({"cell_x": F.floor(F.col("x") / c).cast("int"), "cell_y": F.floor(F.col("y") / c).cast("int")})
    seen = p.join(coverage(elements, st.search / 2 + ce, c), ["cell_x", "cell_y"]).select("patch", "pid", "x", "y")
    seen = seen.withColumnRenamed("patch", "tile")
    # a number of partitions asked for is kept: adaptive execution would pack tiles by bytes, not by work
    tasks = max(cfg.patches, per)
    owned, seen = owned.select("patch", "eid", *FLAT, "coef").repartition(tasks, "patch"), seen.repartition(tasks, "tile")
    return owned.groupBy("patch").cogroup(seen.groupBy("tile")).applyInPandas(_run(st, "element", ce, per), PARTIAL)


def partials_point_major(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, patches: DataFrame | None = None) -> DataFrame:
    """The same in point-major order: each patch's task holds its points and gathers from all elements within
    reach, their ring of halo cells included; its sums are final. Strided blocks hold points from everywhere
    and so reach all elements: these come to a task once, for a tile of the domain, and there block after block
    gathers for its own points."""
    cfg = sized(mesh, cfg)
    st = cfg.stencil(mesh.s)
    strided = cfg.deal == "strided"
    if points is None:
        patched = _patched(mesh, cfg, patches)
        owned = grid_points(Mesh(patched, mesh.n, mesh.s, mesh.periodic), cfg.degree, keep=("patch",))
    else:
        owned = points.select("pid", "eid", "x", "y").join(_patched(mesh, cfg, patches).select("eid", "patch"), "eid")
    elements = mesh.elements.select("eid", *FLAT).join(modes.select("eid", "coef"), "eid")
    cp = mesh.s * cfg.cp_factor
    if cp < mesh.s:
        raise ValueError("cells smaller than the longest edge would miss elements")
    c = max(cp, st.search / 2)
    # points are wrapped; their patch is that of their element, and what a patch needs is told by its points
    lo, hi = (lambda v: F.floor((F.col(v) - st.search / 2 - 2 * cp) / c).cast("int")), (lambda v: F.floor((F.col(v) + st.search / 2 + 2 * cp) / c).cast("int"))
    cover = owned.select("patch", lo("x").alias("l"), hi("x").alias("r"), lo("y").alias("b"), hi("y").alias("t")).distinct()
    cover = cover.select("patch", F.explode(F.sequence("l", "r")).alias("cell_x"), "b", "t").distinct().select("patch", "cell_x", F.explode(F.sequence("b", "t")).alias("cell_y")).distinct()
    e = ghosts(with_bbox(elements), "mx", "my", st.search / 2 + 3 * cp, mesh.periodic)
    moved = [(F.col(v) + F.col("shift_x" if v[1] == "x" else "shift_y")).alias(v) for v in FLAT]
    e = e.select("eid", *moved, "coef", F.floor((F.col("mx") + F.col("shift_x")) / c).cast("int").alias("cell_x"), F.floor((F.col("my") + F.col("shift_y")) / c).cast("int").alias("cell_y"))
    seen = e.join(cover, ["cell_x", "cell_y"]).select("patch", "eid", *FLAT, "coef")
    seen = seen.withColumnRenamed("patch", "tile")
    block = [F.pmod("pid", F.lit(cfg.patches)).cast("int").alias("block")] if strided else []
    seen, owned = seen.repartition(cfg.patches, "tile"), owned.select("patch", "pid", "x", "y", *block).repartition(cfg.patches, "patch")
    return seen.groupBy("tile").cogroup(owned.groupBy("patch")).applyInPandas(_run(st, "point", cp, strided=strided), PARTIAL)


def filter_element_major(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, patches: DataFrame | None = None, cores: int = 4) -> DataFrame:
    """(pid, v, tests, hits, pieces): overlapped tiling, then the reduction that cfg asks for."""
    cfg = sized(mesh, cfg)
    parts = partials_element_major(mesh, modes, cfg, points, patches)
    if cfg.reduce_by == "owner":
        patches = patches if patches is not None else bisect_histogram(mesh, cfg.patches)
        own = (points if points is not None else grid_points(mesh, cfg.degree)).select("pid", "eid").join(patches, "eid").select("pid", F.col("patch").alias("owner"))
        # copies of one point within a patch are summed first, so that a patch has one partial of a point
        one = parts.groupBy("patch", "pid").agg(*[F.sum(c).alias(c) for c in ("v", "tests", "hits", "pieces")])
        # written, as the reduction reads them three times
        one = cut_lineage(one, "partials")
        return reduce_partials(one, owners=own)
    return reduce_partials(parts, cfg.stages, F.floor(F.col("patch") / cores))


def filter_point_major(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, patches: DataFrame | None = None) -> DataFrame:
    """(pid, v, tests, hits, pieces): the baseline; no reduction, as each point has one owner."""
    return partials_point_major(mesh, modes, cfg, points, patches).select("pid", "v", "tests", "hits", "pieces")


def _pairs(candidates: DataFrame, modes: DataFrame, st: Stencil, sign: int) -> DataFrame:
    """Values of candidate pairs, (pid, v, tests, hits, pieces); sign: +1 if the shift moves the point."""
    rows = candidates.join(modes.select("eid", "coef"), "eid").select("pid", (F.col("x") + sign * F.col("shift_x")).alias("x"), (F.col("y") + sign * F.col("shift_y")).alias("y"), *FLAT, "coef")

    def run(batches):
        for b in batches:
            for k in range(0, len(b), 20_000):
                d = b.iloc[k : k + 20_000]
                args = (st, d["x"].to_numpy(), d["y"].to_numpy(), d[list(FLAT)].to_numpy(), np.stack(d["coef"].to_numpy()))
                s = pair_sums(*args)
                v = moment_sums(*args) if st.moments else s.value
                yield pd.DataFrame({"pid": d["pid"].to_numpy(), "v": v, "tests": 1, "hits": s.hit.astype(np.int64), "pieces": s.pieces})

    return rows.mapInPandas(run, "pid long, v double, tests long, hits long, pieces long")


def filter_relational(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, order: str = "element") -> DataFrame:
    """Without patches: a row for each pair, summed by point; the hash aggregation's map side is the scratch
    solution. order 'brute' pairs everything in reach. For small meshes."""
    st = cfg.stencil(mesh.s)
    points = points if points is not None else grid_points(mesh, cfg.degree)
    if order == "element":
        rows = _pairs(candidates_by_element(points, mesh, st.search, mesh.s * cfg.ce_factor), modes, st, 1)
    elif order == "brute":
        rows = _pairs(candidates_brute(points, mesh, st.search), modes, st, 1)
    else:
        rows = _pairs(candidates_by_point(points, mesh, st.search, mesh.s * cfg.cp_factor), modes, st, -1)
    return rows.groupBy("pid").agg(*[F.sum(c).alias(c) for c in ("v", "tests", "hits", "pieces")])


def footprint_tiles(mesh: Mesh, points: DataFrame, patches: DataFrame, w: float, variant: str = "candidate", count: int | None = None) -> DataFrame:
    """(patch, pid), once each, as patches.footprint gives them, but found in tiles: pairs of points and elements
    stay in a task of a patch or, if it is large, of its block, in chunks; only the points that it touches leave it.
    count: how many patches there are, if known."""
    elements, per = _blocks(mesh, mesh.elements.select("eid", *FLAT).join(patches.select("eid", "patch"), "eid"), count)
    small, c = mesh.s / 2, max(mesh.s / 2, w / 2)
    p = ghosts(points.select("pid", "x", "y"), "x", "y", w / 2 + 3 * mesh.s, mesh.periodic).select("pid", (F.col("x") + F.col("shift_x")).alias("x"), (F.col("y") + F.col("shift_y")).alias("y"))
    p = p.withColumns({"cell_x": F.floor(F.col("x") / c).cast("int"), "cell_y": F.floor(F.col("y") / c).cast("int")})
    seen = p.join(coverage(elements, w / 2 + small, c), ["cell_x", "cell_y"]).select(F.col("patch").alias("tile"), "pid", "x", "y")

    def run(key: tuple, ee: pd.DataFrame, pp: pd.DataFrame) -> pd.DataFrame:
        corners, x, y, pid = ee[list(FLAT)].to_numpy(), *(pp[k].to_numpy() for k in ("x", "y", "pid"))
        held = np.zeros(len(pp), bool)
        if len(ee) and len(pp):
            for e, i in box_pairs(cells_of(x, y, small), element_boxes(corners, w, small)):
                held[i[touches(corners[e], x[i], y[i], w / 2, variant == "true")]] = True
        return pd.DataFrame({"patch": key[0] // per, "pid": np.unique(pid[held])})

    elements = elements.select("patch", *FLAT)
    if per > 1:
        elements, seen = elements.repartition(per, "patch"), seen.repartition(per, "tile")
    feet = elements.groupBy("patch").cogroup(seen.groupBy("tile")).applyInPandas(run, "patch int, pid long")
    return feet.distinct() if per > 1 else feet


def colours(mesh: Mesh, points: DataFrame, patches: DataFrame, w: float, count: int | None = None) -> dict[int, int]:
    """Colour of each patch, greedily in their order, such that footprints of one colour share no point. Only
    the pairs of patches that overlap reach the driver."""
    feet = cut_lineage(footprint_tiles(mesh, points, patches, w, count=count), "feet")
    pairs = feet.alias("a").join(feet.alias("b"), "pid").where("a.patch < b.patch").select(F.col("a.patch").alias("a"), F.col("b.patch").alias("b")).distinct().collect()
    out: dict[int, int] = {}
    for p in sorted(r["patch"] for r in patches.select("patch").distinct().collect()):
        taken = {out[q] for r in pairs for q in ((r["a"],) if r["b"] == p else (r["b"],) if r["a"] == p else ()) if q in out}
        out[p] = next(c for c in range(len(taken) + 1) if c not in taken)
    return out


def filter_pipelined(mesh: Mesh, modes: DataFrame, cfg: Config = Config(), points: DataFrame | None = None, patches: DataFrame | None = None) -> DataFrame:
    """(pid, v): one shared solution and no scratch: patches of one colour add to it together, colours follow
    one another, each waiting for the one before."""
    cfg = sized(mesh, cfg)
    st = cfg.stencil(mesh.s)
    pts = (points if points is not None else grid_points(mesh, cfg.degree)).select("pid", "eid", "x", "y")
    patches = patches if patches is not None else bisect_histogram(mesh, cfg.patches)
    # whole cells around a box count as touched, as the tasks look into them
    by_colour: dict[int, list[int]] = {}
    for p, c in colours(mesh, pts, patches, st.search + 2 * mesh.s, cfg.patches).items():
        by_colour.setdefault(c, []).append(p)
    solution = pts.select("pid", F.lit(0.0).alias("v"))
    for c in sorted(by_colour):
        part = partials_element_major(mesh, modes, cfg, pts, patches.where(F.col("patch").isin(by_colour[c])))
        add = part.groupBy("pid").agg(F.sum("v").alias("_add"))
        solution = cut_lineage(solution.join(add, "pid", "left").select("pid", (F.col("v") + F.coalesce("_add", F.lit(0.0))).alias("v")), "solution")
    return solution


# ---- the filter as a matrix: new fields on the same mesh cost a join ----


def build_operator(mesh: Mesh, cfg: Config = Config(), points: DataFrame | None = None) -> DataFrame:
    """(pid, eid, m, w): the filter's weights, such that a filtered value is the sum of w times mode m."""
    st = cfg.stencil(mesh.s)
    pts = (points if points is not None else grid_points(mesh, cfg.degree)).select("pid", "x", "y")
    n = basis.n_modes(cfg.degree)
    rows = candidates_by_element(pts, mesh, st.search, mesh.s * cfg.ce_factor).select("pid", "eid", (F.col("x") + F.col("shift_x")).alias("x"), (F.col("y") + F.col("shift_y")).alias("y"), *FLAT)

    def run(batches):
        for b in batches:
            for k in range(0, len(b), 20_000):
                d = b.iloc[k : k + 20_000]
                x, y, corners = d["x"].to_numpy(), d["y"].to_numpy(), d[list(FLAT)].to_numpy()
                for m in range(n):
                    unit = np.zeros((len(d), n))
                    unit[:, m] = 1
                    s = pair_sums(st, x, y, corners, unit)
                    yield pd.DataFrame({"pid": d["pid"].to_numpy()[s.hit], "eid": d["eid"].to_numpy()[s.hit], "m": m, "w": s.value[s.hit]})

    found = rows.mapInPandas(run, "pid long, eid long, m int, w double")
    return found.groupBy("pid", "eid", "m").agg(F.sum("w").alias("w"))


def apply_operator(operator: DataFrame, modes: DataFrame) -> DataFrame:
    """(pid, v) of a field's modes (eid, coef)."""
    long = modes.select("eid", F.posexplode("coef").alias("m", "c"))
    return operator.join(long, ["eid", "m"]).groupBy("pid").agg(F.sum(F.col("w") * F.col("c")).alias("v"))


def filter_1d(cells: DataFrame, points: DataFrame, k: int, h: float) -> DataFrame:
    """(pid, v) in one dimension: cells (eid, lo, hi, coef array: the field as a polynomial in x - lo), points
    (pid, x). A range join on buckets of the stencil's width; each kernel piece on each cell is integrated by
    a Gauss rule of its degree, as columns."""
    from ..functions.kernel import kernel_value

    g, wt = np.polynomial.legendre.leggauss(k + 3)
    half = (3 * k + 1) / 2
    bucket = stencil_width(k, h)
    spread = lambda a, b: F.explode(F.sequence(F.floor(a / bucket).cast("long"), F.floor(b / bucket).cast("long")))
    c = cells.withColumn("_b", spread(F.col("lo"), F.col("hi")))
    p = points.withColumn("_b", spread(F.col("x") - half * h, F.col("x") + half * h))
    j = p.join(c, "_b").where((F.col("hi") > F.col("x") - half * h) & (F.col("lo") < F.col("x") + half * h)).dropDuplicates(["pid", "eid"])
    knots = F.array(*[F.lit(-half + i) for i in range(3 * k + 1)])
    j = j.withColumn("_k", F.explode(knots))
    a, b = F.greatest((F.col("lo") - F.col("x")) / h, F.col("_k")), F.least((F.col("hi") - F.col("x")) / h, F.col("_k") + 1)
    j = j.withColumns({"_a": a, "_w": b - a}).where("_w > 0")
    node = F.array(*[F.struct(F.lit(float((q + 1) / 2)).alias("q"), F.lit(float(u / 2)).alias("u")) for q, u in zip(g, wt, strict=True)])
    j = j.withColumn("_n", F.explode(node))
    t = F.col("_a") + F.col("_w") * F.col("_n.q")
    y = F.col("x") + h * t - F.col("lo")
    field = F.aggregate(F.reverse("coef"), F.lit(0.0), lambda s, v: s * y + v)
    return j.groupBy("pid").agg(F.sum(F.col("_w") * F.col("_n.u") * kernel_value(t, k) * field).alias("v"))


def with_scale(cfg: Config, **changes) -> Config:
    return replace(cfg, **changes)
