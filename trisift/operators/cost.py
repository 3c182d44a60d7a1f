"""What the methods cost, and how accurate they are."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import basis
from ..functions.kernel import stencil_width
from ..sources.mesh import FLAT, Mesh, grid_points
from .grid import candidates_by_point, count_tests, hits
from .squares import Square, by_square, element_tests, point_tests, true_hits
from .stats import affine


def tests(mesh: Mesh, degree: int, side: str, factor: float | None = None) -> DataFrame:
    """One row (tests) of the search for one degree."""
    return tests_by_square(mesh, ((degree, side),), factor).select("tests")


def tests_by_square(mesh: Mesh, kinds: tuple[tuple[int, str], ...], factor: float | None = None) -> DataFrame:
    """A row (degree, side, tests) for each of several searches, all in one pass over the squares."""
    cells = {side: mesh.s * (factor or own) for side, own in (("point", 1.0), ("element", 0.5))}
    if any(side == "point" for _, side in kinds) and cells["point"] < mesh.s:
        raise ValueError("cells smaller than the longest edge would miss elements")
    s = mesh.s
    reach = max(stencil_width(p, mesh.s) / 2 + 3 * max(mesh.s, cells[side]) for p, side in kinds)

    def run(q: Square) -> pd.DataFrame:
        n = [point_tests(q, p, stencil_width(p, s), cells[side])[0] if side == "point" else element_tests(q, p, stencil_width(p, s), cells[side]) for p, side in kinds]
        return pd.DataFrame({"degree": [p for p, _ in kinds], "side": [side for _, side in kinds], "tests": n})

    rows = by_square(mesh, reach, run, "degree int, side string, tests long")
    every = mesh.elements.sparkSession.createDataFrame([(p, side, 0) for p, side in kinds], "degree int, side string, tests long")
    return rows.unionByName(every).groupBy("degree", "side").agg(F.sum("tests").alias("tests"))


def sample_points(points: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """The points whose hashed ids fall below the share: the same ones in every run."""
    return points.where(F.pmod(F.xxhash64(F.lit(seed), "pid"), F.lit(1 << 20)) < int(share * (1 << 20)))


def estimate_tests(mesh: Mesh, degree: int, share: float) -> DataFrame:
    """One row: point-major tests estimated from a sample of the points, without a trial run."""
    w = stencil_width(degree, mesh.s)
    return count_tests(mesh, sample_points(grid_points(mesh, degree), share), w, "point").agg((F.sum("tests") / F.count("*")).alias("each")).select((F.col("each") * grid_points(mesh, degree).count()).alias("tests"))


def halo_stats(mesh: Mesh, degree: int) -> DataFrame:
    """One row: point-major tests, those of them whose element's cell lies in the ring around the stencil's own
    cells, and true positives in the ring and in all."""
    w, cp = stencil_width(degree, mesh.s), mesh.s

    def run(q: Square) -> pd.DataFrame:
        x, y, _, _, own = q.points(degree)
        (tests, own_tests), (hits, own_hits) = point_tests(q, degree, w, cp), true_hits(q, x[own], y[own], w, cp)
        return pd.DataFrame({"tests": [tests], "ring_tests": [tests - own_tests], "ring_hits": [hits - own_hits], "hits": [hits]})

    names = ("tests", "ring_tests", "ring_hits", "hits")
    rows = by_square(mesh, w / 2 + 3 * cp, run, ", ".join(f"{c} long" for c in names))
    return rows.agg(*[F.coalesce(F.sum(c), F.lit(0).cast("long")).alias(c) for c in names])


def true_rate(mesh: Mesh, degree: int) -> DataFrame:
    """One row: element-major tests and true overlaps."""
    w, ce = stencil_width(degree, mesh.s), mesh.s / 2

    def run(q: Square) -> pd.DataFrame:
        x, y, _, _, own = q.points(degree)
        return pd.DataFrame({"tests": [element_tests(q, degree, w, ce)], "hits": [true_hits(q, x[own], y[own], w)[0]]})

    rows = by_square(mesh, w / 2 + 3 * mesh.s, run, "tests long, hits long")
    return rows.agg(*[F.coalesce(F.sum(c), F.lit(0).cast("long")).alias(c) for c in ("tests", "hits")])


def read_model(degrees: tuple[int, ...] = (1, 2, 3)) -> list[tuple[int, int, int]]:
    """(degree, values read for each integration point-major, element-major)."""
    return [(p, basis.n_modes(p) + 3, 2) for p in degrees]


def read_totals(hit_count: int, elements: int, degree: int) -> tuple[int, int]:
    """Values read in all, point-major and element-major."""
    own = basis.n_modes(degree) + 3
    return hit_count * own, hit_count * 2 + elements * own


def search_space(degree: int, s: float) -> dict[str, float]:
    """Search widths in one dimension: the geometric bounds, and what whole cells make of them."""
    w = stencil_width(degree, s)
    return {"point_bound": 2 * s + w, "element_bound": s + w, "point_cells": w + 3 * s, "element_cells": s + w + s / 2}


def estimate(tests_count: int, pieces: float, degree: int, alpha: float = 1.0, beta: float = 0.5) -> float:
    """Work: searching is linear in tests, integration in pieces times (degree + 1)^2."""
    return alpha * tests_count + beta * pieces * (degree + 1) ** 2


def choose_strategy(mesh: Mesh, degree: int, patches: int, concurrent: int) -> str:
    """The order of less estimated work, from histogram counts alone: halo tests against the points that
    several patches hold. Few concurrent tasks gain little from element-major order."""
    n = {side: tests(mesh, degree, side).first()["tests"] for side in ("point", "element")}
    extra = 1 + 4 * stencil_width(degree, mesh.s) * patches**0.5 / max(concurrent, 1) ** 0.5 * 0.1
    return "element" if n["element"] * extra <= n["point"] else "point"


def error_norms(solution: DataFrame, points: DataFrame, mesh: Mesh, modes: DataFrame, exact, degree: int) -> DataFrame:
    """One row: L2 and maximum errors at the grid points of the field as given and as filtered. solution:
    pid, v; exact(x, y) is a column."""
    area2 = (F.col("bx") - F.col("ax")) * (F.col("cy") - F.col("ay")) - (F.col("cx") - F.col("ax")) * (F.col("by") - F.col("ay"))
    p = points.join(mesh.elements.select("eid", *FLAT), "eid").join(modes, "eid").join(solution.select("pid", "v"), "pid")
    # grid points are wrapped, elements are not: the copy next to the element
    x = F.col("x") + F.round((F.col("ax") + F.col("bx") + F.col("cx")) / 3 - F.col("x"))
    y = F.col("y") + F.round((F.col("ay") + F.col("by") + F.col("cy")) / 3 - F.col("y"))
    r, t = affine(x, y)
    u = basis.eval_modes([F.element_at("coef", i + 1) for i in range(basis.n_modes(degree))], r, t, degree)
    e = p.select((F.col("wq") * area2 / 2).alias("w"), (u - exact(F.col("x"), F.col("y"))).alias("before"), (F.col("v") - exact(F.col("x"), F.col("y"))).alias("after"))
    return e.agg(*[f for c in ("before", "after") for f in (F.sqrt(F.sum(F.col("w") * F.col(c) * F.col(c))).alias(f"l2_{c}"), F.max(F.abs(c)).alias(f"max_{c}"))])


def edge_jumps(mesh: Mesh, modes: DataFrame, degree: int) -> DataFrame:
    """(mx, my, jump): the difference of the field's two values at each edge's midpoint, told by doubled
    lattice coordinates modulo the period."""
    e = mesh.elements.join(modes, "eid")
    ends = F.array(*[F.struct(F.lit(r).alias("r"), F.lit(t).alias("t"), (F.col(f"{a}gx") + F.col(f"{b}gx")).alias("gx"), (F.col(f"{a}gy") + F.col(f"{b}gy")).alias("gy")) for a, b, r, t in (("a", "b", 0.5, 0.0), ("b", "c", 0.5, 0.5), ("c", "a", 0.0, 0.5))])
    s = e.select("coef", F.explode(ends).alias("m"))
    u = basis.eval_modes([F.element_at("coef", i + 1) for i in range(basis.n_modes(degree))], F.col("m.r"), F.col("m.t"), degree)
    p = F.lit(2 * mesh.period)
    return s.select(F.pmod("m.gx", p).alias("mx"), F.pmod("m.gy", p).alias("my"), u.alias("u")).groupBy("mx", "my").agg((F.max("u") - F.min("u")).alias("jump"))


def hit_rate(mesh: Mesh, degree: int) -> DataFrame:
    """One row: point-major tests and true positives."""
    w = stencil_width(degree, mesh.s)
    c = candidates_by_point(grid_points(mesh, degree), mesh, w)
    h = hits(c, w, by="point").agg(F.count("*").alias("hits"))
    return c.agg(F.count("*").alias("tests")).crossJoin(h).withColumn("rate", F.col("hits") / F.col("tests"))


def scaled(v: Column, digits: int = 6) -> Column:
    """A value as a rounded integer of 10^-digits: floor(v * 10^digits + 1/2), the same in every engine."""
    return F.floor(v * F.lit(float(10**digits)) + 0.5).cast("long")
