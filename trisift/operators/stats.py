"""Mesh statistics and validity, location of points, L2 projection, samples to modes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import basis
from ..sources.mesh import FLAT, Mesh, doubled_area, edge_lengths2


def mesh_stats(mesh: Mesh) -> DataFrame:
    """One row: elements, longest and shortest squared edge, doubled areas' sum, extremes and variation."""
    e = edge_lengths2(mesh.elements)
    d = mesh.elements.select(F.greatest(*e).alias("longest2"), F.least(*e).alias("shortest2"), doubled_area().alias("area2"), (sum((F.sqrt(x.cast("double")) for x in e), F.lit(0.0)) / 3).alias("edge"))
    return d.agg(F.count("*").alias("elements"), F.max("longest2").alias("longest2"), F.min("shortest2").alias("shortest2"), F.sum("area2").alias("area2"), F.min("area2").alias("least_area2"), F.max("area2").alias("most_area2"), (F.stddev_pop("area2") / F.avg("area2")).alias("area_cv"), F.avg("edge").alias("mean_edge"))


def edges(elements: DataFrame) -> DataFrame:
    """(eid, lo, hi): an element's three edges by site ids; needs the corner ids av, bv, cv."""
    pairs = F.array(*[F.struct(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")) for a, b in (("av", "bv"), ("bv", "cv"), ("cv", "av"))])
    return elements.select("eid", F.explode(pairs).alias("e")).select("eid", "e.lo", "e.hi")


def mesh_check(elements: DataFrame, n: int, sites: int) -> DataFrame:
    """One row that is zero throughout for a valid periodic mesh: negative areas, area defect, edges not
    shared by exactly two elements, V - E + T."""
    area = elements.agg(F.count_if(doubled_area() <= 0).alias("bad_areas"), (F.sum(doubled_area()) - 2 * (n * 1024) ** 2).alias("area_defect"), F.count("*").alias("t"))
    e = edges(elements).groupBy("lo", "hi").agg(F.count("*").alias("k")).agg(F.count_if(F.col("k") != 2).alias("bad_edges"), F.count("*").alias("e"))
    return area.crossJoin(e).select("bad_areas", "area_defect", "bad_edges", (F.lit(sites).cast("long") - F.col("e") + F.col("t")).alias("euler"))


def with_bbox(elements: DataFrame) -> DataFrame:
    """Adds bounding box and centroid."""
    return elements.withColumns({"x0": F.least("ax", "bx", "cx"), "x1": F.greatest("ax", "bx", "cx"), "y0": F.least("ay", "by", "cy"), "y1": F.greatest("ay", "by", "cy"), "mx": (F.col("ax") + F.col("bx") + F.col("cx")) / 3, "my": (F.col("ay") + F.col("by") + F.col("cy")) / 3})


def locate(points: DataFrame, mesh: Mesh, cell: float | None = None) -> DataFrame:
    """points (id, x, y) with the element that contains each: elements go to the cells of their bounding
    boxes and as periodic images, points to their own cell; one equi-join, three half-planes. On shared
    borders the least element id wins."""
    c = cell or mesh.s
    e = with_bbox(mesh.elements)
    shifts = [-1, 0, 1] if mesh.periodic else [0]
    image = F.array(*[F.struct(F.lit(float(i)).alias("i"), F.lit(float(j)).alias("j")) for i in shifts for j in shifts])
    e = e.withColumn("_s", F.explode(image)).where((F.col("x1") + F.col("_s.i") >= 0) & (F.col("x0") + F.col("_s.i") <= 1) & (F.col("y1") + F.col("_s.j") >= 0) & (F.col("y0") + F.col("_s.j") <= 1))
    cells = lambda a, b, s: F.sequence(F.floor((F.col(a) + F.col(s)) / c).cast("int"), F.floor((F.col(b) + F.col(s)) / c).cast("int"))
    e = e.withColumn("cell_x", F.explode(cells("x0", "x1", "_s.i"))).withColumn("cell_y", F.explode(cells("y0", "y1", "_s.j")))
    p = points.withColumns({"cell_x": F.floor(F.col("x") / c).cast("int"), "cell_y": F.floor(F.col("y") / c).cast("int")})
    j = p.join(e, ["cell_x", "cell_y"])
    X, Y = F.col("x") - F.col("_s.i"), F.col("y") - F.col("_s.j")
    side = lambda a, b: (F.col(f"{b}x") - F.col(f"{a}x")) * (Y - F.col(f"{a}y")) - (F.col(f"{b}y") - F.col(f"{a}y")) * (X - F.col(f"{a}x"))
    inside = j.where((side("a", "b") >= 0) & (side("b", "c") >= 0) & (side("c", "a") >= 0))
    return inside.groupBy("id", "x", "y").agg(F.min("eid").alias("eid"))


def affine(x: Column, y: Column) -> tuple[Column, Column]:
    """(r, t) of a point in its element's coordinates (columns ax .. cy)."""
    ux, uy, vx, vy = F.col("bx") - F.col("ax"), F.col("by") - F.col("ay"), F.col("cx") - F.col("ax"), F.col("cy") - F.col("ay")
    det, dx, dy = ux * vy - uy * vx, x - F.col("ax"), y - F.col("ay")
    return (dx * vy - dy * vx) / det, (dy * ux - dx * uy) / det


def project(mesh: Mesh, f, degree: int, exact: int = 8) -> DataFrame:
    """(eid, coef): the L2 projection of f(x, y) (columns in, column out) to each element's modes. Sums over
    a literal rule and a constant inverse mass matrix, all in one expression per mode; a map."""
    r, t, w = basis.triangle_rule(exact)
    inv, e = basis.inverse_mass(degree), basis.exponents(degree)
    node = F.array(*[F.struct(F.lit(float(a)).alias("r"), F.lit(float(b)).alias("t"), F.array(*[F.lit(float(c * a**i * b**j)) for i, j in e]).alias("m")) for a, b, c in zip(r, t, w, strict=True)])

    def value(q: Column) -> Column:
        x = F.col("ax") + q["r"] * (F.col("bx") - F.col("ax")) + q["t"] * (F.col("cx") - F.col("ax"))
        y = F.col("ay") + q["r"] * (F.col("by") - F.col("ay")) + q["t"] * (F.col("cy") - F.col("ay"))
        return F.transform(q["m"], lambda m: m * f(x, y))

    zero = F.array(*[F.lit(0.0)] * len(e))
    sums = F.aggregate(F.transform(node, value), zero, lambda s, v: F.zip_with(s, v, lambda a, b: a + b))
    rows = F.array(*[F.array(*[F.lit(float(v)) for v in row]) for row in inv])
    coef = F.transform(rows, lambda row: F.aggregate(F.zip_with(row, F.col("_sums"), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v))
    return mesh.elements.select("eid", *FLAT).withColumn("_sums", sums).select("eid", coef.alias("coef"))


def polynomial_modes(mesh: Mesh, terms: dict[tuple[int, int], float], degree: int) -> DataFrame:
    """(eid, coef) of a global polynomial, sum of c x^i y^j, expanded exactly in affine coordinates."""
    e = {m: k for k, m in enumerate(basis.exponents(degree))}

    def multiply(p: dict, q: dict) -> dict:
        out: dict = {}
        for (a, b), c in p.items():
            for (d, f), v in q.items():
                out[a + d, b + f] = out[a + d, b + f] + c * v if (a + d, b + f) in out else c * v
        return out

    line = {v: {(0, 0): F.col(f"a{v}"), (1, 0): F.col(f"b{v}") - F.col(f"a{v}"), (0, 1): F.col(f"c{v}") - F.col(f"a{v}")} for v in "xy"}
    total: dict = {}
    for (i, j), c in terms.items():
        term: dict = {(0, 0): F.lit(float(c))}
        for v, times in (("x", i), ("y", j)):
            for _ in range(times):
                term = multiply(term, line[v])
        for m, v in term.items():
            total[m] = total[m] + v if m in total else v
    coef = [total.get(m, F.lit(0.0)) for m in sorted(e, key=e.get)]
    return mesh.elements.select("eid", F.array(*coef).alias("coef"))


def modes_from_samples(mesh: Mesh, samples: DataFrame, degree: int = 0) -> DataFrame:
    """(eid, coef): samples (id, x, y, value) fall into elements; degree 0 gives their mean, 0 where there
    are none."""
    if degree:
        raise ValueError("samples give means; project a smoother field for higher degrees")
    hits = locate(samples.select("id", "x", "y"), mesh).select("id", "eid").join(samples.select("id", "value"), "id")
    means = hits.groupBy("eid").agg(F.avg("value").alias("v"))
    return mesh.elements.select("eid").join(means, "eid", "left").select("eid", F.array(F.coalesce("v", F.lit(0.0))).alias("coef"))


def modes_asof(modes: DataFrame, times: DataFrame) -> DataFrame:
    """For each row of times (eid, ts) the mode of the latest version (eid, ts, value) not after it: a union
    and the last non-null before each row, one shuffle on eid and no range join."""
    v = modes.select("eid", "ts", "value", F.lit(0).alias("_ask"))
    t = times.select("eid", "ts", F.lit(None).cast("double").alias("value"), F.lit(1).alias("_ask"))
    w = Window.partitionBy("eid").orderBy("ts", "_ask").rowsBetween(Window.unboundedPreceding, 0)
    return v.unionByName(t).withColumn("value", F.last("value", ignorenulls=True).over(w)).where("_ask = 1").select("eid", "ts", "value")
