"""Generic stencils over grid points: buffered, in place, iterated; and some of their uses.

Neighbours are the points within a radius (a square box), on the torus. Buffered rounds read one version and
write the next. In-place rounds update tiles of even and odd cells in four colours one after another, each
colour reading what the ones before it wrote; tiles of one colour are farther apart than the radius, and
within a tile all points read the values from before its turn.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .delaunay import cut_lineage


def neighbours(points: DataFrame, radius: float, periodic: bool = True) -> DataFrame:
    """(pid, nid, dx, dy): all points within the radius of each, itself included, by one equi-join on cells."""
    shifts = [-1, 0, 1] if periodic else [0]
    image = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in shifts for j in shifts])
    at = lambda c: F.floor(c / radius).cast("int")
    stored = points.select(F.col("pid").alias("nid"), "x", "y", F.explode(image).alias("_g")).select("nid", (F.col("x") + F.col("_g.i")).alias("nx"), (F.col("y") + F.col("_g.j")).alias("ny"))
    stored = stored.where((F.col("nx") >= -radius) & (F.col("nx") <= 1 + radius) & (F.col("ny") >= -radius) & (F.col("ny") <= 1 + radius)).withColumns({"cx": at(F.col("nx")), "cy": at(F.col("ny"))})
    ring = lambda c: F.explode(F.sequence(at(F.col(c)) - 1, at(F.col(c)) + 1))
    asked = points.select("pid", "x", "y").withColumn("cx", ring("x")).withColumn("cy", ring("y"))
    j = asked.join(stored, ["cx", "cy"]).withColumns({"dx": F.col("nx") - F.col("x"), "dy": F.col("ny") - F.col("y")})
    return j.where((F.abs("dx") <= radius) & (F.abs("dy") <= radius)).select("pid", "nid", "dx", "dy")


def apply_stencil(field: DataFrame, near: DataFrame, value: Column | str, name: str = "v") -> DataFrame:
    """(pid, v): value is an aggregate (a column, or SQL) over a point's neighbours, of nv (their
    value), dx, dy."""
    return near.join(field.select(F.col("pid").alias("nid"), F.col("v").alias("nv")), "nid").groupBy("pid").agg((F.expr(value) if isinstance(value, str) else value).alias(name))


#: The whole-numbered mean of the neighbours, in SQL.
MEAN = "sum(nv) DIV count(*)"


def iterate(field: DataFrame, near: DataFrame, steps: int, value: Column | str = MEAN) -> DataFrame:
    """(pid, v) after buffered rounds; each is written, so that plans don't grow."""
    for _ in range(steps):
        field = cut_lineage(apply_stencil(field, near, value), "round")
    return field


def in_place(field: DataFrame, points: DataFrame, near: DataFrame, radius: float, value: Column | str = MEAN) -> DataFrame:
    """(pid, v) after one round in place. Cells are of an even number to a side, and not below the radius."""
    m = int(1 / radius) // 2 * 2
    if m < 2:
        raise ValueError("the radius leaves no two cells to a side")
    tile = lambda c: F.pmod(F.least(F.floor(F.col(c) * m), F.lit(m - 1)), F.lit(2))
    colour = points.select("pid", (tile("x") * 2 + tile("y")).cast("int").alias("colour"))
    for k in range(4):
        own = colour.where(F.col("colour") == k).select("pid")
        new = apply_stencil(field, near.join(own, "pid"), value, "_new")
        field = cut_lineage(field.join(new, "pid", "left").select("pid", F.coalesce("_new", "v").alias("v")), "colour")
    return field


def smoothness_weights(field: DataFrame, near: DataFrame, eps: float = 1e-6) -> DataFrame:
    """(pid, weight): a non-oscillatory reconstruction's weight of each neighbourhood, the less the more its
    values vary."""
    return apply_stencil(field, near, 1 / F.pow(F.lit(eps) + F.var_pop("nv"), 2), "weight")


def band_redistance(field: DataFrame, near: DataFrame) -> DataFrame:
    """(pid, v): signed distance to the nearest neighbour of the other sign, for a level set's narrow band;
    points without one in reach are left out."""
    mine = near.join(field.select("pid", F.col("v").alias("own")), "pid")
    j = mine.join(field.select(F.col("pid").alias("nid"), F.col("v").alias("nv")), "nid").where("nv * own < 0")
    return j.groupBy("pid").agg((F.signum(F.first("own")) * F.min(F.sqrt(F.col("dx") * F.col("dx") + F.col("dy") * F.col("dy")))).alias("v"))


def rbf_fd_laplacian(field: DataFrame, near: DataFrame) -> DataFrame:
    """(pid, v): the Laplacian by radial-basis finite differences: each neighbourhood's weights solve a small
    system of cubic distances with a quadratic polynomial tail."""
    j = near.join(field.select(F.col("pid").alias("nid"), F.col("v").alias("nv")), "nid").select("pid", "dx", "dy", "nv")

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        x, y, v = (pdf[c].to_numpy() for c in ("dx", "dy", "nv"))
        h = max(np.abs(x).max(), np.abs(y).max(), 1e-12)
        x, y = x / h, y / h
        p = np.stack([np.ones_like(x), x, y, x * x, x * y, y * y], 1)
        if len(x) < p.shape[1]:
            return pd.DataFrame({"pid": pdf["pid"].iloc[:1], "v": [np.nan]})
        r = np.hypot(x[:, None] - x[None], y[:, None] - y[None])
        a = np.block([[r**3, p], [p.T, np.zeros((6, 6))]])
        b = np.concatenate([9 * np.hypot(x, y), [0, 0, 0, 2, 0, 2]])
        w = np.linalg.lstsq(a, b, rcond=None)[0][: len(x)]
        return pd.DataFrame({"pid": pdf["pid"].iloc[:1], "v": [float(w @ v) / h**2]})

    return j.groupBy("pid").applyInPandas(solve, "pid long, v double")


def any_stencil(field: DataFrame, near: DataFrame, f: Callable[[pd.DataFrame], float]) -> DataFrame:
    """(pid, v) of a caller's function of a neighbourhood's rows (dx, dy, nv): the gather form, for stencils
    that are no sums."""
    j = near.join(field.select(F.col("pid").alias("nid"), F.col("v").alias("nv")), "nid").select("pid", "dx", "dy", "nv")
    return j.groupBy("pid").applyInPandas(lambda pdf: pd.DataFrame({"pid": pdf["pid"].iloc[:1], "v": [float(f(pdf))]}), "pid long, v double")
