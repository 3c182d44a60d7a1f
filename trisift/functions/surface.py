"""The engine's functions for SQL users: scalar functions, an aggregate, table functions."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, StructType

from . import clip
from .kernel import piece_array


@pandas_udf(DoubleType())
def kernel_value_udf(t: pd.Series, k: pd.Series) -> pd.Series:
    """K(t) of degree k."""
    out = np.zeros(len(t))
    for d in k.unique():
        p, half, rows = piece_array(int(d)), (3 * int(d) + 1) / 2, (k == d).to_numpy()
        z = t.to_numpy()[rows] + half
        j = np.floor(z).astype(int)
        ok = (j >= 0) & (j < len(p))
        v = np.zeros(len(z))
        for c in range(p.shape[1] - 1, -1, -1):
            v[ok] = v[ok] * (z[ok] - j[ok]) + p[j[ok], c]
        out[rows] = v
    return pd.Series(out)


@pandas_udf(DoubleType())
def clip_area_udf(ax: pd.Series, ay: pd.Series, bx: pd.Series, by: pd.Series, cx: pd.Series, cy: pd.Series, x0: pd.Series, y0: pd.Series, x1: pd.Series, y1: pd.Series) -> pd.Series:
    """Area of a triangle within a box."""
    x, y, n = clip.clip_box(np.stack([ax, bx, cx], 1), np.stack([ay, by, cy], 1), np.full(len(ax), 3), x0.to_numpy(), y0.to_numpy(), x1.to_numpy(), y1.to_numpy())
    row, tx, ty = clip.fan(x, y, n, 0.0)
    return pd.Series(np.bincount(row, weights=clip.doubled_area(tx, ty), minlength=len(ax)) / 2)


@pandas_udf(DoubleType())
def exact_sum(v: pd.Series) -> float:
    """A group's sum without rounding errors but the last: the same whatever the order of its rows."""
    return math.fsum(v.dropna())


_CELL = StructType().add("cell_x", IntegerType()).add("cell_y", IntegerType())
_REGION = StructType()
for _c in ("i", "j", "n"):
    _REGION.add(_c, IntegerType())
for _c in ("x0", "y0", "x1", "y1", "x2", "y2"):
    _REGION.add(_c, DoubleType())


@udtf(returnType=_CELL)
class GridCells:
    """The cells of width c that a box touches."""

    def eval(self, x0: float, y0: float, x1: float, y1: float, c: float) -> Iterator[tuple[int, int]]:
        for i in range(math.floor(x0 / c), math.floor(x1 / c) + 1):
            for j in range(math.floor(y0 / c), math.floor(y1 / c) + 1):
                yield i, j


@udtf(returnType=_REGION)
class StencilRegions:
    """The triangles into which the stencil of degree k and scale h at (px, py) cuts an element."""

    def eval(self, px: float, py: float, ax: float, ay: float, bx: float, by: float, cx: float, cy: float, k: int, h: float) -> Iterator[tuple]:
        half, m = (3 * k + 1) / 2, 3 * k + 1
        x, y = (np.array([[ax, bx, cx]]) - px) / h, (np.array([[ay, by, cy]]) - py) / h
        for i in range(max(0, math.floor(x.min() + half)), min(m - 1, math.floor(x.max() + half)) + 1):
            for j in range(max(0, math.floor(y.min() + half)), min(m - 1, math.floor(y.max() + half)) + 1):
                u, v, n = clip.clip_box(x, y, np.array([3]), np.array([i - half]), np.array([j - half]), np.array([i + 1 - half]), np.array([j + 1 - half]))
                _, tx, ty = clip.fan(u, v, n)
                for q in range(len(tx)):
                    yield i, j, q, *(float(w) for p in zip(px + h * tx[q], py + h * ty[q], strict=True) for w in p)


def register_all(spark: SparkSession) -> None:
    """kernel_value(t, k), clip_area(ax .. cy, x0, y0, x1, y1), exact_sum(v), grid_cells(..), stencil_regions(..)."""
    spark.udf.register("kernel_value", kernel_value_udf)
    spark.udf.register("clip_area", clip_area_udf)
    spark.udf.register("exact_sum", exact_sum)
    spark.udtf.register("grid_cells", GridCells)
    spark.udtf.register("stencil_regions", StencilRegions)


def stencil_regions_table(pairs, k: int, h: float):
    """(pid, eid, i, j, n, x0 .. y2) of pairs (pid, eid, x, y, ax .. cy): a lateral call of the table function."""
    spark = pairs.sparkSession
    register_all(spark)
    pairs.createOrReplaceTempView("_pairs")
    return spark.sql(f"SELECT pid, eid, r.* FROM _pairs, LATERAL stencil_regions(x, y, ax, ay, bx, by, cx, cy, {k}, CAST({h!r} AS DOUBLE)) r").withColumn("area", F.abs((F.col("x1") - F.col("x0")) * (F.col("y2") - F.col("y0")) - (F.col("x2") - F.col("x0")) * (F.col("y1") - F.col("y0"))) / 2)
