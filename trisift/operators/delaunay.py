"""Delaunay meshes: repair by rounds of independent edge flips, and triangulation of point sets by tiles."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.mesh import CORNERS, STEP, Mesh, framed, in_circle


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; on one machine, where a session has none, one of our own."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="trisift-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def cut_lineage(df: DataFrame, what: str) -> DataFrame:
    """Writes df once in the folder named by spark.checkpoint.dir (one of our own where a session has none)
    and reads it back: rounds neither grow plans nor are recomputed when an executor is lost."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bad_edges(elements: DataFrame, n: int) -> DataFrame:
    """Edges that fail the in-circle test: the two elements and, in the first one's frame, their quad: the
    edge (p, q) and the corners opposite to it (u in the first, w in the second)."""
    period = n * STEP
    ends = [("a", "b", "c"), ("b", "c", "a"), ("c", "a", "b")]
    corner = lambda x, tag: [F.col(f"{x}gx").alias(f"{tag}x"), F.col(f"{x}gy").alias(f"{tag}y"), F.col(f"{x}v").alias(f"{tag}v")]
    e = elements.select("eid", F.explode(F.array(*[F.struct(*corner(p, "p"), *corner(q, "q"), *corner(o, "o")) for p, q, o in ends])).alias("e")).select("eid", "e.*")
    e = e.withColumns({"lo": F.least("pv", "qv"), "hi": F.greatest("pv", "qv")})
    left, right = e.where("pv < qv").alias("l"), e.where("pv > qv").alias("r")  # neighbours run an edge in opposite directions
    j = left.join(right, (F.col("l.lo") == F.col("r.lo")) & (F.col("l.hi") == F.col("r.hi")))
    # the second frame may lie whole periods away: the shared corner tells how far
    wx, wy = F.col("r.ox") + F.col("l.px") - F.col("r.qx"), F.col("r.oy") + F.col("l.py") - F.col("r.qy")
    quad = [F.col("l.eid").alias("e1"), F.col("r.eid").alias("e2"), *[F.col(f"l.{t}{c}").alias(f"{s}{c}") for t, s in (("p", "p"), ("q", "q"), ("o", "u")) for c in ("x", "y", "v")], wx.alias("wx"), wy.alias("wy"), F.col("r.ov").alias("wv")]
    j = j.select(*quad).where((F.abs(F.col("wx") - F.col("ux")) < period) & (F.abs(F.col("wy") - F.col("uy")) < period))
    p = {t: (F.col(f"{t}x"), F.col(f"{t}y")) for t in "pquw"}
    return j.where(in_circle(p["p"], p["q"], p["u"], p["w"]) > 0)


def repair_flips(elements: DataFrame, n: int, max_rounds: int = 100) -> DataFrame:
    """Flips failing edges until there is none. In a round those edges flip that are the least among the
    failing ones of both their elements, so that no element takes part twice."""
    e = cut_lineage(elements.select("eid", *[f"{x}{c}" for x in "abc" for c in ("gx", "gy", "v")]), "mesh")
    for _ in range(max_rounds):
        bad = cut_lineage(bad_edges(e, n).withColumn("edge", F.struct(F.least("pv", "qv").alias("lo"), F.greatest("pv", "qv").alias("hi"))), "bad")
        if bad.isEmpty():
            return framed(e, n * STEP)
        least = bad.select(F.explode(F.array("e1", "e2")).alias("eid"), "edge").groupBy("eid").agg(F.min("edge").alias("first"))
        chosen = bad.join(least.select(F.col("eid").alias("e1"), F.col("first").alias("f1")), "e1").join(least.select(F.col("eid").alias("e2"), F.col("first").alias("f2")), "e2").where("f1 = edge AND f2 = edge")

        def tri(eid: str, *which: str) -> Column:
            return F.struct(F.col(eid).alias("eid"), *[F.col(f"{w}{c}").alias(f"{x}{g}") for x, w in zip("abc", which, strict=True) for c, g in (("x", "gx"), ("y", "gy"), ("v", "v"))])

        # quad p, w, q, u counter-clockwise: the diagonal p-q becomes u-w
        new = chosen.select(F.explode(F.array(tri("e1", "p", "w", "u"), tri("e2", "w", "q", "u"))).alias("t")).select("t.*")
        e = cut_lineage(e.join(new.select("eid"), "eid", "left_anti").unionByName(new.select(e.columns)), "mesh")
    raise RuntimeError(f"flips did not end in {max_rounds} rounds")


def lawson(tri: np.ndarray, x: np.ndarray, y: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Triangles (rows of three vertices, counter-clockwise) after flips of all inner edges that fail the in-circle
    test, exact for integers. Of four vertices on a circle the one of least rank has the diagonal, so that tied
    triangles are told by their vertices alone. Rounds of flips that share no triangle; after the first
    only triangles near those that changed are looked at."""
    tri, n, look = tri.copy(), len(x), np.arange(len(tri))
    while len(look):
        a, b, o = (np.concatenate([tri[look, (k + s) % 3] for k in range(3)]) for s in range(3))
        owner = np.tile(look, 3)
        code = np.minimum(a, b) * n + np.maximum(a, b)
        order = np.argsort(code, kind="stable")
        same = np.flatnonzero(code[order[1:]] == code[order[:-1]])
        i, j = order[same], order[same + 1]
        p, q, u, w = a[i], b[i], o[i], o[j]
        (ux, uy), (vx, vy), (wx, wy) = ((x[c] - x[w], y[c] - y[w]) for c in (p, q, u))
        su, sv, sw = ux * ux + uy * uy, vx * vx + vy * vy, wx * wx + wy * wy
        det = ux * (vy * sw - wy * sv) - uy * (vx * sw - wx * sv) + su * (vx * wy - wx * vy)
        tied = (det == 0) & (np.minimum(rank[u], rank[w]) < np.minimum(rank[p], rank[q]))
        bad = np.flatnonzero((det > 0) | tied)
        t1, t2, p, q, u, w = owner[i[bad]], owner[j[bad]], p[bad], q[bad], u[bad], w[bad]
        turn = np.argsort(np.arange(len(bad)) * 2654435761 % 4294967291)  # neighbours take no turns in a row
        nth = np.empty(len(bad), np.int64)
        nth[turn] = np.arange(len(bad))
        least = np.full(len(tri), len(bad))
        np.minimum.at(least, t1, nth)
        np.minimum.at(least, t2, nth)
        go = (least[t1] == nth) & (least[t2] == nth)
        tri[t1[go]], tri[t2[go]] = np.stack([p, w, u], 1)[go], np.stack([w, q, u], 1)[go]
        near = np.zeros(n, bool)
        near[tri[np.concatenate([t1, t2])]] = True
        look = np.flatnonzero(near[tri].sum(1) >= 2) if len(bad) else look[:0]
    return tri


def covered(tri: np.ndarray, x: np.ndarray, y: np.ndarray, box: tuple[float, ...]) -> float:
    """How far the triangles surely cover the plane around the box (x0, x1, y0, y1): each edge that only one of them
    has lies as far off one of the box's sides."""
    a, b = (np.concatenate([tri[:, (k + s) % 3] for k in range(3)]) for s in (0, 1))
    _, at, count = np.unique(np.minimum(a, b) * len(x) + np.maximum(a, b), return_index=True, return_counts=True)
    a, b = a[at[count == 1]], b[at[count == 1]]
    off = np.max([box[0] - np.maximum(x[a], x[b]), np.minimum(x[a], x[b]) - box[1], box[2] - np.maximum(y[a], y[b]), np.minimum(y[a], y[b]) - box[3]], axis=0)
    return float(off.min()) if len(off) else float("inf")


#: Lattice steps around a square whose elements its task also repairs.
MARGIN = 12


def repair_squares(elements: DataFrame, n: int, margin: int = MARGIN) -> DataFrame:
    """(tile, i, agx .. cgy, sure) of the Delaunay mesh: a task repairs a square's elements with those around it and
    keeps the triangles whose centroid the square holds, numbered by place. Sure are those whose circle stays in
    what the task surely covers: they are in the whole mesh's Delaunay triangulation, whatever is farther away. Of points on
    one circle the least by place on the torus has the diagonals, in every square. Elements are shuffled once, for each square
    that they are near; no round writes the mesh."""
    from .squares import Square, by_square

    period = n * STEP

    def run(q: Square) -> pd.DataFrame:
        m, (tx, ty) = q.squares, divmod(q.tile, q.squares)
        gx, gy = q.ints[:, 0::2] + q.ex[:, None] * period, q.ints[:, 1::2] + q.ey[:, None] * period
        low = (gx.min(), gy.min())
        codes, tri = np.unique((gx - low[0]) << 32 | (gy - low[1]), return_inverse=True)
        x, y = (codes >> 32) + low[0], (codes & 0xFFFFFFFF) + low[1]
        rank = np.empty(len(x), np.int64)
        rank[np.lexsort((y, x, y % period, x % period))] = np.arange(len(x))
        tri = lawson(tri.reshape(-1, 3), x, y, rank)
        box = (tx * period / m, (tx + 1) * period / m, ty * period / m, (ty + 1) * period / m)
        reach = covered(tri, x, y, box)
        at = [v[tri].sum(1) * m // (3 * period) for v in (x, y)]
        tri = tri[(at[0] == tx) & (at[1] == ty)]
        first = np.argmin(rank[tri], 1)  # corners begin at the least
        tri = tri[np.arange(len(tri))[:, None], (first[:, None] + np.arange(3)) % 3]
        tri = tri[np.lexsort((tri[:, 2], tri[:, 1], tri[:, 0]))]
        (ax, ay), (bx, by), (cx, cy) = ((x[tri[:, k]], y[tri[:, k]]) for k in range(3))
        ux, uy, vx, vy = (v.astype(float) for v in (bx - ax, by - ay, cx - ax, cy - ay))
        d, su, sv = 2 * (ux * vy - uy * vx), ux * ux + uy * uy, vx * vx + vy * vy
        ox, oy = (vy * su - uy * sv) / d, (ux * sv - vx * su) / d
        r = np.hypot(ox, oy) + 1.0  # a unit for rounding
        ox, oy = ox + ax, oy + ay
        sure = (ox - r > box[0] - reach) & (ox + r < box[1] + reach) & (oy - r > box[2] - reach) & (oy + r < box[3] + reach)
        return pd.DataFrame({"tile": q.tile, "i": np.arange(len(tri)), **dict(zip(CORNERS, (ax, ay, bx, by, cx, cy), strict=True)), "sure": sure})

    return by_square(Mesh(elements, n, 0.0), margin / n, run, "tile int, i int, " + ", ".join(f"{c} int" for c in CORNERS) + ", sure boolean")


def triangulate(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Triangles (rows of three indices, counter-clockwise) of a Delaunay triangulation, inserting points one
    by one: triangles whose circle holds the point give way to a fan from it. Points come from left to right, so
    a triangle whose circle ends left of the next one is final and is looked at no more: an insertion costs what
    the front holds (about the root of the points), not all triangles so far."""
    n = len(x)
    span = max(np.ptp(x), np.ptp(y), 1e-9)
    mx, my = x.mean(), y.mean()
    px, py = np.append(x, [mx - 30 * span, mx + 30 * span, mx]), np.append(y, [my - 20 * span, my - 20 * span, my + 40 * span])
    tri = np.array([[n, n + 1, n + 2]])

    def circle(t: np.ndarray) -> np.ndarray:
        ax, ay, bx, by, cx, cy = (v[t[:, k]] for k in range(3) for v in (px, py))
        d = 2 * (ax * (by - cy) + bx * (cy - ay) + cx * (ay - by))
        ux = ((ax * ax + ay * ay) * (by - cy) + (bx * bx + by * by) * (cy - ay) + (cx * cx + cy * cy) * (ay - by)) / d
        uy = ((ax * ax + ay * ay) * (cx - bx) + (bx * bx + by * by) * (ax - cx) + (cx * cx + cy * cy) * (bx - ax)) / d
        return np.stack([ux, uy, (ax - ux) ** 2 + (ay - uy) ** 2], 1)

    final, circles = [], circle(tri)
    for step, i in enumerate(np.lexsort((y, x))):
        if step % 16 == 0:
            done = (px[i] > circles[:, 0]) & ((px[i] - circles[:, 0]) ** 2 >= circles[:, 2])
            final.append(tri[done])
            tri, circles = tri[~done], circles[~done]
        hit = (px[i] - circles[:, 0]) ** 2 + (py[i] - circles[:, 1]) ** 2 < circles[:, 2] * (1 - 1e-12)
        gone = tri[hit]
        e = np.concatenate([gone[:, [0, 1]], gone[:, [1, 2]], gone[:, [2, 0]]])
        known = {(a, b) for a, b in e.tolist()}
        rim = np.array([(a, b) for a, b in e.tolist() if (b, a) not in known], int).reshape(-1, 2)
        new = np.concatenate([rim, np.full((len(rim), 1), i)], 1)
        area = (px[new[:, 1]] - px[new[:, 0]]) * (py[i] - py[new[:, 0]]) - (px[i] - px[new[:, 0]]) * (py[new[:, 1]] - py[new[:, 0]])
        new = new[area > 0]
        tri, circles = np.concatenate([tri[~hit], new]), np.concatenate([circles[~hit], circle(new)])
    tri = np.concatenate([*final, tri])
    return tri[(tri < n).all(1)]


def delaunay_tiles(points: DataFrame, tile: float, margin: float) -> DataFrame:
    """Elements (av, bv, cv, ax .. cy) of the Delaunay triangulation of points (id, x, y), tile by tile. A tile
    triangulates its own points and those within the margin, and keeps the triangles whose circle's centre it
    holds and whose circle stays within the margin; those (near the hull, or in gaps) whose circle doesn't
    are left out, so a caller widens the margin until the count stops growing. One shuffle of the points."""
    reach = lambda c: F.explode(F.sequence(F.floor((F.col(c) - margin) / tile).cast("int"), F.floor((F.col(c) + margin) / tile).cast("int")))
    p = points.select("id", "x", "y").withColumn("tx", reach("x")).withColumn("ty", reach("y"))

    def solve(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        x, y, v = (pdf[c].to_numpy() for c in ("x", "y", "id"))
        cols = ["av", "bv", "cv", "ax", "ay", "bx", "by", "cx", "cy"]
        if len(x) < 3:
            return pd.DataFrame({c: [] for c in cols})
        t = triangulate(x, y)
        ax, ay, bx, by, cx, cy = (w[t[:, k]] for k in range(3) for w in (x, y))
        d = 2 * (ax * (by - cy) + bx * (cy - ay) + cx * (ay - by))
        ux = ((ax * ax + ay * ay) * (by - cy) + (bx * bx + by * by) * (cy - ay) + (cx * cx + cy * cy) * (ay - by)) / d
        uy = ((ax * ax + ay * ay) * (cx - bx) + (bx * bx + by * by) * (ax - cx) + (cx * cx + cy * cy) * (bx - ax)) / d
        r = np.hypot(ax - ux, ay - uy)
        x0, y0 = key[0] * tile, key[1] * tile
        own = (np.floor(ux / tile) == key[0]) & (np.floor(uy / tile) == key[1])
        within = (ux - r > x0 - margin) & (ux + r < x0 + tile + margin) & (uy - r > y0 - margin) & (uy + r < y0 + tile + margin)
        k = own & within
        return pd.DataFrame(dict(zip(cols, [v[t[k, 0]], v[t[k, 1]], v[t[k, 2]], ax[k], ay[k], bx[k], by[k], cx[k], cy[k]], strict=True)))

    return p.groupBy("tx", "ty").applyInPandas(solve, "av long, bv long, cv long, ax double, ay double, bx double, by double, cx double, cy double")
