"""Triangle meshes on the unit torus (or square) from tables of sites.

Sites sit on an integer lattice of 1024 units per lattice step, so that orientation and in-circle tests
are exact in 64-bit integers. Elements carry their corners' lattice coordinates in one unwrapped frame,
shifted by whole periods so that the centroid lies in [0, 1), and the same as doubles.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import isqrt

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import basis

STEP = 1024
#: Strips into which a mesh's quads are dealt.
STRIPS = 400
#: The corners of a lattice quad, counter-clockwise, in lattice steps.
CYCLE = ((0, 0), (1, 0), (1, 1), (0, 1))
#: Makes lattice coordinates positive where two share a number.
SHIFT = 1 << 20
CORNERS = ("agx", "agy", "bgx", "bgy", "cgx", "cgy")
FLAT = ("ax", "ay", "bx", "by", "cx", "cy")


@dataclass
class Mesh:
    """Elements (eid, agx .. cgy, ax .. cy), the lattice size n, the longest edge s, whether it wraps; held: what
    of it is cached."""

    elements: DataFrame
    n: int
    s: float
    periodic: bool = True
    held: DataFrame | None = None

    def release(self) -> None:
        (self.elements if self.held is None else self.held).unpersist()

    @property
    def period(self) -> int:
        return self.n * STEP


def cents(v: str) -> Column:
    return F.floor(F.col(v) * 100 + 0.5).cast("long")


def displacement() -> tuple[Column, Column]:
    """What an order adds to its site's displacement in either direction."""
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    return cents("o_totalprice"), day * 131 + F.col("o_custkey") * 17


def site_key(n: int) -> Column:
    return F.pmod(F.col("o_orderkey").cast("long"), F.lit(n * n).cast("long"))


def order_sites(orders: DataFrame, n: int) -> DataFrame:
    """(key, i, j, gx, gy) of the n x n lattice: each order belongs to the site of its key modulo n^2, which is
    displaced by what its orders' prices, dates and customers give together, -256..255 units. All orders
    count, however coarse the lattice."""
    v, w = displacement()
    own = orders.select(site_key(n).alias("key"), v.alias("v"), w.alias("w")).groupBy("key").agg(F.sum("v").alias("v"), F.sum("w").alias("w"))
    jx, jy = ((F.pmod(F.col(c), F.lit(512)) - 256).cast("long") for c in ("v", "w"))
    return own.select("key", jx.alias("jx"), jy.alias("jy")).transform(lambda d: lattice(d, n))


def line_site() -> Column:
    return (F.col("l_orderkey") * 7 + F.col("l_linenumber") - 1).cast("long")


def line_sites(lineitem: DataFrame, n: int) -> DataFrame:
    """The same of an n x n lattice from order lines, for the largest class; a site without lines stays put."""
    own = lineitem.select(line_site().alias("key"), cents("l_extendedprice").alias("v"), F.col("l_partkey").cast("long").alias("w")).where(F.col("key") < n * n).groupBy("key").agg(F.sum("v").alias("v"), F.sum("w").alias("w"))
    every = lineitem.sparkSession.range(n * n).select(F.col("id").alias("key"))
    jx, jy = (F.coalesce(F.pmod(F.col(c), F.lit(512)) - 256, F.lit(0)).cast("long") for c in ("v", "w"))
    return every.join(own, "key", "left").select("key", jx.alias("jx"), jy.alias("jy")).transform(lambda d: lattice(d, n))


def lattice(sites: DataFrame, n: int) -> DataFrame:
    i, j = F.floor(F.col("key") / n).cast("long"), F.pmod(F.col("key"), F.lit(n)).cast("long")
    return sites.select("key", i.alias("i"), j.alias("j"), (i * STEP + F.col("jx")).alias("gx"), (j * STEP + F.col("jy")).alias("gy"))


def structured_sites(spark: SparkSession, n: int) -> DataFrame:
    zero = F.lit(0).cast("long")
    return spark.range(n * n).select(F.col("id").alias("key"), zero.alias("jx"), zero.alias("jy")).transform(lambda d: lattice(d, n))


def graded(sites: DataFrame, n: int, beta: float = 1.0) -> DataFrame:
    """Sites moved by the periodic, monotone map z + beta z (1 - z) (1 - 2 z) of each axis."""

    def axis(c: str) -> Column:
        z = F.col(c) / F.lit(float(n * STEP))
        whole = F.floor(z)
        f = z - whole
        return F.floor((whole + (f + F.lit(beta) * f * (1 - f) * (1 - 2 * f))) * F.lit(float(n * STEP)) + 0.5).cast("long")

    return sites.withColumn("gx", axis("gx")).withColumn("gy", axis("gy"))


def in_circle(a: tuple, b: tuple, c: tuple, d: tuple) -> Column:
    """Positive if d lies inside the circle through a, b, c (counter-clockwise); exact on the lattice."""
    (ux, uy), (vx, vy), (wx, wy) = (((p[0] - d[0]), (p[1] - d[1])) for p in (a, b, c))
    su, sv, sw = ux * ux + uy * uy, vx * vx + vy * vy, wx * wx + wy * wy
    return ux * (vy * sw - wy * sv) - uy * (vx * sw - wx * sv) + su * (vx * wy - wx * vy)


def split_quads(sites: DataFrame, n: int, periodic: bool = True, ids: bool = False) -> DataFrame:
    """Two elements for each lattice quad, cut along its Delaunay diagonal. Each site goes to the four quads
    it is a corner of, with the period added where they wrap: one aggregation, no join."""
    period = n * STEP
    role = F.explode(F.array(*[F.struct(F.lit(r).alias("r"), F.lit(di).alias("di"), F.lit(dj).alias("dj")) for r, (di, dj) in enumerate(CYCLE)]))
    s = sites.select("i", "j", "gx", "gy", role.alias("_c"))
    qi, qj = F.col("i") - F.col("_c.di"), F.col("j") - F.col("_c.dj")
    if periodic:
        s = s.select((F.pmod(qi, F.lit(n)) * n + F.pmod(qj, F.lit(n))).alias("quad"), F.col("_c.r").alias("r"), (F.col("gx") + F.when(qi < 0, period).otherwise(0)).alias("gx"), (F.col("gy") + F.when(qj < 0, period).otherwise(0)).alias("gy"))
    else:
        s = s.where((qi >= 0) & (qi < n) & (qj >= 0) & (qj < n)).select((qi * n + qj).alias("quad"), F.col("_c.r").alias("r"), "gx", "gy")
    # a corner is one number in the shuffle; its site's key is told by the quad
    s = s.select("quad", "r", (F.shiftleft(F.col("gx") + SHIFT, 32) + F.col("gy") + SHIFT).alias("at"))
    # strips of quads stay together, so that what is counted by cell later has few cells in each task
    s = s.withColumn("strip", F.floor(F.col("quad") / (n * max(1, n // STRIPS))).cast("int")).repartition("strip")
    q = s.groupBy("strip", "quad").agg(*[F.max(F.when(F.col("r") == r, F.col("at"))).alias(name) for r, name in enumerate("abcd")])
    m = n if periodic else n + 1
    i, j = F.floor(F.col("quad") / n).cast("long"), F.pmod("quad", F.lit(n))
    key = lambda di, dj: F.pmod(i + di, F.lit(m)) * m + F.pmod(j + dj, F.lit(m))
    q = q.select("quad", *[f for x, (di, dj) in zip("abcd", CYCLE, strict=True) for f in ((F.shiftright(x, 32) - SHIFT).alias(f"{x}gx"), (F.col(x).bitwiseAND(F.lit((1 << 32) - 1)) - SHIFT).alias(f"{x}gy"), key(di, dj).alias(f"{x}key"))])
    corner = {x: (F.col(f"{x}gx"), F.col(f"{x}gy"), F.col(f"{x}key")) for x in "abcd"}
    along = in_circle(*(corner[x][:2] for x in "abcd")) <= 0

    def tri(*which: str) -> Column:
        return F.struct(*[c.alias(f"{x}{f}") for x, w in zip("abc", which, strict=True) for c, f in zip(corner[w], ("gx", "gy", "v"), strict=True)])

    both = F.when(along, F.array(tri("a", "b", "c"), tri("a", "c", "d"))).otherwise(F.array(tri("a", "b", "d"), tri("b", "c", "d")))
    e = q.select("quad", F.posexplode(both).alias("k", "t")).select((F.col("quad") * 2 + F.col("k")).alias("eid"), "t.*")
    e = framed(e, period) if periodic else flat(e, period)
    return e if ids else e.drop("av", "bv", "cv")


def framed(elements: DataFrame, period: int) -> DataFrame:
    """Shifts each element by whole periods so that its centroid lies in [0, 1), and adds the doubles."""
    off = {c: F.floor((F.col(f"ag{c}") + F.col(f"bg{c}") + F.col(f"cg{c}")) / F.lit(3.0 * period)).cast("long") * period for c in "xy"}
    e = elements.withColumns({"_ox": off["x"], "_oy": off["y"]})
    e = e.withColumns({c: F.col(c) - F.col("_ox" if c.endswith("x") else "_oy") for c in CORNERS}).drop("_ox", "_oy")
    return flat(e, period)


def flat(elements: DataFrame, period: int) -> DataFrame:
    return elements.withColumns({c: F.col(g) / F.lit(float(period)) for c, g in zip(FLAT, CORNERS, strict=True)})


def bounded_sites(orders: DataFrame, n: int) -> DataFrame:
    """(n+1) x (n+1) sites on the closed square: those of its border stay on it."""
    m = n + 1
    s = order_sites(orders, m)
    pin = lambda c, g: F.when(F.col(c) == 0, 0).when(F.col(c) == n, n * STEP).otherwise(F.col(g)).cast("long")
    return s.withColumn("gx", pin("i", "gx")).withColumn("gy", pin("j", "gy"))


def edge_lengths2(elements: DataFrame) -> list[Column]:
    p = [("agx", "agy"), ("bgx", "bgy"), ("cgx", "cgy")]
    return [(F.col(a[0]) - F.col(b[0])) * (F.col(a[0]) - F.col(b[0])) + (F.col(a[1]) - F.col(b[1])) * (F.col(a[1]) - F.col(b[1])) for a, b in ((p[0], p[1]), (p[1], p[2]), (p[2], p[0]))]


def doubled_area() -> Column:
    return (F.col("bgx") - F.col("agx")) * (F.col("cgy") - F.col("agy")) - (F.col("cgx") - F.col("agx")) * (F.col("bgy") - F.col("agy"))


def longest_edge(elements: DataFrame, period: int) -> float:
    """The longest edge of all elements: one aggregation, one number to the driver, which the choice of
    cells needs."""
    return elements.agg((F.sqrt(F.max(F.greatest(*edge_lengths2(elements))).cast("double")) / F.lit(float(period))).alias("s")).first()["s"]


def lattice_size(orders: DataFrame) -> int:
    """Size of the largest square lattice that the table of orders fills, whatever its size."""
    return isqrt(orders.count())


def line_lattice(lineitem: DataFrame) -> int:
    """Size of the smallest square lattice on which every order line has a site."""
    most = lineitem.agg(F.max(line_site())).first()[0]
    return 1 if most is None else isqrt(most) + 1


def build(sites: DataFrame, n: int, periodic: bool = True, repair: bool = False) -> Mesh:
    if repair:
        return repaired(split_quads(sites, n), n)
    elements = split_quads(sites, n, periodic)
    # lattice coordinates are held as 32-bit integers, the rest follows from them: a third of the memory
    held = elements.select("eid", *[F.col(c).cast("int").alias(c) for c in CORNERS]).cache()
    elements = flat(held.withColumns({c: F.col(c).cast("long") for c in CORNERS}), n * STEP)
    return Mesh(elements, n, longest_edge(elements, n * STEP), periodic, held)


def repaired(elements: DataFrame, n: int) -> Mesh:
    """The Delaunay mesh of a periodic mesh's sites, repaired in squares; ids follow the squares. Where a triangle
    isn't sure the squares' margin is doubled."""
    from ..operators.delaunay import MARGIN, repair_squares

    period, margin = n * STEP, MARGIN
    while True:
        held = repair_squares(elements, n, margin).cache()
        wide = held.withColumns({c: F.col(c).cast("long") for c in CORNERS})
        found = wide.groupBy("tile").agg(F.count("*").alias("count"), F.count_if(~F.col("sure")).alias("unsure"), F.max(F.greatest(*edge_lengths2(wide))).alias("longest2"), F.sum(doubled_area()).alias("area2")).orderBy("tile").collect()  # a row for each square
        if not sum(r["unsure"] for r in found):
            break
        held.unpersist()
        if margin > 2 * n:
            raise RuntimeError("not every triangle could be told to be a Delaunay triangle")
        margin *= 2
    if sum(r["count"] for r in found) != 2 * n * n or sum(r["area2"] for r in found) != 2 * period * period:
        raise RuntimeError("the squares' triangles don't make up the mesh")
    before, rows = 0, []
    for r in found:
        rows.append((r["tile"], before))
        before += r["count"]
    table = F.broadcast(elements.sparkSession.createDataFrame(rows, "tile int, before long"))
    e = flat(wide.join(table, "tile").select((F.col("before") + F.col("i")).alias("eid"), *CORNERS), period)
    return Mesh(e, n, max(r["longest2"] for r in found) ** 0.5 / period, True, held)


def mesh_class(spark: SparkSession, sf_dir: str, n: int | None = None, variance: str = "LV", beta: float = 1.0, repair: bool = False) -> Mesh:
    """The periodic mesh of an n x n lattice: low variance, or graded for high variance (repaired to a
    Delaunay mesh if asked)."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_totalprice", "o_orderdate", "o_custkey")
    whole = lattice_size(orders)
    n = n or whole
    if n > whole:
        raise ValueError(f"the table has fewer than the {n * n} orders that a lattice of {n} needs")
    sites = order_sites(orders, n)
    return build(graded(sites, n, beta) if variance == "HV" else sites, n, repair=repair)


def grid_points(mesh: Mesh, degree: int, rule: list[tuple[float, float, float]] | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """(pid, eid, node, x, y, wq): an element's grid points, wrapped into the unit square; a map over the
    elements (a dozen literal nodes are exploded, nothing is joined). `keep`: columns of the elements to carry."""
    rule = rule or basis.grid_rule(degree)
    nodes = F.array(*[F.struct(F.lit(k).alias("node"), F.lit(r).alias("r"), F.lit(t).alias("t"), F.lit(w).alias("w")) for k, (r, t, w) in enumerate(rule)])
    p = mesh.elements.select("eid", *FLAT, *keep, F.explode(nodes).alias("q"))
    at = lambda a, b, c: F.col(a) + F.col("q.r") * (F.col(b) - F.col(a)) + F.col("q.t") * (F.col(c) - F.col(a))
    x, y = at("ax", "bx", "cx"), at("ay", "by", "cy")
    if mesh.periodic:
        x, y = x - F.floor(x), y - F.floor(y)
    return p.select((F.col("eid") * len(rule) + F.col("q.node")).alias("pid"), "eid", F.col("q.node").alias("node"), x.alias("x"), y.alias("y"), F.col("q.w").alias("wq"), *keep)


# ---- the same in DuckDB SQL, for the oracles ----


def sql_mesh(variance: str = "LV", size: str | None = None) -> str:
    """CTEs p (n, period), sites, elements `el`, `sc` (s) of the mesh before repair."""
    size = size or "floor(sqrt(count(*)))"
    size = f"max({size})" if size.isdigit() else size  # one row, whatever the size says
    grade = lambda g: f"CAST(floor((floor({g} / period::DOUBLE) + (({g} / period::DOUBLE - floor({g} / period::DOUBLE)) + 1.0::DOUBLE * ({g} / period::DOUBLE - floor({g} / period::DOUBLE)) * (1 - ({g} / period::DOUBLE - floor({g} / period::DOUBLE))) * (1 - 2 * ({g} / period::DOUBLE - floor({g} / period::DOUBLE))))) * period::DOUBLE + 0.5) AS BIGINT)"
    gx, gy = (grade("gx0"), grade("gy0")) if variance == "HV" else ("gx0", "gy0")
    table = "orders"
    if variance == "LINE":
        table, size = "lineitem", "floor(sqrt(max(l_orderkey * 7 + l_linenumber - 1))) + 1"
        sites = """SELECT key, key // n AS i, key % n AS j, n, period, (key // n) * 1024 + coalesce(v % 512 - 256, 0) AS gx0, (key % n) * 1024 + coalesce(w % 512 - 256, 0) AS gy0
  FROM (SELECT n, period, unnest(range(0, n * n)) AS key FROM p) LEFT JOIN
       (SELECT l_orderkey * 7 + l_linenumber - 1 AS key, sum(CAST(floor(l_extendedprice * 100 + 0.5) AS BIGINT))::BIGINT AS v, sum(l_partkey)::BIGINT AS w FROM lineitem GROUP BY 1) USING (key)"""
    elif variance == "ST":
        sites = "SELECT key, key // n AS i, key % n AS j, n, period, (key // n) * 1024 AS gx0, (key % n) * 1024 AS gy0 FROM p, range(0, (SELECT n * n FROM p)) AS r(key)"
    else:
        sites = """SELECT key, key // n AS i, key % n AS j, n, period, (key // n) * 1024 + v % 512 - 256 AS gx0, (key % n) * 1024 + w % 512 - 256 AS gy0
  FROM (SELECT o_orderkey % (n * n) AS key, n, period, sum(CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT))::BIGINT AS v,
               sum(date_diff('day', DATE '1970-01-01', o_orderdate::DATE) * 131 + o_custkey * 17)::BIGINT AS w FROM orders, p GROUP BY ALL)"""
    det = "ux * (vy * sw - wy * sv) - uy * (vx * sw - wx * sv) + su * (vx * wy - wx * vy)"
    return f"""
p AS (SELECT n, n * 1024 AS period FROM (SELECT ({size})::BIGINT AS n FROM {table})),
sites0 AS ({sites}),
sites AS (SELECT key, i, j, n, period, {gx} AS gx, {gy} AS gy FROM sites0),
quad AS (
  SELECT a.key AS quad, a.n, a.period, a.gx AS ax0, a.gy AS ay0,
         b.gx + CASE WHEN a.i + 1 = a.n THEN a.period ELSE 0 END AS bx0, b.gy AS by0,
         c.gx + CASE WHEN a.i + 1 = a.n THEN a.period ELSE 0 END AS cx0, c.gy + CASE WHEN a.j + 1 = a.n THEN a.period ELSE 0 END AS cy0,
         d.gx AS dx0, d.gy + CASE WHEN a.j + 1 = a.n THEN a.period ELSE 0 END AS dy0
  FROM sites a JOIN sites b ON b.i = (a.i + 1) % a.n AND b.j = a.j
  JOIN sites c ON c.i = (a.i + 1) % a.n AND c.j = (a.j + 1) % a.n
  JOIN sites d ON d.i = a.i AND d.j = (a.j + 1) % a.n),
side AS (
  SELECT *, {det} <= 0 AS along FROM (
    SELECT *, ux * ux + uy * uy AS su, vx * vx + vy * vy AS sv, wx * wx + wy * wy AS sw FROM (
      SELECT *, ax0 - dx0 AS ux, ay0 - dy0 AS uy, bx0 - dx0 AS vx, by0 - dy0 AS vy, cx0 - dx0 AS wx, cy0 - dy0 AS wy FROM quad))),
tri AS (
  SELECT quad * 2 AS eid, period, ax0 AS agx, ay0 AS agy, bx0 AS bgx, by0 AS bgy,
         CASE WHEN along THEN cx0 ELSE dx0 END AS cgx, CASE WHEN along THEN cy0 ELSE dy0 END AS cgy FROM side
  UNION ALL
  SELECT quad * 2 + 1, period, CASE WHEN along THEN ax0 ELSE bx0 END, CASE WHEN along THEN ay0 ELSE by0 END, cx0, cy0, dx0, dy0 FROM side WHERE NOT along
  UNION ALL
  SELECT quad * 2 + 1, period, ax0, ay0, cx0, cy0, dx0, dy0 FROM side WHERE along),
off AS (SELECT *, CAST(floor((agx + bgx + cgx) / (3.0::DOUBLE * period)) AS BIGINT) * period AS ox, CAST(floor((agy + bgy + cgy) / (3.0::DOUBLE * period)) AS BIGINT) * period AS oy FROM tri),
el AS (
  SELECT eid, period, agx - ox AS agx, agy - oy AS agy, bgx - ox AS bgx, bgy - oy AS bgy, cgx - ox AS cgx, cgy - oy AS cgy,
         (agx - ox) / period::DOUBLE AS ax, (agy - oy) / period::DOUBLE AS ay, (bgx - ox) / period::DOUBLE AS bx, (bgy - oy) / period::DOUBLE AS by,
         (cgx - ox) / period::DOUBLE AS cx, (cgy - oy) / period::DOUBLE AS cy FROM off),
len AS (
  SELECT *, greatest((agx - bgx) * (agx - bgx) + (agy - bgy) * (agy - bgy), (bgx - cgx) * (bgx - cgx) + (bgy - cgy) * (bgy - cgy),
                     (cgx - agx) * (cgx - agx) + (cgy - agy) * (cgy - agy)) AS longest2 FROM el),
sc AS (SELECT sqrt(max(longest2)::DOUBLE) / max(period)::DOUBLE AS s FROM len)"""


def sql_points(degree: int = 1) -> str:
    """CTE pts (pid, eid, node, x, y, wq); follows sql_mesh."""
    rule = basis.grid_rule(degree)
    values = ", ".join(f"({k}, {r!r}::DOUBLE, {t!r}::DOUBLE, {w!r}::DOUBLE)" for k, (r, t, w) in enumerate(rule))
    return f"""
rule(node, r, t, w) AS (VALUES {values}),
pts0 AS (SELECT eid * {len(rule)} + node AS pid, eid, node, ax + r * (bx - ax) + t * (cx - ax) AS x, ay + r * (by - ay) + t * (cy - ay) AS y, w AS wq FROM el, rule),
pts AS (SELECT pid, eid, node, x - floor(x) AS x, y - floor(y) AS y, wq FROM pts0)"""
