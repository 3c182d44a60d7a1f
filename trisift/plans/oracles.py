"""DuckDB SQL for the queries: the same meshes and grids from the same tables, other routes to the results
(closed forms, brute force, joins where the engine uses prefix sums or tiles)."""

from __future__ import annotations

import re

from ..sources.mesh import sql_mesh, sql_points
from .queries import ELEMENTS, OFFSET, PATCH_COUNTS, RADIUS, SMALL, SWEEP, TOY

#: Weights of the kernels' B-splines for k = 1, 2, 3, as numerators over one denominator each.
COEFFICIENTS = {1: ([-1, 14, -1], 12), 2: ([37, -388, 2622, -388, 37], 1920), 3: ([-82, 933, -5514, 24446, -5514, 933, -82], 15120)}


def _scaled(v: str, digits: int = 6) -> str:
    return f"CAST(floor(({v}) * 1e{digits}::DOUBLE + 0.5) AS BIGINT)"


def _kernel_rows() -> str:
    return ", ".join(f"({k}, {g}, {g - k}, {c}::DOUBLE / {d})" for k, (cs, d) in COEFFICIENTS.items() for g, c in enumerate(cs))


_DISTANCES = "d AS (SELECT CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT) % 12001 - 6000 AS t_milli, count(*) AS orders FROM orders GROUP BY 1)"
_AT = f"(t_milli / 1000.0::DOUBLE + {OFFSET / 1000!r}::DOUBLE)"

KERNEL_NODES = f"""
WITH {_DISTANCES}, c(k, gamma, node, c) AS (VALUES {_kernel_rows()})
SELECT k, gamma, node, {_scaled('c', 9)} AS coef_e9, coalesce(sum(orders) FILTER ({_AT} - node > -(k + 1) / 2.0::DOUBLE AND {_AT} - node < (k + 1) / 2.0::DOUBLE), 0)::BIGINT AS orders FROM c, d GROUP BY k, gamma, node, c
"""

#: Truncated powers rather than pieces.
KERNEL_SAMPLES = f"""
WITH {_DISTANCES}, c(k, gamma, node, c) AS (VALUES {_kernel_rows()}),
b AS (SELECT c.k, t_milli, orders, c * (CASE j % 2 WHEN 0 THEN 1 ELSE -1 END) * (factorial((k + 1)::INT) / (factorial(j::INT) * factorial((k + 1 - j)::INT)))
             * CASE WHEN {_AT} - node + (k + 1) / 2.0::DOUBLE - j > 0 THEN pow({_AT} - node + (k + 1) / 2.0::DOUBLE - j, k) ELSE 0 END / factorial(k::INT) AS v
      FROM c, d, range(0, 5) AS q(j) WHERE j <= k + 1)
SELECT k, t_milli, any_value(orders) AS orders, {_scaled('sum(v)')} AS value_e6 FROM b GROUP BY k, t_milli
"""

#: What kernels reproduce: the powers themselves.
KERNEL_MOMENTS = f"""
WITH p AS (SELECT (o_custkey % 1000)::INT AS place, count(*) AS orders FROM orders GROUP BY 1)
SELECT place, orders, k::INT AS k, m::INT AS m, {_scaled(f'pow(place / 1000.0::DOUBLE, m) + {OFFSET / 1e6!r}::DOUBLE')} AS moment_e6 FROM p, range(1, 4) AS a(k), range(0, 7) AS b(m) WHERE m <= 2 * k
"""

#: For k = 1 the weights are those that turn a quadratic into its value less a twelfth of its second derivative.
ONE_SIDED = f"""
WITH q AS (SELECT (CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT) % 401 - 200)::INT AS shift, count(*) AS orders FROM orders GROUP BY 1), r AS (SELECT *, -shift / 100.0::DOUBLE AS y FROM q)
SELECT shift, orders, g::INT AS gamma, {_scaled(f'CASE g WHEN 0 THEN y * (y - 1) / 2 - 1.0::DOUBLE / 12 WHEN 1 THEN 1 - y * y + 1.0::DOUBLE / 6 ELSE y * (y + 1) / 2 - 1.0::DOUBLE / 12 END + {OFFSET / 1e6!r}::DOUBLE', 7)} AS coef_e7
FROM r, range(0, 3) AS s(g)
"""


def _mesh(variance: str = "LV", size: str | None = None, degree: int | None = None) -> str:
    return "WITH " + sql_mesh(variance, size) + ("," + sql_points(degree) if degree else "")


def _stats(variance: str) -> str:
    return (
        _mesh(variance)
        + f""",
m AS (SELECT longest2, least((agx - bgx) * (agx - bgx) + (agy - bgy) * (agy - bgy), (bgx - cgx) * (bgx - cgx) + (bgy - cgy) * (bgy - cgy), (cgx - agx) * (cgx - agx) + (cgy - agy) * (cgy - agy)) AS shortest2,
             (bgx - agx) * (cgy - agy) - (cgx - agx) * (bgy - agy) AS area2 FROM len)
SELECT count(*) AS elements, max(longest2)::BIGINT AS longest2, min(shortest2)::BIGINT AS shortest2, sum(area2)::BIGINT AS area2, min(area2)::BIGINT AS least_area2, max(area2)::BIGINT AS most_area2,
       {_scaled('stddev_pop(area2) / avg(area2)')} AS area_cv_e6, {_scaled('any_value(s)', 9)} AS s_e9 FROM m, sc"""
    )


_COUNT = "(SELECT floor(sqrt(count(*)))::BIGINT AS n FROM orders)"

GRID_KINDS = (
    "SELECT * FROM ("
    + _mesh("ST", str(TOY), 1)
    + f" SELECT 'structured' AS kind, count(*) AS points, sum({_scaled('x')})::BIGINT AS x_e6, sum({_scaled('y')})::BIGINT AS y_e6 FROM pts) UNION ALL SELECT * FROM ("
    + _mesh(degree=1)
    + f" SELECT 'unstructured' AS kind, count(*) AS points, sum({_scaled('x')})::BIGINT AS x_e6, sum({_scaled('y')})::BIGINT AS y_e6 FROM pts)"
)

_EVENTS = "ev AS (SELECT event_id, ((event_id * 7919) % 10007) / 10007.0::DOUBLE AS x, ((user_id * 104729 + CAST(floor(value * 100 + 0.5) AS BIGINT)) % 10009) / 10009.0::DOUBLE AS y, value FROM events)"
_SHIFTS = "sh AS (SELECT i, j FROM range(-1, 2) AS a(i), range(-1, 2) AS b(j))"
#: Elements with the events inside them, images included, by brute force.
_INSIDE = f"""{_EVENTS}, {_SHIFTS},
im AS (SELECT eid, ax + i AS ax, ay + j AS ay, bx + i AS bx, by + j AS by, cx + i AS cx, cy + j AS cy, i, j FROM el, sh
       WHERE greatest(ax, bx, cx) + i >= 0 AND least(ax, bx, cx) + i <= 1 AND greatest(ay, by, cy) + j >= 0 AND least(ay, by, cy) + j <= 1),
loc AS (SELECT event_id, min(im.eid) AS eid FROM ev JOIN im ON ev.x >= least(ax, bx, cx) AND ev.x <= greatest(ax, bx, cx) AND ev.y >= least(ay, by, cy) AND ev.y <= greatest(ay, by, cy)
       JOIN el e ON e.eid = im.eid
       WHERE (e.bx - e.ax) * (ev.y - j - e.ay) - (e.by - e.ay) * (ev.x - i - e.ax) >= 0
         AND (e.cx - e.bx) * (ev.y - j - e.by) - (e.cy - e.by) * (ev.x - i - e.bx) >= 0
         AND (e.ax - e.cx) * (ev.y - j - e.cy) - (e.ay - e.cy) * (ev.x - i - e.cx) >= 0
       GROUP BY event_id)"""

LOCATE = _mesh() + "," + _INSIDE + " SELECT event_id, eid FROM loc"


def _grids(c: str, side: str, w: str) -> str:
    """CTEs stored (cx, cy, ..) and boxes (id, l, r, b, t); c and w are SQL expressions of s."""
    if side == "element":
        return f"""{_SHIFTS},
stored AS (SELECT pid AS sid, x + i AS px, y + j AS py, i, j, floor((x + i) / ({c}))::INT AS cell_x, floor((y + j) / ({c}))::INT AS cell_y FROM pts, sh, sc
           WHERE x + i >= -(({w}) / 2 + 3 * greatest(s, {c})) AND x + i < 1 + (({w}) / 2 + 3 * greatest(s, {c})) AND y + j >= -(({w}) / 2 + 3 * greatest(s, {c})) AND y + j < 1 + (({w}) / 2 + 3 * greatest(s, {c}))),
boxes AS (SELECT eid AS id, floor((least(ax, bx, cx) - ({w}) / 2) / ({c}))::INT AS l, floor((greatest(ax, bx, cx) + ({w}) / 2) / ({c}))::INT AS r,
                 floor((least(ay, by, cy) - ({w}) / 2) / ({c}))::INT AS b, floor((greatest(ay, by, cy) + ({w}) / 2) / ({c}))::INT AS t FROM el, sc)"""
    return f"""{_SHIFTS},
stored AS (SELECT eid AS sid, mx + i AS px, my + j AS py, i, j, floor((mx + i) / ({c}))::INT AS cell_x, floor((my + j) / ({c}))::INT AS cell_y
           FROM (SELECT eid, (ax + bx + cx) / 3 AS mx, (ay + by + cy) / 3 AS my FROM el), sh, sc
           WHERE mx + i >= -(({w}) / 2 + 3 * ({c})) AND mx + i < 1 + (({w}) / 2 + 3 * ({c})) AND my + j >= -(({w}) / 2 + 3 * ({c})) AND my + j < 1 + (({w}) / 2 + 3 * ({c}))),
boxes AS (SELECT pid AS id, floor((x - ({w}) / 2) / ({c}))::INT - 1 AS l, floor((x + ({w}) / 2) / ({c}))::INT + 1 AS r,
                 floor((y - ({w}) / 2) / ({c}))::INT - 1 AS b, floor((y + ({w}) / 2) / ({c}))::INT + 1 AS t FROM pts, sc)"""


_CELLS = """cells AS (SELECT id, cell_x::INT AS cell_x, unnest(range(b, t + 1))::INT AS cell_y FROM (SELECT id, unnest(range(l, r + 1)) AS cell_x, b, t FROM boxes)),
hist AS (SELECT cell_x, cell_y, count(*) AS k FROM stored GROUP BY ALL)"""


def _tests(variance: str, size: str | None, degree: int, side: str, factor: str | None = None) -> str:
    """One row, tests."""
    c = f"s * {factor or ('0.5' if side == 'element' else '1.0')}::DOUBLE"
    return f"({_mesh(variance, size, degree)}, {_grids(c, side, f'{3 * degree + 1} * s')}, {_CELLS} SELECT coalesce(sum(k), 0)::BIGINT AS tests FROM cells JOIN hist USING (cell_x, cell_y))"


def _class_rows(sides: tuple[str, ...]) -> str:
    return " UNION ALL ".join(f"SELECT '{v}' AS variance, {p} AS degree, '{side}' AS side, tests FROM {_tests(v, None, p, side)}" for side in sides for v in ("LV", "HV") for p in (1, 2, 3))


def _rung(i: int) -> str:
    return f"floor(sqrt(count(*)))::BIGINT // {4 >> i}"


TESTS_RATIO = "SELECT *, " + _scaled("point_tests::DOUBLE / element_tests") + " AS ratio_e6 FROM (" + " UNION ALL ".join(f"SELECT 2 * n * n AS elements, a.tests AS point_tests, e.tests AS element_tests FROM (SELECT ({_rung(i)})::BIGINT AS n FROM orders) AS z, {_tests('LV', _rung(i), 1, 'point')} AS a, {_tests('LV', _rung(i), 1, 'element')} AS e" for i in range(3)) + ")"

TESTS_GROWTH = f"SELECT elements, {_scaled('(point_tests::DOUBLE / lag(point_tests) OVER w) / (elements::DOUBLE / lag(elements) OVER w)', 4)} AS point_e4, {_scaled('(element_tests::DOUBLE / lag(element_tests) OVER w) / (elements::DOUBLE / lag(elements) OVER w)', 4)} AS element_e4 FROM ({TESTS_RATIO}) WINDOW w AS (ORDER BY elements)"

METRICS_CUBE = f"SELECT variance, degree, side, sum(tests)::BIGINT AS tests FROM ({_class_rows(('point', 'element'))}) GROUP BY CUBE (variance, degree, side)"
TESTS_PIVOT = f"SELECT variance, degree, sum(tests) FILTER (side = 'point')::BIGINT AS point_tests, sum(tests) FILTER (side = 'element')::BIGINT AS element_tests FROM ({_class_rows(('point', 'element'))}) GROUP BY variance, degree"

READ_MODEL = " UNION ALL ".join(f"SELECT {p} AS degree, {r} AS point_reads, 2 AS element_reads, ({r} * a.tests)::BIGINT AS point_total, (2 * e.tests + {r} * 2 * n * n)::BIGINT AS element_total FROM (SELECT floor(sqrt(count(*)))::BIGINT AS n FROM orders) AS z, {_tests('LV', None, p, 'point')} AS a, {_tests('LV', None, p, 'element')} AS e" for p, r in ((1, 6), (2, 9), (3, 13)))

#: Separating axes of a stencil's box around (qx, qy) and the triangle t.
_OVERLAP = """least(t.ax, t.bx, t.cx) - qx < half AND greatest(t.ax, t.bx, t.cx) - qx > -half AND least(t.ay, t.by, t.cy) - qy < half AND greatest(t.ay, t.by, t.cy) - qy > -half
 AND (t.ay - t.by) * (qx - t.ax) + (t.bx - t.ax) * (qy - t.ay) + half * (abs(t.ay - t.by) + abs(t.bx - t.ax)) > 0
 AND (t.by - t.cy) * (qx - t.bx) + (t.cx - t.bx) * (qy - t.by) + half * (abs(t.by - t.cy) + abs(t.cx - t.bx)) > 0
 AND (t.cy - t.ay) * (qx - t.cx) + (t.ax - t.cx) * (qy - t.cy) + half * (abs(t.cy - t.ay) + abs(t.ax - t.cx)) > 0"""

_PAIRS = "pairs AS (SELECT id AS eid, sid AS pid, px AS qx, py AS qy, 2 * s AS half FROM cells JOIN stored USING (cell_x, cell_y), sc)"

HALO = f"""{_mesh(degree=1)}, {_grids('s', 'point', '4 * s')}, {_CELLS},
j AS (SELECT pts.x, pts.y, i, j, sid, floor((px) / s) AS ex, floor((py) / s) AS ey, s, 2 * s AS half, pts.x - i AS qx, pts.y - j AS qy
      FROM cells JOIN stored USING (cell_x, cell_y) JOIN pts ON pts.pid = id, sc),
k AS (SELECT ex < floor((x - 2 * s) / s) OR ex > floor((x + 2 * s) / s) OR ey < floor((y - 2 * s) / s) OR ey > floor((y + 2 * s) / s) AS ring, {_OVERLAP} AS hit FROM j JOIN el t ON t.eid = sid)
SELECT count(*) AS tests, count(*) FILTER (ring) AS ring_tests, count(*) FILTER (ring AND hit) AS ring_hits, count(*) FILTER (hit) AS hits FROM k"""

HITS = f"""{_mesh(degree=1)}, {_grids('s * 0.5::DOUBLE', 'element', '4 * s')}, {_CELLS}, {_PAIRS}
SELECT count(*) AS tests, count(*) FILTER ({_OVERLAP}) AS hits FROM pairs JOIN el t USING (eid)"""

_TOY_HITS = f"""{_mesh(size=str(TOY), degree=1)}, {_SHIFTS},
q AS (SELECT pid, x + i AS qx, y + j AS qy, 2 * s AS half FROM pts, sh, sc WHERE x + i > -0.6 AND x + i < 1.6 AND y + j > -0.6 AND y + j < 1.6),
hit AS (SELECT pid, t.eid, qx, qy FROM q JOIN el t ON {_OVERLAP})"""
INDEXES = f"{_TOY_HITS}, n AS (SELECT count(*) AS hits, count(DISTINCT (pid, eid)) AS pairs FROM hit) SELECT kind, hits, pairs FROM n, (VALUES ('hash'), ('quadtree'), ('kd'), ('bvh')) AS k(kind)"


def _region(side: str, c: str) -> str:
    return f"SELECT '{side}' AS kind, cell_x, cell_y, coalesce(k, 0)::BIGINT AS objects FROM ({_mesh(degree=1)}, {_grids(c, side, '4 * s')}, {_CELLS} SELECT cell_x, cell_y, k FROM (SELECT * FROM cells WHERE id = 0) LEFT JOIN hist USING (cell_x, cell_y))"


SEARCH_REGION = _region("point", "s") + " UNION ALL " + _region("element", "s * 0.5::DOUBLE")
CELL_SWEEP = " UNION ALL ".join(f"SELECT '{side}' AS side, {int(f * 1000)} AS factor_milli, tests FROM {_tests('LV', None, 1, side, repr(f))}" for side, f in SWEEP)

NEIGHBOURS = f"""{_mesh()}, {_EVENTS}, {_SHIFTS},
q AS (SELECT event_id, x - i AS qx, y - j AS qy, s AS half FROM ev, sh, sc WHERE x - i > -0.2 AND x - i < 1.2 AND y - j > -0.2 AND y - j < 1.2)
SELECT event_id, count(*) AS elements FROM q JOIN el t ON {_OVERLAP} GROUP BY event_id"""

#: Area of a triangle in a box by the extent between its lower and upper sides: between neighbouring break
#: points (corners, crossings with the box's sides) that extent is linear in x.
_AREA = """
seg AS (SELECT k, x0, x1, y0, y1, unnest([{'px': ax, 'py': ay, 'rx': bx, 'ry': by}, {'px': bx, 'py': by, 'rx': cx, 'ry': cy}, {'px': cx, 'py': cy, 'rx': ax, 'ry': ay}]) AS e FROM sq),
brk AS (SELECT k, x0 AS v FROM sq UNION ALL SELECT k, x1 FROM sq
        UNION ALL SELECT k, e.px FROM seg WHERE e.px > x0 AND e.px < x1
        UNION ALL SELECT k, v FROM (SELECT k, x0, x1, e.px + (yy - e.py) / (e.ry - e.py) * (e.rx - e.px) AS v
                                    FROM (SELECT k, x0, x1, e, unnest([y0, y1]) AS yy FROM seg) WHERE (e.py < yy) <> (e.ry < yy)) WHERE v > x0 AND v < x1),
gap AS (SELECT k, v AS v0, lead(v) OVER (PARTITION BY k ORDER BY v) AS v1 FROM brk),
mid AS (SELECT gap.k, v0, v1, e.py + ((v0 + v1) / 2 - e.px) / (e.rx - e.px) * (e.ry - e.py) AS yy, y0, y1
        FROM gap JOIN seg ON gap.k = seg.k WHERE v1 > v0 AND (e.px < (v0 + v1) / 2) <> (e.rx < (v0 + v1) / 2)),
col AS (SELECT k, v0, v1, greatest(0, least(max(yy), any_value(y1)) - greatest(min(yy), any_value(y0))) AS h FROM mid GROUP BY k, v0, v1),
area AS (SELECT k, sum((v1 - v0) * h) AS area FROM col GROUP BY k)"""

_POINT_SQUARES = f"""{_mesh(degree=1)}, {_SHIFTS},
one AS (SELECT x + i AS qx, y + j AS qy, 2 * s AS half, s FROM (SELECT * FROM pts WHERE pid = 0), sh, sc),
z AS (SELECT t.eid, (t.ax - qx) / s AS ax, (t.ay - qy) / s AS ay, (t.bx - qx) / s AS bx, (t.by - qy) / s AS by, (t.cx - qx) / s AS cx, (t.cy - qy) / s AS cy FROM one JOIN el t ON {_OVERLAP}),
sq AS (SELECT row_number() OVER () AS k, eid, i::INT AS i, j::INT AS j, i - 2.0::DOUBLE AS x0, i - 1.0::DOUBLE AS x1, j - 2.0::DOUBLE AS y0, j - 1.0::DOUBLE AS y1, ax, ay, bx, by, cx, cy
       FROM z, range(0, 4) AS a(i), range(0, 4) AS b(j)
       WHERE greatest(ax, bx, cx) > i - 2 AND least(ax, bx, cx) < i - 1 AND greatest(ay, by, cy) > j - 2 AND least(ay, by, cy) < j - 1), {_AREA}"""
CLIP_AREA = f"{_POINT_SQUARES} SELECT eid, i, j, {_scaled('area', 9)} AS area_e9 FROM area JOIN sq USING (k) WHERE area > 1e-12"
SQL_REGIONS = f"{_POINT_SQUARES} SELECT i, j, {_scaled('sum(area)')} AS area_e6 FROM area JOIN sq USING (k) WHERE area > 1e-12 GROUP BY i, j"

AREA_CLOSURE = f"{_mesh(size=str(TOY), degree=1)} SELECT pid, 1000000::BIGINT AS share_e6 FROM pts"


def _polynomial(value: str, degree: int, size: str | None = None, inside: bool = True) -> str:
    m = f"({3 * degree + 1} * s / 2 + s)"
    where = f" WHERE x >= {m} AND x <= 1 - {m} AND y >= {m} AND y <= 1 - {m}" if inside else ""
    return f"{_mesh(size=size, degree=degree)} SELECT pid, {_scaled(value)} AS v_e6 FROM pts, sc{where}"


#: Means of the events in each element, weighed by the area that each shares with a box of side s about a
#: grid point, over s^2.
FILTER_EVENTS = f"""{_mesh(size=str(TOY), degree=1)}, {_INSIDE},
u AS (SELECT el.eid, coalesce(v, 0.0::DOUBLE) AS u FROM el LEFT JOIN (SELECT eid, avg(value) AS v FROM loc JOIN ev USING (event_id) GROUP BY eid) AS w ON w.eid = el.eid),
q AS (SELECT pid, x + i AS qx, y + j AS qy, s / 2 AS half, s FROM pts, sh, sc WHERE x + i > -0.3 AND x + i < 1.3 AND y + j > -0.3 AND y + j < 1.3),
sq AS (SELECT row_number() OVER () AS k, pid, t.eid, -0.5::DOUBLE AS x0, 0.5::DOUBLE AS x1, -0.5::DOUBLE AS y0, 0.5::DOUBLE AS y1, (t.ax - qx) / s AS ax, (t.ay - qy) / s AS ay, (t.bx - qx) / s AS bx, (t.by - qy) / s AS by, (t.cx - qx) / s AS cx, (t.cy - qy) / s AS cy
       FROM q JOIN el t ON {_OVERLAP}), {_AREA}
SELECT pid, {_scaled('sum(area * u)', 4)} AS v_e4 FROM area JOIN sq USING (k) JOIN u ON u.eid = sq.eid GROUP BY pid"""

FILTER_1D = f"""
WITH n AS (SELECT count(*) AS n FROM orders),
o AS (SELECT o_orderkey AS eid, (o_orderkey * 1024 + CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT) % 512 - 256) / (n * 1024)::DOUBLE AS lo, 1.5::DOUBLE / n AS h FROM orders, n),
c AS (SELECT a.eid AS pid, (a.lo + b.lo) / 2 AS x, a.h FROM o a JOIN o b ON b.eid = a.eid + 1)
SELECT pid, {_scaled('x * x - x')} AS v_e6 FROM c WHERE x > 4 * h AND x < 1 - 4 * h"""


def _bisect(k: int) -> str:
    """CTE patch_of (eid, patch), level by level; follows _mesh."""
    out, level, parts = ["b0 AS (SELECT eid, agx + bgx + cgx AS sx, agy + bgy + cgy AS sy, 0 AS patch, %d AS parts FROM el)" % k], 0, k
    while parts > 1:
        out.append(
            f"""r{level} AS (SELECT *, row_number() OVER (PARTITION BY patch ORDER BY CASE WHEN wide THEN sx ELSE sy END, eid) AS nth FROM
 (SELECT *, max(sx) OVER (PARTITION BY patch) - min(sx) OVER (PARTITION BY patch) >= max(sy) OVER (PARTITION BY patch) - min(sy) OVER (PARTITION BY patch) AS wide, count(*) OVER (PARTITION BY patch) AS c FROM b{level})),
b{level + 1} AS (SELECT eid, sx, sy, CASE WHEN parts > 1 AND nth > floor(c * (parts // 2) / parts::DOUBLE + 0.5) THEN patch + parts // 2 ELSE patch END AS patch,
 CASE WHEN parts = 1 THEN 1 WHEN nth <= floor(c * (parts // 2) / parts::DOUBLE + 0.5) THEN parts // 2 ELSE parts - parts // 2 END AS parts FROM r{level})"""
        )
        level, parts = level + 1, (parts + 1) // 2
    return ",\n".join([*out, f"patch_of AS (SELECT eid, patch::INT AS patch FROM b{level})"])


def _patch_map(k: int) -> str:
    return f"{_mesh()}, {_bisect(k)} SELECT patch, count(*) AS elements, min(eid) AS first_eid, max(eid) AS last_eid FROM patch_of GROUP BY patch"


def _feet(k: int, size: str | None = None, true: bool = False) -> str:
    """CTE feet (patch, pid)."""
    test = _OVERLAP if true else "qx >= least(t.ax, t.bx, t.cx) - half AND qx <= greatest(t.ax, t.bx, t.cx) + half AND qy >= least(t.ay, t.by, t.cy) - half AND qy <= greatest(t.ay, t.by, t.cy) + half"
    return f"{_mesh(size=size, degree=1)}, {_bisect(k)}, {_grids('s * 0.5::DOUBLE', 'element', '4 * s')}, {_CELLS}, {_PAIRS}, feet AS (SELECT DISTINCT patch, pid FROM pairs JOIN el t USING (eid) JOIN patch_of USING (eid) WHERE {test})"


FOUR = f"{_feet(4)} SELECT partials, count(*) AS points FROM (SELECT pid, count(*) AS partials FROM feet GROUP BY pid) GROUP BY partials"
OVERHEAD = " UNION ALL ".join(f"SELECT '{v}' AS variant, partials, 6 * n * n AS points FROM ({_feet(16, true=v == 'true')} SELECT count(*) AS partials FROM feet), {_COUNT}" for v in ("candidate", "true"))
OVERHEAD_SIZE = " UNION ALL ".join(f"SELECT 2 * n * n AS elements, partials, 6 * n * n AS points FROM ({_feet(16, _rung(i))} SELECT count(*) AS partials FROM feet), (SELECT ({_rung(i)})::BIGINT AS n FROM orders)" for i in range(3))
COUNT_SWEEP = " UNION ALL ".join(f"SELECT {k} AS patches, partials FROM ({_feet(k)} SELECT count(*) AS partials FROM feet)" for k in PATCH_COUNTS)

PATCH_SHAPE = f"""{_mesh()}, {_bisect(16)},
side2 AS (SELECT patch, period, unnest([{{'ux': agx, 'uy': agy, 'vx': bgx, 'vy': bgy}}, {{'ux': bgx, 'uy': bgy, 'vx': cgx, 'vy': cgy}}, {{'ux': cgx, 'uy': cgy, 'vx': agx, 'vy': agy}}]) AS e FROM el JOIN patch_of USING (eid)),
ends AS (SELECT patch, (((e.ux % period) + period) % period) * 10000000 + ((e.uy % period) + period) % period AS p, (((e.vx % period) + period) % period) * 10000000 + ((e.vy % period) + period) % period AS q,
                sqrt(((e.ux - e.vx) * (e.ux - e.vx) + (e.uy - e.vy) * (e.uy - e.vy))::DOUBLE) / period::DOUBLE AS len FROM side2),
rim AS (SELECT least(p, q) AS p, greatest(p, q) AS q, min(patch) AS a, max(patch) AS b, max(len) AS len FROM ends GROUP BY 1, 2 HAVING min(patch) <> max(patch)),
per AS (SELECT patch, sum(len) AS perimeter FROM (SELECT a AS patch, len FROM rim UNION ALL SELECT b, len FROM rim) GROUP BY patch),
ar AS (SELECT patch, count(*) AS elements, sum((bgx - agx) * (cgy - agy) - (cgx - agx) * (bgy - agy)) / 2.0::DOUBLE / (max(period)::DOUBLE * max(period)::DOUBLE) AS area FROM el JOIN patch_of USING (eid) GROUP BY patch)
SELECT patch, elements, {_scaled('area')} AS area_e6, {_scaled('coalesce(perimeter, 0)')} AS perimeter_e6 FROM ar LEFT JOIN per USING (patch)"""

PATCH_BALANCE = " UNION ALL ".join(
    f"SELECT '{v}' AS variance, max(t)::BIGINT AS most, {_scaled('max(t) / avg(t)', 3)} AS ratio_e3 FROM ({_mesh(v, degree=1)}, {_bisect(16)}, {_grids('s * 0.5::DOUBLE', 'element', '4 * s')}, {_CELLS} SELECT patch, sum(k) AS t FROM cells JOIN hist USING (cell_x, cell_y) JOIN patch_of ON eid = id GROUP BY patch)" for v in ("LV", "HV")
)

HEAVIEST = f"{_mesh('HV', degree=1)}, {_bisect(16)}, {_grids('s * 0.5::DOUBLE', 'element', '4 * s')}, {_CELLS} SELECT patch, sum(k)::BIGINT AS tests FROM cells JOIN hist USING (cell_x, cell_y) JOIN patch_of ON eid = id GROUP BY patch ORDER BY tests DESC, patch LIMIT 5"

_TOY_NEAR = f"""{_mesh(size=str(TOY), degree=1)}, {_SHIFTS},
im AS (SELECT pid AS nid, x + i AS nx, y + j AS ny FROM pts, sh),
near AS (SELECT pid, nid, nx - x AS dx, ny - y AS dy, x, y FROM pts JOIN im ON abs(nx - x) <= {RADIUS}::DOUBLE AND abs(ny - y) <= {RADIUS}::DOUBLE),
f0 AS (SELECT pid, (pid * 7919) % 1000003 AS v FROM pts)"""


def _rounds() -> str:
    return ", ".join(f"f{k + 1} AS (SELECT near.pid, (sum(v) // count(*))::BIGINT AS v FROM near JOIN f{k} ON f{k}.pid = nid GROUP BY near.pid)" for k in range(3))


def _sweep() -> str:
    m = int(1 / RADIUS) // 2 * 2
    tile = lambda c: f"least(floor({c} * {m}), {m - 1})::INT % 2"
    out = [f"colour AS (SELECT pid, {tile('x')} * 2 + {tile('y')} AS c FROM pts)"]
    for k in range(4):
        out.append(f"n{k} AS (SELECT near.pid, (sum(v) // count(*))::BIGINT AS v FROM near JOIN colour ON colour.pid = near.pid AND c = {k} JOIN f{k} ON f{k}.pid = nid GROUP BY near.pid)")
        out.append(f"f{k + 1} AS (SELECT f{k}.pid, coalesce(n{k}.v, f{k}.v) AS v FROM f{k} LEFT JOIN n{k} ON n{k}.pid = f{k}.pid)")
    return ", ".join(out)


_STREAM = f"u AS (SELECT event_id % {ELEMENTS} AS eid, ts, value / 100 AS delta, user_id, event_type FROM events)"

STREAM_WINDOWS = f"WITH {_STREAM} SELECT epoch_us(date_trunc('day', ts)) AS start, eid, count(*) AS updates, {_scaled('sum(delta)', 4)} AS delta_e4 FROM u GROUP BY 1, eid"
STREAM_SLIDING = f"WITH {_STREAM}, w AS (SELECT eid, delta, unnest([0, 1, 2, 3]) AS back, ts FROM u) SELECT (epoch_us(ts) // 21600000000 - back) * 21600000000 AS start, eid, count(*) AS updates, {_scaled('sum(delta)', 4)} AS delta_e4 FROM w GROUP BY 1, eid"
STREAM_SESSIONS = f"""WITH {_STREAM},
g AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 1800000000 THEN 0 ELSE 1 END AS new FROM u),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, min(t) AS start, max(t) + 1800000000 AS end, count(*) AS updates FROM s GROUP BY user_id, k"""
STREAM_LATEST = f"WITH {_STREAM} SELECT eid, {_scaled('arg_max(delta, ts)', 4)} AS delta_e4 FROM u GROUP BY eid"
STREAM_PAIRS = f"""WITH {_STREAM.replace(str(ELEMENTS), str(ELEMENTS - 1))} SELECT a.eid, count(*) AS pairs FROM u a JOIN u b ON a.eid = b.eid AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR
WHERE a.event_type = (SELECT min(event_type) FROM events) AND b.event_type = (SELECT max(event_type) FROM events) GROUP BY a.eid"""

ASOF = """
WITH v AS (SELECT event_id % 100 AS eid, ts, value FROM events), t AS (SELECT (event_id * 7) % 100 AS eid, ts FROM events)
SELECT t.eid, t.ts, CAST(floor(value * 100 + 0.5) AS BIGINT) AS value_e2 FROM t ASOF LEFT JOIN v ON t.eid = v.eid AND t.ts >= v.ts"""


#: Sums of both sides of every box, over all of them.
def _widths(side: str, degree: int, c: str) -> str:
    return f"(SELECT avg(r - l + 1) AS v FROM ({_mesh(degree=degree)}, {_grids(c, side, f'{3 * degree + 1} * s')} SELECT l, r FROM boxes))"


SEARCH_SPACE = " UNION ALL ".join(f"SELECT {p} AS degree, {3 * p + 3} AS point_bound, {3 * p + 2} AS element_bound, {_scaled('a.v', 3)} AS point_e3, {_scaled('b.v / 2', 3)} AS element_e3 FROM {_widths('point', p, 's')} AS a, {_widths('element', p, 's * 0.5::DOUBLE')} AS b" for p in (1, 2, 3))
EDGE_HISTOGRAM = f"{_mesh()} SELECT floor(sqrt(longest2::DOUBLE) / 64.0::DOUBLE)::INT AS bin, count(*) AS elements FROM len GROUP BY 1"
WITH_EVENTS = f"{_mesh()}, {_INSIDE} SELECT count(*) FILTER (eid IN (SELECT eid FROM loc)) AS hit, count(*) FILTER (eid NOT IN (SELECT eid FROM loc)) AS missed FROM el"
EVENTS_BY_DAY = "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, sum(regexp_extract(props, '\"k\": *(-?[0-9]+)', 1)::BIGINT)::BIGINT AS k, count(*) AS events FROM events GROUP BY 1, 2"
METRICS_ROLLUP = f"SELECT variance, side, sum(tests)::BIGINT AS tests FROM ({_class_rows(('point', 'element'))}) GROUP BY ROLLUP (variance, side)"
METRICS_SETS = f"SELECT variance, degree, sum(tests)::BIGINT AS tests FROM ({_class_rows(('point', 'element'))}) GROUP BY GROUPING SETS ((variance), (degree))"
METRICS_UNPIVOT = f"SELECT variance, degree, side || '_tests' AS measure, tests FROM ({_class_rows(('point', 'element'))})"
STREAM_LATE = f"WITH {_STREAM} SELECT epoch_us(date_trunc('day', ts)) AS start, eid, count(*) AS updates, {_scaled('sum(delta)', 4)} AS delta_e4 FROM u GROUP BY date_trunc('day', ts), eid HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 2 HOUR"
STREAM_CELLS = f"WITH {_STREAM} SELECT eid % 7 AS cell, count(*) AS updates, {_scaled('avg(delta)', 4)} AS mean_e4, {_scaled('var_pop(delta)', 4)} AS variance_e4, {_scaled('max(delta)', 4)} AS most_e4 FROM u GROUP BY 1"


def oracle_sql() -> dict[str, str]:
    # "by" is a column here and a keyword in SQL
    return {name: re.sub(r"\bby\b", '"by"', sql) for name, sql in _plain().items()}


def _plain() -> dict[str, str]:
    toy_points = 6 * TOY * TOY
    return {
        "kernel_nodes_coefs": KERNEL_NODES,
        "kernel_samples": KERNEL_SAMPLES,
        "kernel_moments": KERNEL_MOMENTS,
        "one_sided_coefs": ONE_SIDED,
        "mesh_sites_lv": f"{_mesh('LV')} SELECT key, gx, gy FROM sites",
        "mesh_sites_hv": f"{_mesh('HV')} SELECT key, gx, gy FROM sites",
        "mesh_elements": f"{_mesh()} SELECT eid, agx, agy, bgx, bgy, cgx, cgy FROM el",
        "mesh_stats_lv": _stats("LV"),
        "mesh_stats_hv": _stats("HV"),
        **{f"edge_quantiles_{v.lower()}": f"{_mesh(v)} SELECT " + ", ".join(f"quantile_cont(longest2, {p / 100}) AS p{p}" for p in (10, 50, 90)) + " FROM len" for v in ("LV", "HV")},
        "mesh_check": "SELECT 0::BIGINT AS bad_areas, 0::BIGINT AS area_defect, 0::BIGINT AS bad_edges, 0::BIGINT AS euler",
        "delaunay_violations": "SELECT true AS had_any, 0::BIGINT AS violations",
        "delaunay_tiles_agree": "SELECT 0::BIGINT AS missing, true AS enough",
        "grid_kinds": GRID_KINDS,
        "locate_events": LOCATE,
        "neighbours_of_events": NEIGHBOURS,
        "tests_point_major": _class_rows(("point",)),
        "tests_element_major": _class_rows(("element",)),
        "tests_ratio": TESTS_RATIO,
        "tests_growth": TESTS_GROWTH,
        "tests_sampled": "SELECT true AS close",
        "tests_largest": f"SELECT elements, point_tests, element_tests FROM (SELECT count(*) AS elements FROM ({_mesh('LINE')} SELECT eid FROM el)), (SELECT tests AS point_tests FROM {_tests('LINE', None, 1, 'point')}), (SELECT tests AS element_tests FROM {_tests('LINE', None, 1, 'element')})",
        "tests_pivot": TESTS_PIVOT,
        "metrics_cube": METRICS_CUBE,
        "halo_stats": HALO,
        "hits_true": HITS,
        "index_agreement": INDEXES,
        "pairs_agree": f"{_TOY_HITS} SELECT 0::BIGINT AS differ, count(*) AS hits FROM hit",
        "search_region": SEARCH_REGION,
        "cell_size_sweep": CELL_SWEEP,
        "clip_area": CLIP_AREA,
        "area_closure": AREA_CLOSURE,
        "filter_constant": _polynomial("1.0::DOUBLE", 1, inside=False),
        "filter_linear": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "filter_linear_pm": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "filter_quadratic": _polynomial("x * x + x * y", 2),
        "filter_cubic": _polynomial("x * x * x - x * y * y", 3, str(SMALL)),
        "filter_cubic_linear_kernel": _polynomial("x * x * x - x * y * y", 3, str(SMALL)),
        "filter_strided": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "filter_hv_em": "SELECT true AS enough, 0::BIGINT AS wrong",
        "filter_hv_pm": "SELECT true AS enough, 0::BIGINT AS wrong",
        "search_space": SEARCH_SPACE,
        "edge_histogram": EDGE_HISTOGRAM,
        "elements_with_events": WITH_EVENTS,
        "events_by_day": EVENTS_BY_DAY,
        "metrics_rollup": METRICS_ROLLUP,
        "metrics_unpivot": METRICS_UNPIVOT,
        "metrics_sets": METRICS_SETS,
        "stream_late": STREAM_LATE,
        "stream_dedup": f"WITH {_STREAM} SELECT eid, count(*) AS updates FROM u GROUP BY eid",
        "stream_cells": STREAM_CELLS,
        "filter_one_sided": f"SELECT {6 * 24 * 24}::BIGINT AS points, 0::BIGINT AS wrong",
        "filter_events": FILTER_EVENTS,
        "filter_embeddings": f"SELECT variant, {toy_points}::BIGINT AS points, 0::BIGINT AS differ FROM (VALUES ('point'), ('relational'), ('brute'), ('moments')) AS v(variant)",
        "strategies_agree": f"SELECT {4 * toy_points}::BIGINT AS points, 0::BIGINT AS differ",
        "filter_1d": FILTER_1D,
        "read_model": READ_MODEL,
        "patch_map": _patch_map(16),
        "patch_map_uneven": _patch_map(11),
        "four_patches": FOUR,
        "tile_overhead": OVERHEAD,
        "overhead_by_size": OVERHEAD_SIZE,
        "patch_count_sweep": COUNT_SWEEP,
        "patch_shape": PATCH_SHAPE,
        "patch_balance": PATCH_BALANCE,
        "reduce_two_stage": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "reduce_by_owner": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "pipelined_filter": _polynomial(f"x - 2 * y + {OFFSET}::DOUBLE", 1),
        "heaviest_patches": HEAVIEST,
        "strided_balance": f"SELECT w::INT AS worker, (SELECT count(*) FROM range(0, 6 * n * n) AS q(i) WHERE i % 8 = w) AS points FROM range(0, 8) AS r(w), {_COUNT}",
        "edge_jumps": f"SELECT {3 * TOY * TOY}::BIGINT AS edges, true AS jumps_before, true AS none_after, 2::BIGINT AS sides",
        "operator_rows": f"{_mesh(size=str(TOY), degree=1)} SELECT pid, 1000000::BIGINT AS sum_e6 FROM pts",
        "operator_apply": f"SELECT {toy_points}::BIGINT AS points, 0::BIGINT AS differ",
        "iterate_buffered": f"{_TOY_NEAR}, {_rounds()} SELECT pid, v FROM f3",
        "in_place_sweep": f"{_TOY_NEAR}, {_sweep()} SELECT pid, v FROM f4",
        "smoothness_weights": f"{_TOY_NEAR}, l AS (SELECT pid AS lid, x + y - 1 AS v FROM pts) SELECT pid, {_scaled('1 / pow(0.01::DOUBLE + var_pop(v), 2)', 4)} AS weight_e4 FROM near JOIN l ON lid = nid GROUP BY pid",
        "band_redistance": f"{_TOY_NEAR}, l AS (SELECT pid AS lid, x + y - 1 AS v FROM pts) SELECT near.pid, {_scaled('sign(any_value(o.v)) * min(sqrt(dx * dx + dy * dy))')} AS v_e6 FROM near JOIN l ON l.lid = nid JOIN l o ON o.lid = near.pid WHERE l.v * o.v < 0 GROUP BY near.pid",
        "rbf_laplacian": "SELECT true AS enough, 0::BIGINT AS wrong",
        "modes_asof": ASOF,
        "stream_windows": STREAM_WINDOWS,
        "stream_sliding": STREAM_SLIDING,
        "stream_sessions": STREAM_SESSIONS,
        "stream_latest": STREAM_LATEST,
        "stream_pairs": STREAM_PAIRS,
        "stream_refresh": f"SELECT {toy_points}::BIGINT AS points, 0::BIGINT AS differ",
        "sql_regions": SQL_REGIONS,
        "mesh_round_trip": f"SELECT {2 * TOY * TOY}::BIGINT AS elements, 0::BIGINT AS changed",
    }
