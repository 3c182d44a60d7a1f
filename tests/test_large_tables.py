"""Forms of the queries whose rows and tasks stay small on large tables."""

from trisift.operators import grid
from trisift.plans import queries as plans
from trisift.sources import mesh as meshes
from trisift.sources.mesh import grid_points

SF = "/root/testdata/sf0.001"


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_a_few_points_meet_elements_without_a_row_for_each_cell(spark):
    m = plans.mesh_of(spark, SF)
    few, columns = grid_points(m, 1).where("pid in (0, 5, 4000)"), ["pid", "eid", "shift_x", "shift_y", "x", "y"]
    a = grid.candidates_of_few(few, m, 4 * m.s).select(columns)
    b = grid.candidates_by_element(few, m, 4 * m.s).select(columns)
    assert a.count() == b.count() > 0 and a.exceptAll(b).isEmpty()
    assert "Exchange hashpartitioning(cell_x" not in plan_of(plans.clip_area(spark, SF))


def test_the_pieces_of_a_stencil_need_no_shuffle_of_cells(spark):
    df = plans.clip_pieces(spark, SF)
    assert df.count() > 0 and "Exchange hashpartitioning(cell_x" not in plan_of(df)


def test_the_regions_of_a_stencil_need_no_shuffle_of_cells(spark):
    df = plans.sql_regions(spark, SF)
    assert df.count() == 16 and "Exchange hashpartitioning(cell_x" not in plan_of(df)


def test_triangulation_takes_about_as_long_as_it_has_points():
    import time

    import numpy as np

    from trisift.operators.delaunay import triangulate

    def seconds(n):
        x, y = np.random.default_rng(n).random((2, n))
        began = time.process_time()
        assert 2 * n - 100 < len(triangulate(x, y)) < 2 * n
        return time.process_time() - began

    assert seconds(16_000) < 7 * seconds(4_000)


def _tile(degree: int):
    """A tile of 200 regular triangles, their grid points, random modes; the longest edge."""
    import numpy as np

    from trisift.functions import basis

    rng, n = np.random.default_rng(degree), 10
    x, y = (np.mgrid[0 : n + 1, 0 : n + 1] + rng.uniform(-0.25, 0.25, (2, n + 1, n + 1))) / n
    a, b, c, d = (slice(0, -1), slice(0, -1)), (slice(1, None), slice(0, -1)), (slice(1, None), slice(1, None)), (slice(0, -1), slice(1, None))
    corners = np.concatenate([np.stack([v[w] for w in t for v in (x, y)], -1).reshape(-1, 6) for t in ((a, b, c), (a, c, d))])
    r, t, _ = np.array(basis.grid_rule(max(degree, 1))).T
    px, py = (np.ravel(corners[:, k, None] + r * (corners[:, k + 2] - corners[:, k])[:, None] + t * (corners[:, k + 4] - corners[:, k])[:, None]) for k in (0, 1))
    longest = max(np.hypot(corners[:, i] - corners[:, j], corners[:, i + 1] - corners[:, j + 1]).max() for i, j in ((0, 2), (2, 4), (4, 0)))
    return corners, rng.normal(size=(len(corners), basis.n_modes(degree))), px, py, float(longest)


def test_sums_over_edges_equal_sums_over_clipped_pieces():
    import time

    import numpy as np

    from trisift.functions.integrate import Stencil
    from trisift.operators.tiles import tile_sums

    for degree in (0, 1, 2):
        corners, coef, px, py, s = _tile(degree)
        for scale in (1.0, 0.3):  # edges longer than a square are cut several times
            took = []
            for edges in (False, True):
                began = time.process_time()
                t = tile_sums(Stencil(degree, degree, s * scale, edges=edges), "element", corners, coef, px, py, s / 2)
                took.append((time.process_time() - began, t))
            (slow, a), (fast, b) = took
            assert np.abs(a.value - b.value).max() < 1e-11 and (a.tests == b.tests).all()
        assert degree != 1 or fast < slow / 2


def test_kernel_queries_read_the_orders(spark):
    for name in ("kernel_nodes_coefs", "kernel_samples", "kernel_moments", "one_sided_coefs"):
        assert any(f.endswith("/orders.parquet") for f in plans.queries()[name](spark, SF).inputFiles()), name


def test_read_model_reads_the_mesh_of_all_orders(spark):
    rows = {r["degree"]: r for r in plans.queries()["read_model"](spark, SF).collect()}
    for p, r in rows.items():
        assert r["point_total"] % r["point_reads"] == 0 and r["point_total"] > r["element_total"] > 0, p


def test_totals_of_tests_are_sums_by_box_and_shuffle_cells_only(spark, monkeypatch):
    from pyspark.sql import functions as F

    m = plans.mesh_of(spark, SF)
    p = grid_points(m, 1)
    for block in (256, 5):
        monkeypatch.setattr(grid, "BLOCK", block)
        for side, factor in (("point", None), ("element", None), ("element", 0.125)):
            want = grid.count_tests(m, p, 4 * m.s, side, factor).agg(F.sum("tests")).first()[0]
            assert grid.total_tests(m, p, 4 * m.s, side, factor).first()["tests"] == want
    assert "Exchange hashpartitioning(id" not in plan_of(plans.metrics_rollup(spark, SF))


def test_a_mesh_is_held_and_shuffled_as_few_integers(spark):
    m = plans.mesh_of(spark, SF)
    assert [t for _, t in m.held.dtypes] == ["bigint"] + ["int"] * 6
    o = plans._orders(spark, SF)
    text = plan_of(meshes.split_quads(meshes.order_sites(o, m.n), m.n))
    wide = [line for line in text.splitlines() if "Exchange hashpartitioning(strip" in line]
    assert wide and "key" not in text[text.index(wide[0]) :].splitlines()[1].split("AS strip")[0].split("[")[1]


def test_squares_count_what_pairs_count(spark, monkeypatch):
    from pyspark.sql import functions as F

    from trisift.operators import cost, squares

    for variance, n in (("LV", None), ("HV", 20)):
        m = plans.mesh_of(spark, SF, n, variance)
        p, w = grid_points(m, 1), 4 * m.s
        for side in (300, 7):
            monkeypatch.setattr(squares, "SIDE", side)
            c = grid.candidates_by_element(p, m, w)
            want = c.agg(F.count("*"), F.count_if(grid.overlap(w, F.col("x") + F.col("shift_x"), F.col("y") + F.col("shift_y")))).first()
            assert tuple(cost.true_rate(m, 1).first()) == tuple(want)
            halo = cost.halo_stats(m, 1).first()
            assert halo["hits"] == want[1] and halo["tests"] == grid.total_tests(m, p, w, "point").first()[0]
            assert 0 < halo["ring_hits"] < halo["ring_tests"] < halo["tests"]
            got = {(r["degree"], r["side"]): r["tests"] for r in cost.tests_by_square(m, ((1, "element"), (2, "point"))).collect()}
            assert got == {(1, "element"): want[0], (2, "point"): grid.total_tests(m, grid_points(m, 2), 7 * m.s, "point").first()[0]}


def test_true_overlaps_shuffle_elements_only(spark):
    for name in ("hits_true", "halo_stats"):
        assert "Exchange hashpartitioning(cell_x" not in plan_of(plans.queries()[name](spark, SF)), name


def test_joined_feeds_are_counted_without_their_pairs(spark, tmp_path):
    from pyspark.sql import functions as F

    from trisift.streaming import updates as streams

    # many events of few elements close together, in two files: pairs span batches
    e = spark.range(6000).select(F.col("id").alias("event_id"), F.expr("timestamp_micros(1700000000000000 + id * 20000000)").alias("ts"), (F.col("id") % 7).alias("user_id"), F.element_at(F.array(F.lit("a"), F.lit("b"), F.lit("c")), (F.pmod(F.xxhash64("id"), F.lit(3)) + 1).cast("int")).alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props"))
    path = str(tmp_path / "events.parquet")
    for lo, hi in ((0, 2500), (2500, 6000)):
        e.where(F.col("event_id").between(lo, hi - 1)).coalesce(1).write.mode("append").parquet(path)
    rows = e.select((F.col("event_id") % 5).alias("eid"), "ts", "event_type")
    want = rows.where("event_type = 'a'").alias("a").join(rows.where("event_type = 'c'").alias("c"), F.expr("a.eid = c.eid AND c.ts >= a.ts AND c.ts <= a.ts + INTERVAL 6 HOURS")).groupBy("a.eid").count()
    want = {r[0]: r[1] for r in want.collect()}
    for files in (1, 10):
        u = streams.update_stream(spark, path, 5, files).select("eid", "ts", (F.col("event_type") == "a").alias("first"), (F.col("event_type") == "c").alias("second"))
        assert {r[0]: r[1] for r in streams.joined_counts(u, "6 hours").collect()} == want
    assert sum(want.values()) > 20 * len(want)
    assert "joined_feeds" not in plans.stream_pairs.__code__.co_names  # which would write a row for each pair


def test_neighbours_of_events_are_counted_in_squares(spark, monkeypatch):
    from pyspark.sql import functions as F

    from trisift.operators import squares

    m = plans.mesh_of(spark, SF)
    p = plans.event_samples(spark, SF).select(F.col("id").alias("pid"), "x", "y")
    want = grid.hits(grid.candidates_by_point(p, m, 2 * m.s), 2 * m.s, by="point").groupBy("pid").agg(F.count("*"))
    for side in (300, 7):
        monkeypatch.setattr(squares, "SIDE", side)
        got = plans.neighbours_of_events(spark, SF)
        assert got.count() == p.count() and got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
    assert "Exchange hashpartitioning(cell_x" not in plan_of(got) and "Broadcast" not in plan_of(got)


def _points_by_partials(m, k):
    """Brute force: boxes grown by half a stencil, patches by the cuts."""
    from pyspark.sql import functions as F

    from trisift.operators import patches

    feet = patches.footprint(m, grid_points(m, 1), patches.bisect(m.elements, k), 4 * m.s)
    return {tuple(r) for r in feet.groupBy("pid").agg(F.count("*").alias("partials")).groupBy("partials").agg(F.count("*")).collect()}


def test_cuts_are_exact_ranks_without_a_sort_of_the_mesh(spark):
    import numpy as np

    from trisift.operators import patches

    for variance in ("ST", "LV"):  # a structured mesh has ties along every cut
        m = plans.mesh_of(spark, SF, 12, variance)
        e = m.elements.toPandas()
        sx, sy, eid = e[["agx", "bgx", "cgx"]].sum(axis=1).to_numpy(), e[["agy", "bgy", "cgy"]].sum(axis=1).to_numpy(), e["eid"].to_numpy()
        for k in (5, 300):
            want, todo = np.zeros(len(e), int), [(np.arange(len(e)), 0, k)]
            while todo:
                rows, first, parts = todo.pop()
                want[rows] = first
                if parts > 1 and len(rows):
                    at = sx if np.ptp(sx[rows]) >= np.ptp(sy[rows]) else sy
                    rows, half = rows[np.lexsort((eid[rows], at[rows]))], parts // 2
                    n = int(np.floor(len(rows) * half / parts + 0.5))
                    todo += [(rows[:n], first, half), (rows[n:], first + half, parts - half)]
            assert (patches.cuts(m.elements, k).of(sx, sy, eid) == want).all(), (variance, k)
            got = patches.bisect(m.elements, k).toPandas().set_index("eid")["patch"]
            assert (got.loc[eid].to_numpy() == want).all(), (variance, k)
    text = plan_of(patches.bisect(m.elements, 16))
    assert "Window" not in text and "Sort" not in text


def test_four_patches_shuffle_elements_only(spark, monkeypatch):
    from trisift.operators import squares

    m = plans.mesh_of(spark, SF)
    want = _points_by_partials(m, 4)
    for side in (300, 7):
        monkeypatch.setattr(squares, "SIDE", side)
        df = plans.four_patches(spark, SF)
        assert {tuple(r) for r in df.collect()} == want and len(want) > 2
    assert "Window" not in plan_of(df) and "Exchange hashpartitioning(pid" not in plan_of(df)


def test_a_sweep_of_patch_counts_is_one_pass_over_squares(spark):
    m, df = plans.mesh_of(spark, SF), plans.patch_count_sweep(spark, SF)
    got = {r["patches"]: r["partials"] for r in df.collect()}
    assert sorted(got) == sorted(plans.PATCH_COUNTS)
    for k in (4, 64):
        assert got[k] == sum(a * b for a, b in _points_by_partials(m, k))
    text = plan_of(df)
    assert "Window" not in text and "Exchange hashpartitioning(pid" not in text and text.count("Exchange hashpartitioning(tile") <= 2  # AQE may show it twice


def test_overheads_by_size_sort_no_mesh(spark):
    df = plans.overhead_by_size(spark, SF)
    small = plans.mesh_of(spark, SF, plans.ladder(spark, SF)[0])
    got = {r["elements"]: r["partials"] for r in df.collect()}
    assert got[2 * small.n * small.n] == sum(a * b for a, b in _points_by_partials(small, 16))
    assert "Window" not in plan_of(df) and "Exchange hashpartitioning(pid" not in plan_of(df)


def test_overheads_by_size_shuffle_orders_only(spark, monkeypatch):
    from trisift.operators import patches, sheets, squares

    sizes, want = sorted({*plans.ladder(spark, SF), 12}), set()
    for mesh, n in enumerate(sizes):
        m = plans.mesh_of(spark, SF, n)
        want |= {(mesh, r["partials"], r["points"]) for r in squares.footprints(m, patches.cuts(m.elements, 16).of, (1,), 1, 4 * m.s).collect()}
    for rows in (80, 7):
        monkeypatch.setattr(sheets, "ROWS", rows)
        held = sheets.build(plans._orders(spark, SF), sizes, 16)
        assert held.s == [plans.mesh_of(spark, SF, n).s for n in sizes]
        assert {tuple(r) for r in sheets.footprints(held).collect()} == want
        held.release()
    # no element is dealt to squares, whatever the size
    assert "Exchange hashpartitioning(tile" not in plan_of(plans.overhead_by_size(spark, SF))


def test_overheads_by_size_where_sites_have_no_order(spark, tmp_path):
    import duckdb

    from trisift.plans import oracles

    con = duckdb.connect()
    for name, of in (("gaps", "where hash(o_orderkey) % 10 < 8"), ("few", "where o_orderkey < 20"), ("none", "where false")):
        (tmp_path / name).mkdir()
        con.execute(f"COPY (SELECT * FROM '{SF}/orders.parquet' {of}) TO '{tmp_path}/{name}/orders.parquet' (FORMAT parquet)")
        con.execute(f"CREATE OR REPLACE VIEW orders AS SELECT * FROM '{tmp_path}/{name}/orders.parquet'")
        got = plans.overhead_by_size(spark, f"{tmp_path}/{name}").select("elements", "partials", "points")
        assert sorted(map(tuple, got.collect())) == sorted(con.execute(oracles.oracle_sql()["overhead_by_size"]).fetchall()), name


def _triangles(elements, period):
    """Elements by their corners on the torus, without rotation."""
    return {frozenset((r[f"{v}gx"] % period, r[f"{v}gy"] % period) for v in "abc") for r in elements.select(*meshes.CORNERS).collect()}


def test_a_mesh_is_repaired_in_squares_without_writing_it(spark, monkeypatch):
    from trisift.operators import delaunay, squares

    n = 24
    sites = meshes.graded(meshes.order_sites(plans._orders(spark, SF), n), n)
    want = _triangles(delaunay.repair_flips(meshes.split_quads(sites, n, ids=True), n), n * meshes.STEP)

    def written(*_):
        raise AssertionError("a round wrote the mesh")

    monkeypatch.setattr(delaunay, "cut_lineage", written)
    for side, margin in ((300, 12), (7, 12), (7, 1)):  # the last is widened, as circles leave what it covers
        monkeypatch.setattr(squares, "SIDE", side)
        monkeypatch.setattr(delaunay, "MARGIN", margin)
        m = meshes.build(sites, n, repair=True)
        assert _triangles(m.elements, n * meshes.STEP) == want
        assert sorted(r["eid"] for r in m.elements.select("eid").collect()) == list(range(2 * n * n))
        m.release()
    # every quad of a structured mesh is tied: squares agree on its diagonal, or the mesh would not be whole
    monkeypatch.setattr(delaunay, "MARGIN", 4)
    assert meshes.build(meshes.structured_sites(spark, n), n, repair=True).elements.count() == 2 * n * n


def test_prepared_elements_give_the_sums_over_clipped_pieces():
    import time

    import numpy as np

    from trisift.functions.integrate import Stencil, edge_sums, pair_sums
    from trisift.functions.knots import prepare, prepared_sums

    for degree, k in ((0, 0), (1, 1), (2, 2), (2, 1), (3, 3)):
        corners, coef, px, py, s = _tile(degree)
        rng = np.random.default_rng(degree)
        e, p = np.sort(rng.integers(0, len(corners), 30_000)), rng.integers(0, len(px), 30_000)
        for scale in (1.0, 0.3):  # elements that one line of each axis cuts, and several
            st = Stencil(degree, k, s * scale, edges=True)
            want = pair_sums(Stencil(degree, k, s * scale), px[p[::9]], py[p[::9]], corners[e[::9]], coef[e[::9]])
            began = time.process_time()
            edge_sums(st, px[p], py[p], corners[e], coef[e])
            slow = time.process_time() - began
            began = time.process_time()
            got = prepared_sums(st, prepare(st, corners, coef), e, px[p] / st.h, py[p] / st.h)
            fast = time.process_time() - began
            assert np.abs(got.value[::9] - want.value).max() < 2e-14 and (got.hit[::9] == want.hit).all() and want.hit.any()
            assert scale < 1 or k == 0 or fast < slow / 1.5


def test_blocks_of_large_patches_give_the_patches_sums(spark, monkeypatch):
    from trisift.operators import evaluate, patches, stats

    m = plans.mesh_of(spark, SF, 12)
    modes, pts, cfg = stats.project(m, plans.smooth, 1), grid_points(m, 1), evaluate.Config(patches=3, integrator="edges")
    b = patches.bisect(m.elements, 3)
    values = lambda: evaluate.filter_pipelined(m, modes, cfg).toPandas().set_index("pid")["v"].sort_index()
    feet = lambda: {tuple(r) for r in evaluate.footprint_tiles(m, pts, b, 4 * m.s).collect()}
    want, want_feet = values(), feet()
    monkeypatch.setattr(evaluate, "PER_PATCH", 12)
    parts = evaluate.partials_element_major(m, modes, cfg).select("patch", "pid")
    assert {r[0] for r in parts.select("patch").distinct().collect()} == {0, 1, 2}
    assert parts.count() > parts.distinct().count()  # several tasks to a patch
    assert (values() - want).abs().max() < 1e-12 and feet() == want_feet
    assert evaluate.footprint_tiles(m, pts, b, 4 * m.s).count() == len(want_feet)


def test_an_owner_reduction_makes_the_partials_once(spark):
    assert "FlatMapCoGroupsInPandas" not in plan_of(plans.queries()["reduce_by_owner"](spark, SF))


def test_strided_blocks_copy_no_element_for_each_block(spark, monkeypatch):
    import pandas as pd

    from trisift.operators import evaluate, stats

    m = plans.mesh_of(spark, SF, 38)
    cfg = evaluate.Config(patches=16, integrator="edges", deal="strided")
    parts = evaluate.partials_point_major(m, stats.polynomial_modes(m, plans.LINEAR, 1), cfg)
    got = parts.toPandas()
    assert (got.patch == got.pid % 16).all() and len(got) == got.pid.nunique() == 6 * 38 * 38
    assert got.tests.sum() == grid.total_tests(m, grid_points(m, 1), 4 * m.s, "point").first()["tests"]

    def elements(*_, **__):
        def run(key, ee, pp):
            return pd.DataFrame({"patch": [0], "pid": [len(pp)], "v": [0.0], "tests": [len(ee)], "hits": [0], "pieces": [0], "flops": [0]})

        return run

    # an element goes to the tiles that it is near; to each block it would go over twice, copies across the border counted
    monkeypatch.setattr(evaluate, "_run", elements)
    tasks = evaluate.partials_point_major(m, stats.polynomial_modes(m, plans.LINEAR, 1), cfg).toPandas()
    assert tasks.pid.sum() == 6 * 38 * 38 and tasks.tests.sum() < 1.5 * 16 * 2 * 38 * 38
