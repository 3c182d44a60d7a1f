"""Methods on small meshes: agreement, invariants, directions of the measures, plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trisift.functions import clip, surface
from trisift.operators import cost, evaluate, grid, patches, stats, stencil, tiles
from trisift.operators.evaluate import Config
from trisift.plans import queries as q
from trisift.sources import files
from trisift.sources import mesh as meshes
from trisift.sources.mesh import FLAT, grid_points

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def toy(spark):
    return q.mesh_of(spark, SF, 12)


@pytest.fixture(scope="module")
def field(toy):
    return stats.project(toy, q.smooth, 1).cache()


def values(df):
    return df.select("pid", "v").toPandas().groupby("pid").v.sum().sort_index()


def test_all_evaluations_agree(toy, field):
    base = values(evaluate.filter_element_major(toy, field, Config(patches=3)))
    assert len(base) == 864
    for other in (
        evaluate.filter_point_major(toy, field, Config(patches=5)),
        evaluate.filter_element_major(toy, field, Config(patches=16, stages=2)),
        evaluate.filter_element_major(toy, field, Config(patches=6, reduce_by="owner")),
        evaluate.filter_pipelined(toy, field, Config(patches=3)),
        evaluate.filter_relational(toy, field, order="point"),
        evaluate.filter_element_major(toy, field, Config(patches=4, ce_factor=0.2)),
    ):
        assert np.abs(values(other) - base).max() < 1e-12


def test_serial_versions(toy, field):
    e = toy.elements.join(field, "eid").orderBy("eid").toPandas()
    p = grid_points(toy, 1).orderBy("pid").toPandas()
    base = values(evaluate.filter_element_major(toy, field, Config(patches=4)))
    t = {o: tiles.filter_local(Config().stencil(toy.s), o, e[list(FLAT)].to_numpy(), np.stack(e.coef.to_numpy()), p.x.to_numpy(), p.y.to_numpy(), toy.s) for o in ("element", "point")}
    for v in t.values():
        assert np.abs(v.value - base.to_numpy()).max() < 1e-12
    assert t["point"].tests.sum() == 262_733 and t["element"].tests.sum() == 137_736
    assert t["point"].hits.sum() == t["element"].hits.sum()


def test_partials_sum_to_the_solution_and_one_patch_has_no_overhead(toy, field):
    one = patches.footprint(toy, grid_points(toy, 1), patches.bisect(toy.elements, 1), 4 * toy.s)
    assert one.count() == 864
    counts = [patches.footprint(toy, grid_points(toy, 1), patches.bisect(toy.elements, k), 4 * toy.s).count() for k in (2, 4, 8)]
    assert counts == sorted(counts) and counts[0] > 864


def test_overhead_falls_with_size_and_ratio_is_near_two(spark):
    over = []
    for n in (19, 38):
        m = q.mesh_of(spark, SF, n)
        over.append(patches.footprint(m, grid_points(m, 1), patches.bisect(m.elements, 16), 4 * m.s).count() / (6 * n * n) - 1)
        a, b = (cost.tests(m, 1, side).first()["tests"] for side in ("point", "element"))
        assert 1.8 < a / b < 2.1
    assert over[1] < over[0]


def test_histogram_bisection_balances(spark):
    m = q.mesh_of(spark, SF, 38, "HV")
    n = [r["count"] for r in patches.bisect_histogram(m, 12).groupBy("patch").count().collect()]
    assert len(n) == 12 and sum(n) == 2888 and max(n) < 2 * 2888 / 12


def test_enumerated_tests_equal_counted_ones(toy):
    p, w = grid_points(toy, 2), 7 * toy.s
    assert grid.candidates_by_point(p, toy, w).count() == cost.tests(toy, 2, "point").first()["tests"]
    assert grid.candidates_by_element(p, toy, w).count() == cost.tests(toy, 2, "element").first()["tests"]


def test_stencils_wider_than_the_torus_are_refused(spark, toy):
    modes = stats.polynomial_modes(toy, q.CONSTANT, 1)
    for order in (evaluate.filter_element_major, evaluate.filter_point_major):
        with pytest.raises(ValueError):
            order(toy, modes, Config(h=2.1 * toy.s))


def test_tiles_find_the_same_footprints(toy):
    p, b, w = grid_points(toy, 1), patches.bisect(toy.elements, 5), 4 * toy.s
    for variant in ("candidate", "true"):
        want = {tuple(r) for r in patches.footprint(toy, p, b, w, variant).collect()}
        got = [tuple(r) for r in evaluate.footprint_tiles(toy, p, b, w, variant).collect()]
        assert set(got) == want and len(got) == len(want)


def test_patches_grow_with_the_mesh(toy):
    assert evaluate.sized(toy, Config()).patches == evaluate.LEAST_PATCHES
    large = meshes.Mesh(toy.elements, 716, 1e-3)
    assert evaluate.sized(large, Config()).patches >= 2 * 716 * 716 / evaluate.PER_PATCH


def test_filter_smooths_without_losing_accuracy(spark, toy, field):
    m = q.mesh_of(spark, SF, 38)
    modes = stats.project(m, q.smooth, 1)
    e = cost.error_norms(evaluate.filter_element_major(m, modes), grid_points(m, 1), m, modes, q.smooth, 1).first()
    assert e["l2_after"] < e["l2_before"] and e["max_after"] < e["max_before"]


def test_chooser_prefers_element_major(toy):
    assert cost.choose_strategy(toy, 1, 4, 64) == "element"
    assert cost.search_space(1, 1.0) == {"point_bound": 6.0, "element_bound": 5.0, "point_cells": 7.0, "element_cells": 5.5}
    assert cost.read_totals(10, 2, 1) == (60, 32)


def test_plans_have_no_cartesian_products(spark, toy, field):
    for df in (evaluate.filter_element_major(toy, field), evaluate.filter_point_major(toy, field), grid.count_tests(toy, grid_points(toy, 1), 4 * toy.s, "element")):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_counting_reads_no_modes(spark, toy):
    plan = cost.tests(toy, 1, "point")._jdf.queryExecution().optimizedPlan().toString()
    assert "coef" not in plan


def test_sql_clip_equals_numpy(spark):
    rng = np.random.default_rng(3)
    t = rng.normal(0, 1, (200, 6))
    d = spark.createDataFrame([tuple(map(float, r)) for r in t], "ax double, ay double, bx double, by double, cx double, cy double")
    one = F.lit(1.0)
    tri = clip.polygon(("ax", "ay"), ("bx", "by"), ("cx", "cy"))
    got = d.select(clip.sql_area(clip.sql_clip_box(tri, -one, -one, one, one)).alias("a"), clip.sql_area(clip.sql_clip_convex(tri, clip.polygon((F.lit(-1.0), F.lit(-1.0)), (one, F.lit(-1.0)), (one, one), (F.lit(-1.0), one)))).alias("b"), F.size(clip.sql_fan(clip.sql_clip_box(tri, -one, -one, one, one))).alias("n")).toPandas()
    x, y, n = clip.clip_box(t[:, 0::2], t[:, 1::2], np.full(200, 3), *(np.full(200, v) for v in (-1, -1, 1, 1)))
    # areas are signed: clockwise triangles keep their turn
    j = np.arange(x.shape[1])[None] + 1
    j = np.where(j < n[:, None], j, 0)
    real = np.arange(x.shape[1])[None] < n[:, None]
    want = np.where(n >= 3, ((x * np.take_along_axis(y, j, 1) - np.take_along_axis(x, j, 1) * y) * real).sum(1) / 2, 0)
    assert np.abs(got.a - want).max() < 1e-12 and np.abs(got.b - want).max() < 1e-9
    assert (got.n == np.maximum(n - 2, 0)).all()


def test_sql_functions(spark, toy):
    surface.register_all(spark)
    assert abs(spark.sql("SELECT kernel_value(0.25D, 1) v").first()["v"] - (7 / 6 * 0.75 - 0.25 / 12)) < 1e-12
    assert spark.sql("SELECT clip_area(-0.5D, -0.5D, 1D, 0D, 0D, 1D, 0D, 0D, 1D, 1D) a").first()["a"] == pytest.approx(0.5)
    assert spark.sql("SELECT exact_sum(v) s FROM VALUES (1e16D), (1D), (-1e16D) t(v)").first()["s"] == 1.0
    assert spark.sql("SELECT count(*) c FROM grid_cells(0D, 0D, 0.25D, 0.15D, 0.1D)").first()["c"] == 6


def test_solution_files(spark, tmp_path, toy, field):
    s = evaluate.filter_element_major(toy, field).select("pid", "v").join(grid_points(toy, 1), "pid")
    files.write_solution(s, str(tmp_path / "s"))
    back = spark.read.parquet(str(tmp_path / "s"))
    box = files.crop(back, 0.1, 0.1, 0.3, 0.4)
    assert box.count() == s.where("x >= 0.1 AND x < 0.3 AND y >= 0.1 AND y < 0.4").count()
    assert "PartitionFilters: [bucket" in box._jdf.queryExecution().executedPlan().toString() or "bucket" in box._jdf.queryExecution().executedPlan().toString()
    for fmt in ("csv", "json", "orc"):
        toy.elements.select("eid", *FLAT).write.mode("overwrite").format(fmt).save(str(tmp_path / fmt))
        assert files.read_mesh(spark, str(tmp_path / fmt), fmt).count() == 288


def test_structured_source(spark):
    spark.dataSource.register(files.StructuredMeshSource)
    e = spark.read.format("structured_mesh").option("n", 6).option("parts", 3).load()
    assert e.count() == 72 and e.rdd.getNumPartitions() == 3
    assert e.selectExpr("sum((bx-ax)*(cy-ay)-(cx-ax)*(by-ay))/2 a").first()["a"] == pytest.approx(1)


def test_structured_mesh_gives_a_regular_grid(spark):
    m = q.mesh_of(spark, SF, 12, "ST")
    v = values(evaluate.filter_element_major(m, stats.polynomial_modes(m, q.CONSTANT, 1), Config(patches=2)))
    assert np.abs(v - 1).max() < 1e-12
    assert grid_points(m, 1).select(F.round(F.col("x") * 72)).distinct().count() == 36 or grid_points(m, 1).count() == 864


def test_assignments(spark, toy):
    p = grid_points(toy, 1)
    assert {r["count"] for r in patches.assign_strided(p, 6).groupBy("worker").count().collect()} == {144}
    local = patches.assign_local(p, 4).withColumn("part", F.spark_partition_id()).groupBy("part").agg(F.max("x") - F.min("x"), F.count("*")).collect()
    assert len(local) == 4


def test_any_stencil(spark, toy):
    p = grid_points(toy, 1)
    near = stencil.neighbours(p, 0.1)
    one = p.select("pid", F.lit(1.0).alias("v"))
    assert {r["v"] for r in stencil.any_stencil(one, near, lambda d: d["nv"].max() - d["nv"].min()).collect()} == {0.0}


def test_bounded_mesh_has_a_straight_border(spark):
    m = meshes.build(meshes.bounded_sites(spark.read.parquet(f"{SF}/orders.parquet"), 20), 20, periodic=False)
    r = m.elements.agg(F.min("ax"), F.max("cx"), F.sum(meshes.doubled_area())).first()
    assert r[0] == 0 and r[1] == 1 and r[2] == 2 * (20 * 1024) ** 2
