"""Meshes and measures take in the whole table at every size."""

import duckdb

from trisift.plans import queries as plans
from trisift.sources import mesh as meshes

DATA = "/root/testdata"


def test_the_default_lattice_of_whole_meshes_grows_with_the_table(spark):
    for sf in ("sf0.001", "sf0.01", "sf0.1"):
        rows = duckdb.sql(f"SELECT count(*) FROM '{DATA}/{sf}/orders.parquet'").fetchall()[0][0]
        n = meshes.lattice_size(spark.read.parquet(f"{DATA}/{sf}/orders.parquet"))
        assert n * n <= rows < (n + 1) * (n + 1)


def test_every_order_line_has_a_site(spark):
    lines = spark.read.parquet(f"{DATA}/sf0.001/lineitem.parquet")
    own, most = duckdb.sql(f"SELECT count(DISTINCT l_orderkey * 7 + l_linenumber), max(l_orderkey * 7 + l_linenumber - 1) FROM '{DATA}/sf0.001/lineitem.parquet'").fetchall()[0]
    n = meshes.line_lattice(lines)
    sites = meshes.line_sites(lines, n)
    assert (n - 1) * (n - 1) <= most < n * n == sites.count()
    assert sites.join(lines.select(meshes.line_site().alias("key")).distinct(), "key").count() == own
    assert plans.queries()["tests_largest"](spark, f"{DATA}/sf0.001").first()["elements"] == 2 * n * n
