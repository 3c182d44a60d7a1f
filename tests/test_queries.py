"""Queries at the smallest scale against their SQL in DuckDB."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from trisift.plans import oracles
from trisift.plans import queries as plans

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Left to the larger scales: many seconds each.
SLOW = {"filter_quadratic", "filter_cubic", "tests_pivot", "metrics_cube", "delaunay_violations", "filter_embeddings"}


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("set max_temp_directory_size = '500MB'; set memory_limit = '4GB'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def canonical(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    cell = lambda v: float(f"{v:.9g}") if isinstance(v, float) else v
    return sorted((tuple(cell(r[i]) for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(set(oracles.oracle_sql()) - SLOW))
def test_query(spark, duck, name):
    df = plans.queries()[name](spark, SF)
    got = canonical([tuple(r) for r in df.collect()], df.columns)
    cursor = duck.execute(oracles.oracle_sql()[name])
    columns = [c[0] for c in cursor.description]
    assert sorted(columns) == sorted(df.columns)
    assert got == canonical(cursor.fetchall(), columns)


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_every_sql_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_engine_does_not_import_the_text_package():
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for folder, _, names in os.walk(os.path.join(root, "trisift")):
        if os.path.basename(folder) == "llm":
            continue
        for n in names:
            if n.endswith(".py"):
                with open(os.path.join(folder, n)) as f:
                    assert "llm" not in f.read(), n
