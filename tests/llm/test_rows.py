"""Rows are told by their texts: repeated and missing ids, hot groups, small and large tables of decisions."""

import itertools
import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.llm.fixtures import SCHEMA, frame
from trisift.llm import common, exact_dedup, language, mixing, near_join, quality
from trisift.llm import textvec as tv

NEAR = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen " * 2
ROWS = [
    (3, "alpha beta", "a"),
    (4, "alpha beta", "a"),
    (3, "unique other text", "a"),
    (9, "twin", "b"),
    (9, "twin", "b"),
    (None, "no id", "b"),
    (None, "no id", None),
    (None, "other without an id", None),
    (None, "twin", "b"),
    (7, NEAR + "x", "c"),
    (7, NEAR + "y", "c"),
    (8, NEAR + "z", "c"),
    (None, NEAR + "w", "c"),
]


@pytest.fixture(params=["broadcast", "shuffle", "hot"])
def way(request, monkeypatch):
    """The ways in which decisions reach rows."""
    if request.param != "broadcast":
        monkeypatch.setattr(common, "BROADCAST_BYTES", -1)
    if request.param == "hot":
        monkeypatch.setattr(common, "LEAST_HOT", 1)
    return request.param


def kept(df):
    return sorted(((r["doc_id"], r["text"]) for r in df.collect()), key=repr)


def test_exact_dedup_keeps_one_row_of_each_text(spark, way):
    got = kept(exact_dedup.deduplicated(frame(spark, ROWS)))
    assert sorted(t for _, t in got) == sorted({t for _, t, _ in ROWS})
    assert {(4, "alpha beta"), (3, "unique other text"), (9, "twin"), (None, "no id")} <= set(got)


def test_exact_dedup_rows(spark, way):
    rows = exact_dedup.op10(frame(spark, ROWS)).collect()
    assert len(rows) == len(ROWS)
    by = {(r["doc_id"], r["text_sha256"][:8], r["keep_id"], r["group_size"], r["kept"]) for r in rows}
    import hashlib

    h = lambda t: hashlib.sha256(t.encode()).hexdigest()[:8]
    assert {(3, h("alpha beta"), 4, 2, False), (4, h("alpha beta"), 4, 2, True), (3, h("unique other text"), 3, 1, True), (9, h("twin"), 9, 3, True), (None, h("twin"), 9, 3, False)} <= by


def test_an_emptied_index_changes_the_result(spark, monkeypatch):
    rows = frame(spark, [(i, f"text {i % 20}", "s") for i in range(60)])
    right = kept(exact_dedup.op10(rows).select("doc_id", F.col("keep_id").alias("text")))
    assert right == sorted(((i, 40 + i % 20) for i in range(60)), key=repr)
    lookup = exact_dedup.lookup
    monkeypatch.setattr(exact_dedup, "lookup", lambda *a: lookup(*a).limit(0))
    assert kept(exact_dedup.op10(rows).select("doc_id", F.col("keep_id").alias("text"))) != right


def test_language_stage_judges_each_row(spark):
    rows = [(3, "123", "s"), (3, "unique other text", "s"), (5, "?!", "s"), (None, "more text", "s"), (None, None, "s")]
    assert kept(language.in_a_language(frame(spark, rows))) == [(3, "unique other text"), (None, "more text")]
    none = frame(spark, ROWS).withColumn("lang", F.lit(None).cast("string"))
    assert len(language.in_a_language(none).collect()) == len(ROWS)


def test_texts_under_one_id_are_compared(spark, way):
    rows = frame(spark, ROWS)
    got = near_join.near_join(rows).collect()
    assert len(got) == len(ROWS)
    near = [r for r in got if r["class_id"] == 7]
    assert len(near) == 4 and all(r["n_links"] == 3 for r in near) and sum(r["kept"] for r in near) == 1
    texts = [t for _, t in kept(near_join.one_of_each(rows))]
    assert sorted(t.strip() if len(t) < 40 else "near" for t in texts) == sorted(["alpha beta", "unique other text", "twin", "no id", "other without an id", "near"])


def test_an_id_with_two_texts_loses_no_link(spark):
    rng = random.Random(11)
    rows = []
    for i in range(20):
        base = [f"w{rng.randrange(10**6)}" for _ in range(60)]
        rows += [(i, " ".join(base), "s"), (i, f"another text number {i} " + " ".join(f"v{rng.randrange(10**6)}" for _ in range(9)), "s"), (100 + i, " ".join([*base, "more"]), "s")]
    got = near_join.near_join(frame(spark, rows)).collect()
    assert sum(r["n_links"] == 1 for r in got) == 40 and all(r["class_id"] == r["doc_id"] - 100 for r in got if r["doc_id"] >= 100)


def test_mixing_ways_and_sql(spark, way, monkeypatch):
    monkeypatch.setattr(mixing, "RANGE_ROWS", 3)
    rng = random.Random(12)
    rows = [(i if i % 5 else None, "w " * rng.randrange(12), rng.choice(["a", "b", "long name", None, "é"])) for i in range(200)]
    rows += [(77, "hot copies of one row", "a")] * 300 + [(None, "and without id", "b")] * 50 + [(5, None, "b"), (6, "", None)]
    d = frame(spark, rows)
    con = duckdb.connect()
    con.register("documents", d.toArrow())
    order = ["doc_id", "size", "source_size", "target", "taken"]
    want = con.execute(f"SELECT {', '.join(order)} FROM ({mixing.SQL})").fetchall()
    got = [tuple(r) for r in mixing.op9(d).select(*order).collect()]
    cell = lambda r: repr(tuple(None if x is None or x != x else round(float(x), 6) for x in r))
    assert sorted(map(cell, got)) == sorted(map(cell, want))
    assert all(0 <= r[4] <= 2 * r[1] for r in got)
    out = mixing.mixed(d).groupBy("source").agg(F.sum(common.n_words(F.col("text"))).alias("n")).collect()
    target = {r["source"]: r["target"] for r in mixing.mix(d).select("source", "target").distinct().collect()}
    # at most one group of equal rows is rounded to a whole time
    assert all(abs(r["n"] - target[r["source"]]) <= (300 * 5 if r["source"] == "a" else 50 * 3) for r in out)


def test_weights_follow_the_order_of_sources(spark):
    names = [f"www.{chr(97 + i % 26)}{i}" for i in range(500)] + [None, "", "é", "￿", "\U0001f600"]
    sizes = spark.createDataFrame([(n, 10) for n in names], "source string, source_size long").repartition(7)
    got = {r["source"]: r["weight"] for r in mixing.ranked_sources(sizes, (3, 1, 2)).collect()}
    order = sorted((n for n in names if n is not None), key=lambda s: s.encode()) + [None]
    assert got == {n: (3, 1, 2)[i % 3] for i, n in enumerate(order)}


def test_components_with_hubs(spark, monkeypatch):
    monkeypatch.setattr(common, "LEAST_HOT", 1)
    monkeypatch.setattr(common, "HOT_SHARE", 20)
    edges = [(0, i) for i in range(1, 80)] + [(100 + i, 200) for i in range(40)] + [(300, 301), (301, 302)]
    got = {r["id"]: r["comp"] for r in common.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(1, 80)} | {i: 100 for i in [*range(101, 140), 200]} | {301: 300, 302: 300}


# ---- the field of quality ----


def chains(rng, n=6, d=3):
    lo = np.concatenate([[0], np.cumsum(rng.integers(1, 6, n))])
    return rng.normal(size=(lo[-1], d)), rng.integers(0, 2, lo[-1]).astype(float), lo, rng.uniform(0.2, 2, n)


def test_gradient_is_that_of_the_likelihood():
    rng = np.random.default_rng(3)
    x, y, lo, w = chains(rng)
    p = rng.normal(size=x.shape[1] + 4)
    _, g = quality.loss(p, x, y, lo, w)
    for k in range(len(p)):
        e = np.zeros(len(p))
        e[k] = 1e-5
        assert abs((quality.loss(p + e, x, y, lo, w)[0] - quality.loss(p - e, x, y, lo, w)[0]) / 2e-5 - g[k]) < 1e-6


def test_marginals_are_those_of_all_labellings():
    rng = np.random.default_rng(4)
    x, _, lo, w = chains(rng)
    node, pair = rng.normal(size=(len(x), 2)), rng.normal(size=(2, 2))
    good, pairs, z = quality.marginals(node, pair, lo, w)
    want, want_pairs, want_z = np.zeros(len(x)), np.zeros((2, 2)), 0.0
    for k, (a, b) in enumerate(itertools.pairwise(lo)):
        total = 0.0
        own, own_pairs = np.zeros(b - a), np.zeros((2, 2))
        for labels in itertools.product((0, 1), repeat=int(b - a)):
            p = np.exp(sum(node[a + i, c] for i, c in enumerate(labels)) + sum(pair[c, e] for c, e in itertools.pairwise(labels)))
            total += p
            own += p * np.array(labels)
            for c, e in itertools.pairwise(labels):
                own_pairs[c, e] += p
        want[a:b] = own / total
        want_pairs += w[k] * own_pairs / total
        want_z += w[k] * np.log(total)
    assert np.allclose(good, want) and np.allclose(pairs, want_pairs) and abs(z - want_z) < 1e-9


# ---- languages without a limit to their number ----


def test_more_than_three_languages():
    rng = np.random.default_rng(6)
    names = list("pqrst")
    counts = np.zeros((language.BUCKETS, 5))
    import pyarrow as pa

    words = [["".join(chr(97 + (k * 5 + int(c)) % 26) for c in rng.integers(0, 5, 7)) for _ in range(40)] for k in range(5)]
    for k in range(5):
        data, offsets = tv.buffers(pa.array([" ".join(words[k] * 20)]))
        b, ok = language.trigrams(data, offsets)
        counts[:, k] = np.bincount(b[ok], minlength=language.BUCKETS)
    model = language.Model(names, counts)
    text = "\n".join(" ".join(rng.choice(words[k], 80)) for k in range(5))
    share, _ = model.mixtures(pa.array([text, " ".join(words[1])]))
    assert (share[0] > 0.1).sum() == 5 and (share[1] > 0).sum() == 1


def test_schema_of_stages_keeps_columns_with_clashing_names(spark):
    d = frame(spark, ROWS).withColumn("_source", F.lit("kept")).withColumn("key", F.lit(5)).withColumn("digest", F.lit("d")).withColumn("letter", F.lit(1))
    for stage in (language.in_a_language, exact_dedup.deduplicated, near_join.one_of_each, mixing.mixed):
        out = stage(d)
        assert out.columns == d.columns and all(r["_source"] == "kept" and r["key"] == 5 and r["digest"] == "d" for r in out.collect())
    assert SCHEMA.count(",") + 1 == len(d.columns) - 4


# ---- fingerprints: the next document, over any distribution of ids ----


def test_next_documents_over_ranges(spark):
    import hashlib

    from trisift.llm import fingerprints

    rng = random.Random(15)
    ids = [rng.randrange(50) for _ in range(60)] + [10**15 + i for i in range(80)] + [-(2**62), 2**62, None, None]
    rows = [(i, f"text {k} " + " ".join(f"w{rng.randrange(99)}" for _ in range(20)), "s") for k, i in enumerate(ids)] + [(7, "same row", "s")] * 30
    spark.conf.set("spark.sql.shuffle.partitions", "13")
    got = fingerprints.fingerprint_documents(frame(spark, rows)).collect()
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    hashes = {r["t"]: r["h"] for r in spark.createDataFrame([(t,) for _, t, _ in rows], "t string").distinct().withColumn("h", F.xxhash64("t")).collect()}
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0), hashes[r[1]]))
    want = [(i, len(t), hashlib.sha256((t[: len(t) - len(t) // 2] + f[: len(t) // 2]).encode()).hexdigest()) for (i, t, _), (_, f, _) in zip(order, order[1:] + order[:1])]
    assert sorted(((r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in got), key=repr) == sorted(want, key=repr)
