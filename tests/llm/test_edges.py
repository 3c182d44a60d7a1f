"""Every operator on odd rows and on an empty table: a defined result, a row for each row."""

import pytest
from tests.llm.fixtures import ROWS, documents, empty

from trisift.llm import exact_dedup, fingerprints, language, line_dedup, merge_dropout, mixing, near_join, quality, span_dedup, style_tree


def labels(spark, rows=((3, 1, 0), (3, 0, 0), (5, 0, 0), (6, 1, 0), (7, None, 1), (None, 1, None))):
    return spark.createDataFrame(list(rows), "doc_id long, quality int, toxic int")


OPERATORS = {
    "line_dedup": lambda s, d: line_dedup.line_dedup(d),
    "near_join": lambda s, d: near_join.near_join(d),
    "quality": lambda s, d: quality.op4(d, labels(s)),
    "fingerprints": lambda s, d: fingerprints.fingerprint_documents(d),
    "merge_dropout": lambda s, d: merge_dropout.encode_documents(d),
    "language": lambda s, d: language.op7(d),
    "span_dedup": lambda s, d: span_dedup.span_dedup(d),
    "mixing": lambda s, d: mixing.op9(d),
    "exact_dedup": lambda s, d: exact_dedup.op10(d),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows(spark, name):
    rows = OPERATORS[name](spark, documents(spark)).collect()
    assert len(rows) == len(ROWS)
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in rows) == sorted((r[0] is None, r[0] or 0) for r in ROWS)


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_table(spark, name):
    assert OPERATORS[name](spark, empty(spark)).collect() == []


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_defined_results(spark):
    d = documents(spark)
    e = by_id(exact_dedup.op10(d))
    assert e[3]["keep_id"] == 4 and e[3]["group_size"] == 3 and not e[3]["kept"] and e[4]["kept"]
    assert e[1]["keep_id"] == e[2]["keep_id"] == 2 and e[1]["text_sha256"].startswith("e3b0c442")
    n = by_id(near_join.near_join(d))
    assert n[4]["class_id"] == 3 and n[4]["n_links"] == 2 and n[1]["class_id"] == 1 and n[2]["class_id"] == 1
    assert n[9]["class_id"] == 9 and n[9]["n_links"] == 0
    g = by_id(language.op7(d))
    assert g[1]["lang_pred"] == g[2]["lang_pred"] == g[8]["lang_pred"] == g[9]["lang_pred"] == "und" and g[10]["lang_pred"] != "und"
    f = by_id(fingerprints.fingerprint_documents(d))
    assert f[3]["fingerprint"] == f[4]["fingerprint"] and f[1]["fingerprint"] == "" and f[2]["n_chars"] == 0
    m = by_id(mixing.op9(d))
    assert m[1]["size"] == 0 and m[6]["size"] == 30_000 and all(0 <= r["taken"] <= 2 * r["size"] for r in m.values())
    s = by_id(span_dedup.span_dedup(d))
    assert s[1]["text"] is None and s[10]["text"] == ROWS[11][1]
    t = by_id(merge_dropout.encode_documents(d))
    assert all(r["lossless"] for r in t.values()) and t[1]["n_tokens"] == t[2]["n_tokens"] == 0
    q = by_id(quality.op4(d, labels(spark)))
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in q.values())
    a = by_id(line_dedup.line_dedup(d))
    assert a[1]["text"] is None and a[1]["n_lines"] == 0 and a[10]["text"] == ROWS[11][1]


def test_quality_with_one_class(spark):
    rows = quality.op4(documents(spark), labels(spark, [(3, 1, 0), (5, 1, 0), (6, 1, 0)])).collect()
    assert len(rows) == len(ROWS) and {r["score"] for r in rows} <= {1.0, 0.5}


def test_pages(spark):
    pages = spark.createDataFrame([(1, None, None, 5), (2, "https://A.example/x", "", 5), (None, "https://a.example/y", "<article><p>one &amp; two", 5), (3, "not a url", "<p>3", 5), (3, "not a url", "<p>3", 5)], "page_id long, url string, html string, low int")
    rows = {(r["page_id"], r["text"]) for r in style_tree.extract(pages).collect()}
    assert rows == {(1, ""), (2, ""), (None, "one & two"), (3, "3")}
    assert style_tree.extract(pages.limit(0)).collect() == []


def test_pipeline_stages_on_odd_rows(spark):
    import corpus_pipeline as p

    d = documents(spark)
    for name, stage in p.STAGES:
        out = stage(spark, d, "")
        rows = out.collect()
        assert stage(spark, empty(spark), "").collect() == []
        if name == "sentencepiece":
            assert len(rows) == len(ROWS)
        else:
            assert out.columns == d.columns, name
            ids = {r["doc_id"] for r in rows}
            assert ids >= {10, 11} - ({10, 11} if name == "mixing" else set())
            assert (3 not in ids and 4 in ids) if name == "exact_dedup" else True
            assert (4 not in ids and 3 in ids) if name == "ngram_join" else True
            assert ids == {3, 4, 5, None, 6, 7, 10, 11} if name == "language_id" else True
