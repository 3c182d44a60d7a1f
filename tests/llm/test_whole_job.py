"""Cases that a limit used to leave out."""

import random

import numpy as np

from tests.llm.fixtures import frame
from tests.llm.test_results import SF, sentence, words
from trisift.llm import language, merge_dropout, span_dedup, style_tree

# ---- 8 spans ----


def test_passages_of_over_50_words_go_wherever_they_start(spark):
    rng = random.Random(18)
    rows, passages = [], []
    for n in range(51, 61):
        for marks in ([], [18, 35], [9, 20, 33, 44], [30]):
            p = words(rng, n, 10**7)
            for k in marks:
                p[k - 1] += "."
            passages.append(p)
    for copy in range(3):
        for k, p in enumerate(passages):
            before, after = ([sentence(rng, 12) for _ in range(3)] for _ in range(2))
            joined = [*before, *words(rng, rng.randrange(1, 22), 10**7), *p, *words(rng, rng.randrange(1, 22), 10**7), ".", *after]
            rows.append((copy * len(passages) + k, " ".join(joined), "s"))
    got = {r["doc_id"]: r["text"].split() for r in span_dedup.span_dedup(frame(spark, rows)).collect()}
    for i, text, _ in rows:
        p = passages[i % len(passages)]
        stays = len(set(p) & set(got[i]))
        if i < len(passages):
            assert got[i] == text.split()
        else:
            assert stays <= 2 * (span_dedup.RUN - span_dedup.LONG_WORDS)
            assert [w for w in got[i] if w not in p] == [w for w in text.split() if w not in p]


# ---- 2 main text ----


def test_deep_boilerplate_goes(spark):
    page = "<body>" + "<div>" * 60 + "<section>Same line on all pages</section><section><p>Story {i} told once</p></section>"
    pages = spark.createDataFrame([(i, "//deep.example", page.format(i=i)) for i in range(20)], "page_id long, url string, html string")
    assert {r["page_id"]: r["text"] for r in style_tree.extract(pages).collect()} == {i: f"Story {i} told once" for i in range(20)}


def test_very_deep_pages_take_little():
    p = style_tree.read("<body>" + "<div>" * 5000 + "deep")
    assert len(p.path) > 5000 and p.text == ["deep"]
    for low, want in ((1, "deep"), (p.path[100], ""), (p.feature[0], "")):
        assert style_tree.main_text(p.path, p.parent, p.text, p.node, p.feature, frozenset([low])) == want


# ---- 6 pieces ----


def test_a_words_places_are_cut_apart():
    model = merge_dropout.MergeModel()
    ids, to = merge_dropout.encode(model, [" ".join(["international"] * 300)], np.zeros(1, np.int64))
    text, forms, form = 0, set(), []
    for i in ids.tolist():
        piece = model.decode(np.array([i]))
        if text and text % 13 == 0:
            forms.add(tuple(form))
            form, text = [], 0
        form.append(i)
        text += len(piece.strip())
    assert len(forms) > 16
    again = merge_dropout.encode(model, [" ".join(["international"] * 300)], np.zeros(1, np.int64))
    assert np.array_equal(ids, again[0]) and np.array_equal(to, again[1])


# ---- language, in the pipeline ----


def test_letters_in_no_language_go_and_clean_documents_stay(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rng = random.Random(7)
    noise = [" ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(60)), "漢字仮名交じり文です。" * 10, "это русский текст о погоде " * 5, "1 2 3 ..."]
    first = docs.agg({"doc_id": "max"}).first()[0] + 1
    odd = spark.createDataFrame([(first + i, t, None, "s", len(t)) for i, t in enumerate(noise)], "doc_id long, text string, lang string, source string, n_chars long")
    kept = language.in_a_language(docs.select("doc_id", "text", "lang", "source", "n_chars").unionByName(odd))
    assert {r[0] for r in kept.select("doc_id").collect()} == {r[0] for r in docs.select("doc_id").collect()}


def test_without_a_model_letters_stay(spark):
    rows = spark.createDataFrame([(1, "some text", None), (2, "123", None), (3, None, None)], "doc_id long, text string, lang string")
    assert [r["doc_id"] for r in language.in_a_language(rows).collect()] == [1]
