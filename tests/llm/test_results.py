"""Results against brute force, round trips, and held-out accuracy."""

import hashlib
import random
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tests.llm.fixtures import frame
from trisift.llm import exact_dedup, fingerprints, line_dedup, merge_dropout, near_join, span_dedup, style_tree
from trisift.llm import queries as q
from trisift.llm import textvec as tv
from trisift.llm.common import components

SF = "/root/testdata/sf0.01"


def words(rng, n, v=3000):
    return [f"w{rng.randrange(v)}" for _ in range(n)]


def shingles(text):
    w = text.split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


# ---- shared pieces ----


def test_words_and_shingles_are_those_of_split():
    rng = random.Random(1)
    texts = ["", " ", "a", " one  two\tthree\nfour ", " ".join(words(rng, 40)), "é ü ñ\x0bß 漢字"] + [" ".join(words(rng, rng.randrange(12), 5)) for _ in range(50)]
    data, offsets = tv.buffers(pa.array(texts))
    starts, ends, wo = tv.word_spans(data, offsets)
    assert [[data[a:b].tobytes().decode() for a, b in zip(starts[x:y], ends[x:y])] for x, y in zip(wo, wo[1:])] == [t.split() for t in texts]
    h, so = tv.shingle_hashes(data, offsets)
    names = defaultdict(set)
    for k, t in enumerate(texts):
        w = t.split()
        own = [tuple(w[i : i + 5]) for i in range(max(min(len(w), 1), len(w) - 4))]
        assert len(own) == so[k + 1] - so[k]
        for s, v in zip(own, h[so[k] : so[k + 1]]):
            names[s].add(int(v))
    assert all(len(v) == 1 for v in names.values()) and len({v for s in names.values() for v in s}) == len(names)


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(1000 + i, 1001 + i) for i in range(60)]
    up = {}

    def find(x):
        while up.get(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    got = {r["id"]: r["comp"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got.get(x, x) == find(x) for e in edges for x in e)


# ---- 1 line de-duplication ----


def test_lines_by_broadcast_and_by_salted_join(spark):
    rng = random.Random(3)
    rows = [(i, "\n".join(["  menu ", "unique %d" % i, rng.choice(["common", "rare %d" % (i % 9)])]), "big" if i % 3 else "small") for i in range(120)]
    d = frame(spark, rows)
    a = sorted(map(tuple, line_dedup.line_dedup(d).collect()), key=repr)
    b = sorted(map(tuple, line_dedup.line_dedup(d, broadcast_lines=-1, salt_pages=20).collect()), key=repr)
    assert a == b and all("menu" not in r[2] and "unique" in r[2] for r in a)


# ---- 2 main text ----

TEMPLATE = """<!DOCTYPE html><html><head><title>T{i}</title><style>p{{}}</style><script>var a="<p>no</p>";</script></head><body class="page">
<header class="site-header"><a href="/">Site</a></header><nav><ul><li>Menu {i}</li></ul></nav>
<div id="cookie-notice">We use cookies</div><div class="ad-slot">Buy {i}</div>
<main><article><header><h1>Title &amp; {i}</h1></header><p>First <b>para</b>graph&nbsp;{i}.<p>Second&#33;<br>line</p><div class="share-buttons">Share</div>
<aside>Related {i}</aside><form><label>Mail</label><input></form><div>Extra text {i}</div><div>Read more at our site</div>
<section class="comments"><p>reader {i}</p></section></article></main><div class="sidebar"><p>side {i}</p></div><footer>&copy; site</footer></body></html>"""


def test_template(spark):
    pages = spark.createDataFrame([(i, "https://site.example/%d" % i, TEMPLATE.format(i=i)) for i in range(12)], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in style_tree.extract(pages).collect()}
    assert got == {i: f"Title & {i} First paragraph {i}. Second! line Extra text {i}" for i in range(12)}
    salted = {r["page_id"]: r["text"] for r in style_tree.extract(pages, broadcast_hashes=-1, salt_pages=4).collect()}
    assert salted == got


def test_pages_without_marks(spark):
    html = "<body><div class=wrap><div>Home News Sport</div><div><p>Story {i} told once</p></div><div>All rights reserved</div></div>"
    pages = spark.createDataFrame([(i, "//plain.example", html.format(i=i)) for i in range(20)], "page_id long, url string, html string")
    assert {r["page_id"]: r["text"] for r in style_tree.extract(pages).collect()} == {i: f"Story {i} told once" for i in range(20)}


def plain(html, low=frozenset()):
    p = style_tree.read(html)
    return style_tree.main_text(p.path, p.parent, p.text, p.node, p.feature, low)


def test_the_tree_decides_inside_articles(spark):
    page = '<body><article><h1>Head {i}</h1><div class="related-work"><p>Work {i}</p></div><p>The same in every article</p><div class="side-effects"><p>Effect {i} and {j}</p></div></article></body>'
    html = [page.format(i=i, j=i % 3) for i in range(40)]
    rows = [(i, "https://a.example/%d" % i, h) for i, h in enumerate(html)]
    # copies of one page say nothing about each other
    rows += [(100 + i, "https://copies.example/%d" % i, html[0]) for i in range(60)]
    got = {r["page_id"]: r["text"] for r in style_tree.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i] == f"Head {i} Work {i} Effect {i} and {i % 3}" for i in range(40))
    assert all(got[100 + i] == "Head 0 Work 0 The same in every article Effect 0 and 0" for i in range(60))
    off = {r["page_id"]: r["text"] for r in style_tree.extract(spark.createDataFrame(rows, "page_id long, url string, html string"), threshold=-1).collect()}
    assert off[0] != got[0] and "The same in every article" in off[0]


def test_importance_equals_brute_force(spark):
    from math import log

    rng = random.Random(14)
    html = []
    for _ in range(25):
        parts = [f"<p>{rng.choice(['same', 'rare %d' % rng.randrange(5), 'own %d' % rng.randrange(10**6)])}</p>" for _ in range(rng.randrange(1, 5))]
        box = f"<div class=share-price>{rng.choice(['a', 'b', 'c'])}<ul><li>x</li>{'<li>y</li>' * rng.randrange(3)}</ul></div>"
        html.append(f"<body>{box}{'<main>' if rng.random() < 0.6 else '<section>'}{''.join(parts)}</body>")
    html += html[:6]
    pages = spark.createDataFrame([(i, "//b.example", h) for i, h in enumerate(html)], "page_id long, url string, html string")
    d = style_tree.parsed(pages)
    trees = d.dropDuplicates(["host", "page_hash"])
    held = style_tree.nodes(trees)
    read = {p.content[0]: p for p in map(style_tree.read, html)}.values()
    m = Counter(x for p in read for x in set(p.path))
    post = lambda prior, stat, m: (w := style_tree.FIRM + (1 - style_tree.FIRM) / (2 * m - 1)) * prior + (1 - w) * stat
    want = {}
    for path in m:
        at = [(p.style[k], p.content[k], p.prior[k]) for p in read for k, x in enumerate(p.path) if x == path]
        h = [1.0 if len(at) < 2 else -sum(n / len(at) * log(n / len(at), len(at)) for n in Counter(x[k] for x in at).values()) for k in (0, 1)]
        own = style_tree.ATTENUATION ** len({x[0] for x in at})
        want[path] = post(max(x[2] for x in at), max(h[1], (1 - own) * h[0] + own * h[1]), m[path])
    got = {r["path"]: r["importance"] for r in held.collect()}
    assert set(got) == set(want) and all(abs(got[k] - want[k]) < 1e-9 for k in want)
    n, prior, of = Counter(), {}, {}
    for p in read:
        for f in set(zip(p.feature, p.node)):
            of[f[0]] = p.path[f[1]]
        n.update(set(p.feature))
        for f, q_ in zip(p.feature, p.likely):
            prior[f] = max(q_, prior.get(f, 0))
    want = {f: post(prior[f], 1 - log(k) / log(m[of[f]]), m[of[f]]) for f, k in n.items() if k > 1}
    got = {r["feature"]: r["importance"] for r in style_tree.blocks(trees, held).collect()}
    assert set(got) == set(want) and all(abs(got[k] - want[k]) < 1e-9 for k in want) and min(want.values()) < style_tree.THRESHOLD < max(want.values())


def test_broken_markup():
    for text, want in (("<article><p>a<p", "a"), ("<article><p title='x>y'>a</p><p b=\">\">c", "a c"), ("<article>a<br/>b &am", "a b &am"), ("<p>1 < 2</p>", "1 < 2"), ("<script>x", ""), ("<article><ul><li>a<li>b</ul>", "a b"), ("<article><p>" + "<i>" * 3000 + "deep", "deep"), ("<article>" + "<div>" * 3000 + "deep", "deep")):
        assert plain(text) == want


def test_marks_within_marks():
    page = '<body class="has-sidebar"><div class="no-sidebar wrap"><article><p>story</p></article><section id="comments"><article class="comment"><p>reader</p></article><article><p>other</p></article></section></div></body>'
    assert plain(page) == "story"
    assert plain("<form><main><p>story</p><input></main></form>") == "story"
    assert plain('<div class="no-sidebar"><p>plain text</p></div>') == "plain text"
    assert plain('<div class="related-work"><p>text</p></div><div class="comment-list"><p>reader</p></div>') == "text"


def test_a_very_long_page(spark):
    text = " ".join(f"w{i}" for i in range(400_000))
    pages = spark.createDataFrame([(1, "//l.example", f"<article><p>{text}</p></article>"), (2, "//l.example", "<p>short")], "page_id long, url string, html string")
    assert {r["page_id"]: r["text"] for r in style_tree.extract(pages).collect()} == {1: text, 2: "short"}


def test_all_given_pages(spark):
    rows = q.queries()["op2_html_text"](spark, SF).collect()
    assert len(rows) == 250 and all(r["n_chars"] == len(r["text"]) and "&copy;" not in r["text"] for r in rows)


# ---- 3 similarity join ----


def brute(rows, threshold=0.8):
    sets = {i: shingles(t) for i, t, _ in rows}
    text = {i: t for i, t, _ in rows}
    up, links, ids = {}, Counter(), sorted(sets)

    def find(x):
        while up.get(x, x) != x:
            x = up[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            x, y = ids[a], ids[b]
            s, t = sets[x], sets[y]
            if text[x] == text[y] or (s and t and len(s & t) >= threshold * len(s | t)):
                links[x] += 1
                links[y] += 1
                i, j = find(x), find(y)
                up[max(i, j)] = min(i, j)
    return {i: (find(i), links[i]) for i in ids}


def near_rows(seed=5, group=90):
    rng, rows = random.Random(seed), []
    base = words(rng, 120)
    for _ in range(group):  # one large group of near copies around the threshold
        w = list(base)
        for _ in range(rng.randrange(4)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
        rows.append(" ".join(w))
    for _ in range(40):
        w = words(rng, rng.randrange(3, 90))
        rows.append(" ".join(w))
        if rng.random() < 0.5:
            v = list(w)
            v[rng.randrange(len(v))] = "changed"
            rows.append(" ".join(v))
        if rng.random() < 0.3:
            rows.append(" ".join(w))
    return [(7 * i + 3, t, "s") for i, t in enumerate(rows)]


def test_join_equals_brute_force(spark, monkeypatch):
    rows = near_rows()
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in near_join.near_join(frame(spark, rows)).collect()}
    assert got == brute(rows)
    monkeypatch.setattr(near_join, "BLOCK", 16)  # several blocks to a bucket and to a component
    monkeypatch.setattr(near_join, "TEXT_BLOCK", 16)
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in near_join.near_join(frame(spark, rows)).collect()}
    assert got == brute(rows)


def test_join_on_given_documents(spark):
    rows = [(r["doc_id"], r["text"], "") for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in q.queries()["op3_ngram_join"](spark, SF).collect()}
    assert got == brute(rows)


def test_pruning_keeps_what_is_likely():
    least = near_join.least_matches(0.8, 1e-7)
    assert least[0] == 0 and all(b - a in (0, 1) for a, b in zip(least, least[1:]))
    assert 0.4 * near_join.HASHES < least[near_join.HASHES] < 0.8 * near_join.HASHES


# ---- 4, 7 learned operators ----


def test_quality_on_held_out_documents(spark):
    lab = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    rows = [r for r in q.queries()["op4_quality"](spark, SF).collect() if r["held_out"] and r["doc_id"] in lab]
    assert len(rows) > 50 and np.mean([r["predicted"] == lab[r["doc_id"]] for r in rows]) > 0.95


def test_language_on_held_out_documents(spark):
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    rows = [r for r in q.queries()["op7_language"](spark, SF).collect() if r["held_out"]]
    assert len(rows) > 100 and np.mean([r["lang_pred"] == lang[r["doc_id"]] for r in rows]) > 0.98


def test_mixture_finds_both_languages(spark):
    from trisift.llm import language

    d = spark.read.parquet(f"{SF}/documents.parquet")
    t = {k: " ".join(r["text"] for r in d.where(f"lang = '{k}'").orderBy("doc_id").limit(3).collect())[:6000] for k in ("en", "de")}
    mixed = frame(spark, [(1, t["en"][:3000] + "\n" + t["de"][:3000], "s"), (2, t["de"], "s")])
    got = {r["doc_id"]: r for r in language.identify(mixed, language.learn(d)).collect()}
    assert set(got[1]["languages"][:2]) == {"en", "de"} and min(got[1]["shares"][:2]) > 0.3
    assert got[2]["languages"][0] == "de" and got[2]["score"] > 0.9


# ---- 5 fingerprints ----


def test_fingerprints_on_given_documents(spark):
    text = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    got = {r["doc_id"]: r for r in q.queries()["op5_fingerprints"](spark, SF).collect()}
    ids, off = sorted(text, reverse=True), []
    for a, b in zip(ids, ids[1:] + ids[:1]):
        t, f = text[a], text[b]
        e = t[: len(t) - len(t) // 2] + f[: len(t) // 2]
        assert got[a]["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest() and got[a]["n_chars"] == len(t)
        for other, name in ((e, "near_edited"), (f, "near_next")):
            off.append(got[a][name] - len(shingles(t) & shingles(other)) / len(shingles(t) | shingles(other)))
    assert abs(np.mean(off)) < 0.01 and np.std(off) < 0.03 and np.abs(off).max() < 0.15


def test_densification_fills_every_bin():
    data, offsets = tv.buffers(pa.array(["one two three four five", "", "a " * 400]))
    held = fingerprints.bin_minima(data, offsets)
    assert (held[[0, 2]] != 0xFFFFFFFF).all() and (held[1] == 0xFFFFFFFF).all()


# ---- 6 pieces ----


@pytest.fixture(scope="module")
def model():
    return merge_dropout.MergeModel()


def texts(n=150):
    import pyarrow.parquet as pq

    own = pq.read_table(f"{SF}/documents.parquet")["text"].to_pylist()[:n]
    return [*own, "a  b", " lead", "x\n\ny ", "tab\there", "", "  ", "é́ \U0001f600", "ab" * 900, "    " * 40 + "x"]


def test_without_dropout_it_is_the_librarys_encoding(model):
    import sentencepiece

    sp, t = sentencepiece.SentencePieceProcessor(model_file=merge_dropout.MODEL), texts()
    ids, to = merge_dropout.encode(model, t, np.zeros(len(t), np.int64), dropout=0.0)
    assert [ids[a:b].tolist() for a, b in zip(to, to[1:])] == sp.encode(t)


def test_dropout_varies_and_is_lossless(model, monkeypatch):
    t = [*texts(), "▁literal ▁▁"]
    v = np.zeros(len(t), np.int64)
    runs = [merge_dropout.encode(model, t, v, seed=s) for s in (1, 1, 2)] + [merge_dropout.encode(model, t, v + 1, seed=1)]
    for ids, to in runs:
        assert [model.decode(ids[a:b]) for a, b in zip(to, to[1:])] == t
    assert np.array_equal(runs[0][0], runs[1][0]) and not np.array_equal(runs[0][0], runs[2][0]) and not np.array_equal(runs[0][0], runs[3][0])
    monkeypatch.setattr(merge_dropout, "LONG", 3)  # the heap takes the same steps
    again = merge_dropout.encode(model, t, v, seed=1)
    assert np.array_equal(again[0], runs[0][0])


def test_decoding_frames(spark):
    d = frame(spark, [(1, "Hello  wörld\n", "s"), (2, "", "s"), (3, None, "s")])
    back = {r["doc_id"]: r["text"] for r in merge_dropout.decode_documents(merge_dropout.encode_documents(d)).collect()}
    assert back == {1: "Hello  wörld\n", 2: "", 3: ""}


# ---- 8 spans ----


def sentence(rng, n):
    return " ".join(words(rng, n, 10**6)).capitalize() + "."


def test_repeated_passages_go_and_clean_documents_stay(spark):
    rng = random.Random(8)
    passage = " ".join(sentence(rng, 9) for _ in range(7))
    run_on = " ".join(words(rng, 70, 10**6))
    rows, clean = [], []
    for i in range(30):
        own = [sentence(rng, rng.randrange(2, 15)) for _ in range(12)]
        if i % 3 == 0:
            rows.append((i, " ".join(own[:6]) + " " + passage + " " + " ".join(own[6:]), "s"))
        elif i % 3 == 1:
            rows.append((i, " ".join(own[:6]) + " " + run_on + " " + " ".join(own[6:]), "s"))
        else:
            rows.append((i, " ".join(own), "s"))
            clean.append(i)
    got = {r["doc_id"]: r["text"] for r in span_dedup.span_dedup(frame(spark, rows)).collect()}
    assert passage in got[0] and all(passage not in got[i] and got[i].split() == [w for w in rows[i][1].replace(passage, "").split()] for i in range(3, 30, 3))
    inside = run_on.split()[20:50]
    assert " ".join(inside) in got[1] and all(len(set(inside) & set(got[i].split())) <= 12 for i in range(4, 30, 3))
    assert all(got[i] == rows[i][1] for i in clean)


def least_windows(words_):
    """Places of the LONG_WORDS words of least hash (the first of equals) in each RUN words, by the operator's own hash."""
    data, offsets = tv.buffers(pa.array([" ".join(words_)]))
    starts, ends, _ = tv.word_spans(data, offsets)
    w = [int(x) for x in tv.mix(tv.span_hashes(data, starts, ends) + np.uint64(0x9E3779B97F4A7C15))]
    k, odd = span_dedup.LONG_WORDS, 0x9E3779B97F4A7C15
    value = [sum(x * pow(odd, i, 1 << 64) for i, x in enumerate(w[a : a + k])) % (1 << 64) for a in range(len(w) - k + 1)]
    hashed = tv.mix(np.array(value, np.uint64)).tolist()
    places = range(span_dedup.RUN - k + 1)
    return {min((hashed[a + i], a + i) for i in places)[1] for a in range(len(w) - span_dedup.RUN + 1)}


def test_spans_equal_brute_force(spark):
    rng = random.Random(9)
    pool = [sentence(rng, rng.choice([1, 3, 6, 9, 13, 45, 70])) for _ in range(60)]
    pick = lambda: [s for j in [rng.randrange(55) for _ in range(3)] for s in pool[j : j + rng.randrange(1, 7)]]
    rows = [(i, " ".join(pick()), "s") for i in range(40)] + [(None, " ".join(pool[:9]), "s"), (None, " ".join(pool[4:12]), "s"), (None, " ".join(pool[4:12]), "s")]
    rows.append((50, " ".join(["twice"] * 200 + [sentence(rng, 9) for _ in range(3)] * 2), "s"))
    holders, spans = defaultdict(set), {}
    who = lambda i, t: (i is not None, i if i is not None else t)
    for i, t, _ in rows:
        s = [x + "." for x in t.split(". ")]
        s[-1] = s[-1][:-1]
        n = [len(x.split()) for x in s]
        at = np.concatenate([[0], np.cumsum(n)]).tolist()
        ok = lambda a, b: b - a >= span_dedup.SENTENCES - 1 and sum(n[a : b + 1]) >= span_dedup.WORDS  # noqa: E731, B023
        found = {(a, next((b for b in range(a, len(s)) if ok(a, b)), None)) for a in range(len(s))} | {(next((a for a in range(b, -1, -1) if ok(a, b)), None), b) for b in range(len(s))}
        w = t.split()
        own = {(at[a], at[b + 1]) for a, b in found if a is not None and b is not None} | {(a, a + span_dedup.LONG_WORDS) for a in least_windows(w)}
        spans[who(i, t)] = w, own
        for a, b in own:
            holders[" ".join(w[a:b])].add(who(i, t))
    none = sorted(k for k in spans if not k[0])
    got = defaultdict(list)
    for r in span_dedup.span_dedup(frame(spark, rows)).collect():
        got[r["doc_id"]].append(r["text"].split())
    for k, (w, own) in spans.items():
        # documents without an id come first, in an order of their own
        gone = {x for a, b in own if (h := holders[" ".join(w[a:b])]) and len(h) > 1 and (k[0] and k != min(h)) for x in range(a, b)}
        if k[0]:
            assert got[k[1]] == [[x for j, x in enumerate(w) if j not in gone]], k
    assert len(none) == 2 and len(got[None]) == 3 and len({len(x) for x in got[None]} & {len(spans[k][0]) for k in none}) == 1


# ---- 10 minimal perfect hash ----


def test_minimal_perfect_hash():
    keys = [hashlib.sha256(str(i).encode()).digest() for i in range(5000)]
    bits, level_bits, slots = exact_dedup.build_shard(keys)
    assert sorted(slots.tolist()) == list(range(5000))
    assert exact_dedup.find_slots(bits, level_bits, keys).tolist() == slots.tolist()
    # strangers may fall on a slot: their bytes tell
    assert (exact_dedup.find_slots(bits, level_bits, [hashlib.sha256(f"x{i}".encode()).digest() for i in range(500)]) < 5000).all()


def test_history_of_several_shards(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup, "SHARD_SLOTS", 7)
    rows = [(i, f"text {i % 40}", "s") for i in range(100)]
    got = {r["doc_id"]: r["keep_id"] for r in exact_dedup.op10(frame(spark, rows)).collect()}
    assert got == {i: max(j for j in range(100) if j % 40 == i % 40) for i in range(100)}


# ---- SQL, pipeline ----


@pytest.mark.parametrize("name", sorted(q.oracle_sql()))
def test_sql(spark, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    cursor = con.execute(q.oracle_sql()[name])
    df = q.queries()[name](spark, SF)
    order = sorted(c[0] for c in cursor.description)
    assert order == sorted(df.columns)
    want = sorted(map(repr, con.execute(f"SELECT {', '.join(order)} FROM ({q.oracle_sql()[name]})").fetchall()))
    assert want == sorted(repr(tuple(r)) for r in df.select(*order).collect())


def test_pipeline(spark):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept, counts = docs, []
    for name, stage in p.STAGES[:-1]:
        kept = stage(spark, kept, SF)
        assert kept.columns == docs.columns, name
        counts.append(kept.count())
        if name == "ngram_join":
            before = kept.select("doc_id", "text", "source").collect()
            assert all(n == 0 for _, n in brute([(r[0], r[1], r[2]) for r in before]).values())
    assert counts[0] <= 1000 and counts[0] > counts[1] > counts[2]
    size = {r["doc_id"]: len(r["text"].split()) for r in before}
    taken = kept.groupBy("source").agg(F.collect_list("doc_id").alias("ids")).collect()
    from trisift.llm import mixing

    target = {r["source"]: r["target"] for r in mixing.mix(spark.createDataFrame(before, "doc_id long, text string, source string")).collect()}
    for r in taken:
        assert abs(sum(size[i] for i in r["ids"]) - target[r["source"]]) <= max(size[i] for i in r["ids"])
        assert max(Counter(r["ids"]).values()) <= 2
    out = p.STAGES[-1][1](spark, kept, SF).collect()
    assert len(out) == counts[-1] and all(r["lossless"] for r in out)
