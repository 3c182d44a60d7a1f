"""Substring de-duplication on sliding spans of sentences.

A text is cut into sentences (at sentence marks before white space, at line breaks, at full-width marks).
A span is a run of consecutive sentences: at least SENTENCES of them with at least WORDS words. For each
sentence the shortest span that starts with it and the shortest that ends with it are hashed (96 bits over
their words; white space doesn't matter) and joined over all documents.

Whole sentences don't show every repeat: a passage of RUN words may begin and end inside long sentences, or
have no marks. So of any RUN words in a row the LONG_WORDS of least hash are a span too, wherever
sentences begin and end: a passage of RUN words or more holds the same such span in all its places, and
one in each RUN of its words, so that at most RUN - LONG_WORDS - 1 words at each of its ends stay.

A span repeats if several documents hold it; the one of the least id is its first. Words covered by a span
that repeats go from all others. What a document repeats only within itself stays.

Spans are computed once, counted before the first shuffle, and joined back as four numbers each; those that
very many documents hold meet their count in a broadcast. Texts never travel with their spans: a document
gets the hashes of its spans that aren't first and finds them again in its text; documents without any
aren't shuffled (their ids are broadcast if few, counted).

Defined cases: a null text stays null; blank sentences belong to the one before; rows that repeat an id
are one document, of which no row is first, so exact repeats of a row lose nothing to each other; rows
without an id are documents by their text, before all others (ids from -2^62 on are told from them for
certain); an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import arrow_map, is_small, with_groups, written

SENTENCES, WORDS = 3, 25
#: Words in a row that hold at least one span wherever they start, and the words of such a span.
RUN, LONG_WORDS = 50, 40

_MARK = np.zeros(256, bool)
_MARK[[ord("."), ord("!"), ord("?")]] = True
#: UTF-8 of the full-width full stop, exclamation and question marks.
_WIDE = (b"\xe3\x80\x82", b"\xef\xbc\x81", b"\xef\xbc\x9f")


def sentences(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word offsets of the sentences that have words, sentence offsets of the rows, byte at which each
    sentence starts)."""
    starts, ends, wo = tv.word_spans(data, offsets)
    n = len(starts)
    if not n:
        return np.zeros(1, np.int64), np.zeros(len(offsets), np.int64), np.empty(0, np.int64)
    final = _MARK[data[ends - 1]]
    quoted = np.isin(data[ends - 1], np.frombuffer(b"\"')", np.uint8)) & (ends - starts > 1)
    final |= quoted & _MARK[data[np.maximum(ends - 2, 0)]]
    for mark in _WIDE:
        hit = (ends - starts >= 3) & (data[ends - 1] == mark[2])
        hit[hit] &= (data[ends[hit] - 2] == mark[1]) & (data[ends[hit] - 3] == mark[0])
        final |= hit
    breaks = np.flatnonzero(data == 10)
    broken = np.searchsorted(breaks, np.append(starts[1:], len(data))) > np.searchsorted(breaks, ends)
    last = final | broken
    last[wo[1:][np.diff(wo) > 0] - 1] = True
    so_words = np.concatenate([[0], np.flatnonzero(last) + 1])
    return so_words, np.searchsorted(so_words[:-1], wo), starts[so_words[:-1]]


def spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first word, word after the last, hash, further hash, row) of all spans, by row and first word."""
    starts, ends, wo = tv.word_spans(data, offsets)
    sw, so, _ = sentences(data, offsets)
    n = len(sw) - 1
    if not n:
        z = np.empty(0, np.int64)
        return z, z, z, z.astype(np.int32), z
    row = tv.row_of(so)
    s = np.arange(n)
    # forward: the least last sentence; backward: the greatest first one
    e = np.maximum(s + SENTENCES - 1, np.searchsorted(sw[1:], sw[:-1] + WORDS))
    b = np.minimum(s - SENTENCES + 1, np.searchsorted(sw[:-1], sw[1:] - WORDS, "right") - 1)
    fits, fits_back = e < so[1:][row], b >= so[:-1][row]
    w = tv.span_hashes(data, starts, ends)
    up, down = tv.powers(len(w))
    runs = []
    for turn in (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)):
        run = np.zeros(len(w) + 1, np.uint64)
        np.cumsum(tv.mix(w + turn) * up[: len(w)], out=run[1:])
        runs.append(run)
    chosen = _least(runs[0], down, wo)
    code = np.unique(np.concatenate([(sw[s[fits]] << 32) | sw[e[fits] + 1], (sw[b[fits_back]] << 32) | sw[s[fits_back] + 1], (chosen << 32) | (chosen + LONG_WORDS)]))
    first, after = code >> 32, code & 0xFFFFFFFF
    out = [tv.mix((run[after] - run[first]) * down[first]) for run in runs]
    return first, after, out[0].view(np.int64), (out[1] >> np.uint64(32)).astype(np.uint32).view(np.int32), np.searchsorted(wo, first, "right") - 1


def _least(run: np.ndarray, down: np.ndarray, wo: np.ndarray) -> np.ndarray:
    """First words of the LONG_WORDS of least hash (the first of equals) in each RUN words of a row."""
    if len(run) <= RUN:
        return np.empty(0, np.int64)
    h = tv.mix((run[LONG_WORDS:] - run[:-LONG_WORDS]) * down[: len(run) - LONG_WORDS])
    at = np.arange(len(run) - RUN)
    at = at[at + RUN <= np.repeat(wo[1:], np.diff(wo))[: len(at)]]
    least, best = at.copy(), h[at]
    for k in range(1, RUN - LONG_WORDS + 1):
        other = h[at + k]
        less = other < best
        best[less], least[less] = other[less], at[less] + k
    return np.unique(least)


def _pieces(b: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    data, offsets = tv.buffers(b["text"])
    for i, j in tv.pieces(offsets):
        part = offsets[i : j + 1]
        yield i, j, data[part[0] : part[-1]], part - part[0]


def _emit(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Each document's spans, a hash once."""
    for i, j, data, offsets in _pieces(b):
        _, _, h, g, row = spans(data, offsets)
        order = np.lexsort((h, row))
        h, g, row = h[order], g[order], row[order]
        keep = np.ones(len(h), bool)
        keep[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
        yield pa.record_batch([pa.array(h[keep]), pa.array(g[keep]), b["who"].slice(i, j - i).take(pa.array(row[keep]))], names=["h", "g", "who"])


def _count(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Documents of which nothing goes."""
    for i, j, data, offsets in _pieces(b):
        _, so, _ = sentences(data, offsets)
        yield pa.record_batch([b["doc_id"].slice(i, j - i), b["text"].slice(i, j - i), pa.array(np.diff(so).astype(np.int64)), pa.array(np.zeros(j - i, np.int64))], names=["doc_id", "text", "n_sentences", "n_removed"])


def _remove(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    for i, j, data, offsets in _pieces(b):
        first, after, h, _, row = spans(data, offsets)
        starts, _, wo = tv.word_spans(data, offsets)
        sw, so, _ = sentences(data, offsets)
        covered = np.zeros(len(starts) + 1, np.int64)
        bounds = np.searchsorted(row, np.arange(j - i + 1))
        for k in range(i, j):
            x, y = bounds[k - i], bounds[k - i + 1]
            again = np.flatnonzero(np.isin(h[x:y], b["later"][k].values.to_numpy())) + x
            np.add.at(covered, first[again], 1)
            np.subtract.at(covered, after[again], 1)
        gone = np.cumsum(covered)[:-1] > 0
        raw, texts, count = data.tobytes(), [], np.diff(so)
        for k in range(j - i):
            x, y = wo[k], wo[k + 1]
            # what stays: before the first word, then runs of words that are not covered
            edges = np.flatnonzero(np.diff(np.concatenate([[True], gone[x:y], [True]])))
            at = np.append(starts[x:y], offsets[k + 1])[edges]
            parts = [raw[offsets[k] : starts[x]]] + [raw[p:q] for p, q in zip(at[::2], at[1::2], strict=True)]
            texts.append(b"".join(parts).decode().rstrip())
        # sentences of which words went
        went = np.concatenate([[0], np.cumsum(gone)])
        touched = went[sw[1:]] > went[sw[:-1]]
        n = np.add.reduceat(np.append(touched, False).astype(np.int64), so[:-1]) * (count > 0)
        yield pa.record_batch([b["doc_id"].slice(i, j - i), pa.array(texts, pa.string()), pa.array(count.astype(np.int64)), pa.array(np.asarray(n, np.int64))], names=["doc_id", "text", "n_sentences", "n_removed"])


CLEANED = "doc_id long, text string, n_sentences long, n_removed long"


def span_dedup(docs: DataFrame) -> DataFrame:
    """(doc_id, text, n_sentences, n_removed): each row's text without the words that repeat, and the
    number of sentences that went, whole or in part."""
    nameless = F.xxhash64("text").bitwiseAND(F.lit((1 << 62) - 1)) - F.lit(1 << 62) - F.lit(1 << 62)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("who", F.coalesce("doc_id", nameless))
    found = written(arrow_map(base.where("text IS NOT NULL"), _emit, "h long, g int, who long"), "spans")
    # a document gives a hash once
    groups = found.groupBy("h", "g").agg(F.min("who").alias("first"), F.max("who").alias("last"), F.count("*").alias("n"))
    repeated = written(groups.where("last > first").select("h", "g", "first", "n"), "repeated")
    later = with_groups(found, repeated, ["h", "g"], "n", found.count()).where(F.col("who") > F.col("first"))
    later = written(later.groupBy("who").agg(F.collect_set("h").alias("later")), "later")
    ids = later.select("who")
    if is_small(ids, 8):
        ids = F.broadcast(ids)
        clean, rest = base.join(ids, "who", "left_anti"), base.join(ids, "who", "left_semi").join(later, "who")
    else:
        joined = base.join(later, "who", "left")
        clean, rest = joined.where("later IS NULL"), joined.where("later IS NOT NULL")
    return arrow_map(clean.select("doc_id", "text"), _count, CLEANED).unionByName(arrow_map(rest.select("doc_id", "text", "later"), _remove, CLEANED))
