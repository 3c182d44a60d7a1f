"""Language identification by inference of a mixture of languages.

Models: for each language the smoothed frequencies of hashed byte trigrams (lower case, white space as
one character, the middle byte part of a letter). A document is cut into units of a few words; expectation
maximisation over its units estimates the proportions of all languages; the sets of the one, two, three
and so on languages of largest proportion are fitted again, as long as a further language raises the
penalised likelihood (twice the logarithm, less PENALTY times the logarithm of the number of units for each
language); the best is the text's language set. The answer is the largest proportion's language.

Defined cases: a null text, or one without a letter, is `und` with score 0; a text with letters but
without a trigram gets the language most frequent in the sample, with the score 1 / number of languages;
a table without any labelled text for learning calls all `und`; repeated rows are answered alike; an
empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import arrow_map

#: Documents for learning in each language, about: those with the least hashes of their ids.
SAMPLE = 2000
BUCKETS = 1 << 16
UNIT_WORDS = 8
ROUNDS = 8
PENALTY = 4.0
SMOOTH = 0.1
#: Mean log likelihood of a trigram, over that of a background in which all buckets are alike, below which a
#: text is in no language of the model. (A model of very few texts comes close to the background.)
EVIDENCE = -0.5
HOLD_OUT = 5

_LOWER = np.arange(256, dtype=np.uint32)
_LOWER[65:91] += 32
_LOWER[[9, 10, 11, 12, 13]] = 32
_LETTER = np.zeros(256, bool)
_LETTER[97:123] = _LETTER[65:91] = _LETTER[128:] = True


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % HOLD_OUT == 0, F.lit(False))


def trigrams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, whether it counts) of the trigram that starts at each byte."""
    low = _LOWER[data]
    x = np.zeros(len(data), np.uint32)
    counts = np.zeros(len(data), bool)
    if len(data) > 2:
        x[:-2] = ((low[:-2] << 16) | (low[1:-1] << 8) | low[2:]) * np.uint32(0x9E3779B1) >> np.uint32(16)
        counts[:-2] = _LETTER[data[1:-1]]
        ends = offsets[1:][np.diff(offsets) > 0]
        counts[ends - 1] = False
        counts[np.maximum(ends - 2, 0)] = False
    return x, counts


class Model:
    """Languages, in descending number of sampled documents, and buckets x languages log frequencies."""

    def __init__(self, languages: list[str], counts: np.ndarray):
        self.languages = languages
        self.logs = np.log((counts + SMOOTH) / (counts.sum(0, keepdims=True) + SMOOTH * BUCKETS)).astype(np.float32)

    def units(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(units x languages log likelihoods, unit offsets of the rows, trigrams of each unit)."""
        starts, _, wo = tv.word_spans(data, offsets)
        count = -(-np.diff(wo) // UNIT_WORDS)
        uo = np.concatenate([[0], np.cumsum(count)])
        nth = np.arange(uo[-1]) - np.repeat(uo[:-1], count)
        first = starts[np.repeat(wo[:-1], count) + nth * UNIT_WORDS] if uo[-1] else np.empty(0, np.int64)
        x, counts = trigrams(data, offsets)
        if not len(first):
            return np.zeros((0, len(self.languages))), uo, np.zeros(0)
        # what precedes a row's first word is white space and belongs to no unit; bytes of later rows do not leak: their first unit starts there
        logs = self.logs[x]
        logs[~counts] = 0
        ll = np.add.reduceat(logs.astype(np.float64) if len(data) < 1 << 16 else logs, first, axis=0, dtype=np.float64)
        n = np.add.reduceat(counts.astype(np.int64), first)
        return ll, uo, n

    def mixtures(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(rows x languages proportions, 0 outside the chosen set; trigrams of each row)."""
        return self.fitted(texts)[:2]

    def fitted(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """mixtures, and the evidence for them: the mean log likelihood of a row's trigrams over the
        background's (0 without trigrams)."""
        data, offsets = tv.buffers(texts)
        out, seen, fits = [], [], []
        for i, j in tv.pieces(offsets):
            part = offsets[i : j + 1]
            p, n, fit = self._fit(*self.units(data[part[0] : part[-1]], part - part[0]))
            out.append(p)
            seen.append(n)
            fits.append(np.where(n > 0, fit / np.maximum(n, 1) + np.log(BUCKETS), 0.0))
        return np.concatenate(out), np.concatenate(seen), np.concatenate(fits)

    def _fit(self, ll: np.ndarray, uo: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        rows, langs = len(uo) - 1, len(self.languages)
        grams = tv.reduce_rows(np.add, n.astype(np.int64), uo, 0)
        everything, _ = _maximised(ll, uo, n, np.ones((rows, langs)))
        order = np.argsort(-everything, axis=1, kind="stable")
        penalty = PENALTY * np.log1p(np.diff(uo))
        best, chosen, likely = np.full(rows, -np.inf), np.zeros((rows, langs)), np.zeros(rows)
        left = np.arange(rows)  # rows that the last language helped
        for k in range(1, langs + 1):
            units = np.concatenate([np.arange(x, y) for x, y in zip(uo[left], uo[left + 1], strict=True)]) if len(left) < rows else slice(None)
            allowed = np.zeros((len(left), langs))
            np.put_along_axis(allowed, order[left, :k], 1.0, 1)
            share, fit = _maximised(ll[units], np.concatenate([[0], np.cumsum(uo[left + 1] - uo[left])]), n[units], allowed)
            value = 2 * fit - k * penalty[left]
            better = value > best[left] + 1e-9
            at = left[better]
            best[at], chosen[at], likely[at] = value[better], share[better], fit[better]
            left = at
            if not len(left):
                break
        chosen[grams == 0] = 1 / langs
        return chosen, grams, likely


def _maximised(ll: np.ndarray, uo: np.ndarray, n: np.ndarray, allowed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Expectation maximisation over rows' units (log likelihoods by language, offsets, trigrams) among the
    allowed languages: (rows x languages proportions, log likelihood of each row)."""
    doc, full = tv.row_of(uo), tv.reduce_rows(np.add, n.astype(np.int64), uo, 0) > 0
    top = ll.max(1, keepdims=True) if len(ll) else ll
    like = np.exp(ll - top)
    share = allowed / allowed.sum(1, keepdims=True)
    for _ in range(ROUNDS):
        r = share[doc] * like
        r *= n[:, None] / np.maximum(r.sum(1, keepdims=True), 1e-300)
        new = np.stack([tv.reduce_rows(np.add, np.ascontiguousarray(r[:, k]), uo, 0.0) for k in range(ll.shape[1])], 1)
        share[full] = new[full] / np.maximum(new[full].sum(1, keepdims=True), 1e-300)
    total = (share[doc] * like).sum(1)
    return share, tv.reduce_rows(np.add, np.log(np.maximum(total, 1e-300)) + top[:, 0] if len(ll) else total, uo, 0.0)


def learn(docs: DataFrame, sample: int = SAMPLE) -> Model | None:
    """A model of the languages of the rows of docs (doc_id, text, lang) that have a text and a language,
    from about `sample` of them for each language."""
    rows = docs.select("doc_id", "lang", "text").where("lang IS NOT NULL AND text IS NOT NULL")
    sizes = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    languages = sorted(sizes, key=lambda k: (-sizes[k], k))
    if not languages:
        return None
    shares = docs.sparkSession.createDataFrame([(k, i, min(1.0, sample / sizes[k])) for i, k in enumerate(languages)], "lang string, nth int, share double")
    draw = F.pmod(F.xxhash64(F.lit("lang"), F.col("doc_id")), F.lit(1 << 30)) / float(1 << 30)
    picked = rows.join(F.broadcast(shares), "lang").where(draw < F.col("share")).select("nth", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((len(languages), BUCKETS), np.int64)
        for b in batches:
            data, offsets = tv.buffers(b["text"])
            nth = b["nth"].to_numpy(zero_copy_only=False)
            for i, j in tv.pieces(offsets):
                part = offsets[i : j + 1]
                x, counts = trigrams(data[part[0] : part[-1]], part - part[0])
                of = nth[i:j][tv.row_of(part - part[0])]
                total += np.bincount(of[counts].astype(np.int64) * BUCKETS + x[counts], minlength=total.size).reshape(total.shape)
        at = np.flatnonzero(total)
        yield pa.record_batch([pa.array(at), pa.array(total.reshape(-1)[at])], names=["at", "n"])

    got = picked.mapInArrow(count, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros(len(languages) * BUCKETS)
    counts[got["at"].to_numpy()] = got["n"].to_numpy()
    return Model(languages, counts.reshape(len(languages), BUCKETS).T)


PREDICTED = "doc_id long, held_out boolean, lang_pred string, score double, languages array<string>, shares array<double>"


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, languages, shares): the language set with its proportions,
    largest first, and the largest as the answer."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias("letter"))

    def predict(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        letter = b["letter"].to_numpy(zero_copy_only=False)
        if model is None:
            letter = np.zeros(len(letter), bool)
            share = np.ones((len(letter), 1))
        else:
            share, _ = model.mixtures(b["text"])
        order = np.argsort(-share, axis=1, kind="stable")
        sets = [[int(k) for k in o if s[k] > 0] if x else [] for o, s, x in zip(order, share, letter, strict=True)]
        pred = [model.languages[o[0]] if x else "und" for o, x in zip(order, letter, strict=True)]
        yield pa.record_batch(
            [b["doc_id"], b["held_out"], pa.array(pred, pa.string()), pa.array(np.where(letter, np.clip(share.max(1), 0, 1), 0.0)), pa.array([[model.languages[k] for k in s] for s in sets], pa.list_(pa.string())), pa.array([[float(r[k]) for k in s] for r, s in zip(share, sets, strict=True)], pa.list_(pa.float64()))],
            names=["doc_id", "held_out", "lang_pred", "score", "languages", "shares"],
        )

    return arrow_map(rows, predict, PREDICTED)


def op7(docs: DataFrame) -> DataFrame:
    """identify with a model learned from the rows that aren't held out."""
    return identify(docs, learn(docs.where(~held_out())))


def in_a_language(docs: DataFrame, least: float = EVIDENCE) -> DataFrame:
    """docs without those that are in no language: without a letter, or less likely under their own mixture
    than under the background. The columns stay. Without a model what has letters stays."""
    letter = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    model = learn(docs.where(~held_out()))
    if model is None:
        return docs.where(letter)

    def keep(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        spoken = b["__letter"].to_numpy(zero_copy_only=False) & (model.fitted(b["text"])[2] >= least)
        yield b.drop_columns(["__letter"]).filter(pa.array(spoken))

    return arrow_map(docs.withColumn("__letter", letter), keep, docs.schema)
