"""Document quality by a linear-chain conditional random field over lines.

Each line is good or bad. A line's potential is linear in its own features and those of the lines before
and after it; pairs of neighbouring labels have potentials of their own. The field is trained on a
bounded sample of labelled documents, each line having its document's label. The posterior marginals of
forward and backward sums, weighted by the lines' lengths, give a document's share of goodness, and a
logistic curve fitted on the same sample turns that into a score (so that 0.7 means what it says).

Defined cases: a null or empty text is one blank line and scored as such; a table whose labels have only
one class, or none, scores every text with the share of label 1 (or 0.5); repeated rows are scored alike;
an id with several labels counts with each; an empty table gives an empty result; further columns are
not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import arrow_map

#: Labelled documents to train on, about: those with the least hashes of their ids.
SAMPLE = 3000
ROUNDS, RATE, RIDGE = 300, 0.1, 1e-4
THRESHOLD = 0.7
HOLD_OUT, HELD = 4, 2

_CLASS = np.zeros(256, np.uint8)  # 0 other symbols, 1 small letters, 2 capitals, 3 digits, 4 white space, 5 sentence marks, 6 pipes
_CLASS[97:123] = 1
_CLASS[128:] = 1
_CLASS[65:91] = 2
_CLASS[48:58] = 3
_CLASS[[32, 9, 10, 11, 12, 13]] = 4
_CLASS[[ord(c) for c in ".,;:'\"-()?"]] = 5
_CLASS[ord("|")] = 6
FEATURES = 13


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % HOLD_OUT == HELD, F.lit(False))


def line_features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(lines x FEATURES, line offsets of the rows, bytes of each line + 1); a row has one line at least."""
    rows = len(offsets) - 1
    breaks = np.flatnonzero(data == 10)
    row_of_break = np.searchsorted(offsets, breaks, "right") - 1
    counts = np.bincount(row_of_break, minlength=rows) + 1
    lo = np.concatenate([[0], np.cumsum(counts)])
    starts = np.empty(lo[-1], np.int64)
    first = np.zeros(lo[-1], bool)
    first[lo[:-1]] = True
    starts[first] = offsets[:-1]
    starts[~first] = breaks + 1
    ends = np.empty(lo[-1], np.int64)
    last = np.zeros(lo[-1], bool)
    last[lo[1:] - 1] = True
    ends[last] = offsets[1:]
    ends[~last] = breaks
    length = ends - starts
    run = np.zeros((len(data) + 1, 7), np.int32)
    kinds = _CLASS[data]
    for k in range(7):
        np.cumsum(kinds == k, out=run[1:, k])
    per = (run[ends] - run[starts]).astype(np.float64)
    ink = np.maximum(length - per[:, 4], 1)
    ws, we, wo = tv.word_spans(data, offsets)
    w = tv.span_hashes(data, ws, we)
    w_line = np.searchsorted(starts, ws, "right") - 1
    n = np.bincount(w_line, minlength=len(starts)).astype(np.float64)
    same = np.zeros(len(w), bool)
    same[1:] = (w[1:] == w[:-1]) & (w_line[1:] == w_line[:-1])
    marked = np.zeros(len(w), bool)
    if len(w):
        marked = (_CLASS[data[we - 1]] == 0)
    words = np.maximum(n, 1)
    h = tv.span_hashes(data, starts, ends)
    row = tv.row_of(lo)
    order = np.lexsort((h, row))
    twin = np.zeros(len(h), bool)
    eq = (h[order][1:] == h[order][:-1]) & (row[order][1:] == row[order][:-1])
    twin[order[1:]] |= eq
    twin[order[:-1]] |= eq
    f = np.empty((len(starts), FEATURES), np.float32)
    f[:, 0] = per[:, 0] / ink
    f[:, 1] = per[:, 2] / ink
    f[:, 2] = per[:, 3] / ink
    f[:, 3] = per[:, 5] / ink
    f[:, 4] = np.minimum(per[:, 6] / words, 1)
    f[:, 5] = np.minimum(ink / words / 10, 3)
    f[:, 6] = np.minimum(np.log1p(n) / 5, 2)
    f[:, 7] = np.bincount(w_line, weights=same, minlength=len(starts)) / words
    f[:, 8] = np.bincount(w_line, weights=marked, minlength=len(starts)) / words
    f[:, 9] = twin & (length > 0)
    f[:, 10] = n == 0
    f[:, 11] = per[:, 2] > per[:, 1]
    f[:, 12] = n <= 3
    return f, lo, (length + 1).astype(np.float64)


def with_neighbours(f: np.ndarray, lo: np.ndarray) -> np.ndarray:
    """Each line's features beside those of the line before and after (0 at a document's ends), and 1."""
    before, after = np.zeros_like(f), np.zeros_like(f)
    before[1:] = f[:-1]
    after[:-1] = f[1:]
    before[lo[:-1]] = 0
    after[lo[1:] - 1] = 0
    return np.concatenate([f, before, after, np.ones((len(f), 1), f.dtype)], 1)


def marginals(node: np.ndarray, pair: np.ndarray, lo: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, float]:
    """For chains with node potentials (n x 2, bad and good) and pair potentials (2 x 2, from, to): each
    line's posterior of being good, the expected counts of pairs, and the sum of log partition values, the
    two latter over all chains by their weights (1 each if not given). All chains advance together; those
    that have ended fall out."""
    weight = np.ones(len(lo) - 1) if weight is None else weight
    length = np.diff(lo)
    order = np.argsort(-length, kind="stable")
    head, length = lo[:-1][order], length[order]
    alive = np.searchsorted(-length, -np.arange(1, (length[0] if len(length) else 0) + 1), "right")
    fore, back = np.empty_like(node), np.zeros_like(node)
    for t, k in enumerate(alive):
        at = head[:k] + t
        if t:
            x = fore[at - 1][:, :, None] + pair[None]
            fore[at] = node[at] + np.logaddexp(x[:, 0], x[:, 1])
        else:
            fore[at] = node[at]
    for t in range(len(alive) - 2, -1, -1):
        at = head[: alive[t + 1]] + t
        x = pair[None] + (node[at + 1] + back[at + 1])[:, None, :]
        back[at] = np.logaddexp(x[:, :, 0], x[:, :, 1])
    ends = lo[1:] - 1
    z = np.logaddexp(fore[ends, 0], fore[ends, 1])
    z_of = z[tv.row_of(lo)]
    good = np.exp(fore[:, 1] + back[:, 1] - z_of)
    inner = np.ones(len(node), bool)
    inner[ends] = False
    a = np.flatnonzero(inner)
    p = fore[a][:, :, None] + pair[None] + (node[a + 1] + back[a + 1])[:, None, :] - z_of[a][:, None, None]
    return good, np.tensordot(weight[tv.row_of(lo)[a]], np.exp(p), 1), float((z * weight).sum())


class Field:
    def __init__(self, weights: np.ndarray, pair: np.ndarray, scale: float, shift: float, constant: float | None = None):
        self.weights, self.pair, self.scale, self.shift, self.constant = weights, pair, scale, shift, constant

    def share(self, x: np.ndarray, lo: np.ndarray, length: np.ndarray) -> np.ndarray:
        """Length-weighted mean posterior of each document's lines being good."""
        node = np.zeros((len(x), 2))
        node[:, 1] = x @ self.weights
        good, _, _ = marginals(node, self.pair, lo)
        return np.add.reduceat(good * length, lo[:-1]) / np.add.reduceat(length, lo[:-1])

    def score(self, share: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(share), self.constant)
        return 1 / (1 + np.exp(-(self.scale * _logit(share) + self.shift)))


def _logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p / (1 - p))


def _adam(start: np.ndarray, gradient, rounds: int, rate: float) -> np.ndarray:
    x, m, v = start.copy(), np.zeros_like(start), np.zeros_like(start)
    for t in range(1, rounds + 1):
        g = gradient(x)
        m = 0.9 * m + 0.1 * g
        v = 0.999 * v + 0.001 * g * g
        x -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return x


def loss(p: np.ndarray, x: np.ndarray, y: np.ndarray, lo: np.ndarray, weight: np.ndarray) -> tuple[float, np.ndarray]:
    """(value, gradient) of the weighted negative log conditional likelihood of the lines' labels y (0 or 1),
    with a ridge. p: the weights of the features x, then the four pair potentials."""
    d = x.shape[1]
    of = tv.row_of(lo)
    node = np.zeros((len(x), 2))
    node[:, 1] = x @ p[:d]
    pair = p[d:].reshape(2, 2)
    good, expected, z = marginals(node, pair, lo, weight)
    inner = np.flatnonzero(of[1:] == of[:-1])
    label = y.astype(np.int64)
    observed = np.bincount(label[inner] * 2 + label[inner + 1], weights=weight[of[inner]], minlength=4).reshape(2, 2)
    value = z - (node[:, 1] * y * weight[of]).sum() - (pair * observed).sum() + RIDGE / 2 * (p**2).sum()
    return float(value), np.concatenate([x.T @ ((good - y) * weight[of]), (expected - observed).reshape(-1)]) + RIDGE * p


def fit(f: np.ndarray, lo: np.ndarray, length: np.ndarray, labels: np.ndarray) -> Field:
    """Trains on documents' line features and labels by gradients of the conditional likelihood. Both
    classes weigh alike, and each document's lines together as much as another's."""
    if len(labels) == 0 or labels.min() == labels.max():
        return Field(np.zeros(3 * FEATURES + 1), np.zeros((2, 2)), 1, 0, float(labels.mean()) if len(labels) else 0.5)
    x = with_neighbours(f, lo).astype(np.float64)
    y = labels[tv.row_of(lo)].astype(np.float64)
    weigh = 1 / np.diff(lo) * np.where(labels == 1, 0.5 / labels.mean(), 0.5 / (1 - labels.mean())) / len(labels)
    d = x.shape[1]
    p = _adam(np.zeros(d + 4), lambda q: loss(q, x, y, lo, weigh)[1], ROUNDS, RATE)
    field = Field(p[:d], p[d:].reshape(2, 2), 1, 0)
    s = _logit(field.share(x, lo, length))

    def slope(q: np.ndarray) -> np.ndarray:
        e = 1 / (1 + np.exp(-(q[0] * s + q[1]))) - labels
        return np.array([(e * s).mean(), e.mean()]) + 1e-3 * np.array([q[0] - 1, 0])

    q = _adam(np.array([1.0, 0.0]), slope, 400, 0.05)
    field.scale, field.shift = float(q[0]), float(q[1])
    return field


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Field:
    """Trains on about `sample` documents that have a label (labels: doc_id, quality)."""
    y = labels.where("quality IS NOT NULL AND doc_id IS NOT NULL").select(F.col("doc_id").alias("_id"), F.col("quality").cast("int").alias("_y"))
    sizes = {r["_y"]: r["count"] for r in y.groupBy("_y").count().collect()}
    draw = F.pmod(F.xxhash64(F.lit("quality"), F.col("_id")), F.lit(1 << 30)) / float(1 << 30)
    share = F.lit(0.0)
    for k, n in sizes.items():  # half of each class, as far as there are
        share = F.when(F.col("_y") == k, F.lit(min(1.0, sample / 2 / n))).otherwise(share)
    picked = docs.select(F.col("doc_id").alias("_id"), "text").join(F.broadcast(y.where(draw < share)), "_id").select("text", "_y")

    def features(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        data, offsets = tv.buffers(b["text"])
        for i, j in tv.pieces(offsets):
            part = offsets[i : j + 1]
            f, lo, length = line_features(data[part[0] : part[-1]], part - part[0])
            yield pa.record_batch([pa.array([f[a:b].tobytes() for a, b in zip(lo, lo[1:], strict=False)], pa.binary()), pa.array([length[a:b].tobytes() for a, b in zip(lo, lo[1:], strict=False)], pa.binary()), b["_y"].slice(i, j - i)], names=["f", "length", "y"])

    got = arrow_map(picked, features, "f binary, length binary, y int").toPandas().sort_values(["f", "y"])
    f = [np.frombuffer(x, np.float32).reshape(-1, FEATURES) for x in got["f"]]
    lo = np.concatenate([[0], np.cumsum([len(x) for x in f])]).astype(np.int64)
    whole = np.concatenate(f) if f else np.empty((0, FEATURES), np.float32)
    return fit(whole, lo, np.concatenate([np.frombuffer(x) for x in got["length"]]) if f else np.empty(0), got["y"].to_numpy().astype(np.float64))


SCORED = "doc_id long, held_out boolean, score double, predicted int, n_lines int, good_share double"


def score(docs: DataFrame, field: Field) -> DataFrame:
    """(doc_id, held_out, score, predicted, n_lines, good_share) for each row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.coalesce("text", F.lit("")).alias("text"))

    def run(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        data, offsets = tv.buffers(b["text"])
        for i, j in tv.pieces(offsets):
            part = offsets[i : j + 1]
            f, lo, length = line_features(data[part[0] : part[-1]], part - part[0])
            share = field.share(with_neighbours(f, lo), lo, length)
            s = np.clip(field.score(share), 0, 1)
            yield pa.record_batch([b["doc_id"].slice(i, j - i), b["held_out"].slice(i, j - i), pa.array(s), pa.array((s >= THRESHOLD).astype(np.int32)), pa.array(np.diff(lo).astype(np.int32)), pa.array(np.clip(share, 0, 1))], names=["doc_id", "held_out", "score", "predicted", "n_lines", "good_share"])

    return arrow_map(rows, run, SCORED)


def op4(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """score with a field learned from the labels of rows that aren't held out."""
    return score(docs, learn(docs, labels.where(~held_out())))
