"""Encoding and decoding with a public SentencePiece model of merge type, with seeded merge-dropout.

The model's file gives pieces and scores; encoding is our own. A text gets a leading space; spaces become
the model's space mark; symbols start as single characters, and the best-scored pair of neighbours
(the leftmost of equals) merges until none can. Each candidate merge, told by where its two parts lie in
which run of characters, is skipped if a hash keyed by the seed, the document and the run's place in it
falls below `dropout`: the decision needs no state, so encoding a document again gives the same pieces,
and another seed, document or place others. Characters that the model lacks, and the space mark itself as a character of the text, become
their UTF-8 bytes' pieces, so every text decodes to itself.

Runs of characters between which no piece reaches (before spaces, around unknown characters) are encoded
each by itself (once for each piece of a batch without dropout, and if of one character): all their agendas advance together in numpy, a merge of each per step; a
run longer than LONG symbols uses a heap.

Defined cases: a null or empty text has no ids and decodes to the empty text; a null id has a variant of
its own; repeated rows are encoded alike; an empty table gives an empty result; further columns are not
read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import arrow_map

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
DROPOUT, SEED = 0.1, 1
LONG = 400
MARK = 0x2581
_NONE = np.int64(1) << np.int64(62)


class MergeModel:
    """The tables of a model: characters' ids, merges by pair of ids, bytes' ids, pieces' bytes."""

    def __init__(self, path: str = MODEL):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        plain = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        ids = {sp.id_to_piece(i): i for i in plain}
        for p in ids:
            if chr(MARK) in p.lstrip(chr(MARK)):
                raise ValueError("a piece has a space mark inside: runs can't be encoded apart")
        self.characters = {ord(p): i for p, i in ids.items() if len(p) == 1}
        self.byte_ids = np.zeros(256, np.int32)
        self.spelt: list[bytes] = [b""] * n
        for i in range(n):
            if sp.is_byte(i):
                b = int(sp.id_to_piece(i)[1:-1], 16)
                self.byte_ids[b] = i
                self.spelt[i] = bytes([b])
        for p, i in ids.items():
            self.spelt[i] = p.replace(chr(MARK), " ").encode()
        # a merge's rank: the place of its piece in descending score
        rank = {i: r for r, i in enumerate(sorted(ids.values(), key=lambda i: (-sp.get_score(i), i)))}
        pairs = [(ids[p[:k]], ids[p[k:]], rank[i], i) for p, i in ids.items() for k in range(1, len(p)) if p[:k] in ids and p[k:] in ids]
        a, b, r, i = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        self._build(a * n + b, (r << 32) | i)
        self.n = n

    def _build(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Open addressing: each round places those keys that are alone or first at their next free slot."""
        self.shift = np.uint64(64 - max(10, (4 * len(keys)).bit_length()))
        size = 1 << (64 - int(self.shift))
        self.keys, self.values = np.full(size, -1, np.int64), np.full(size, _NONE, np.int64)
        at, left = self._slot(keys), np.arange(len(keys))
        self.probes = 0
        while len(left):
            self.probes += 1
            free = left[self.keys[at[left]] < 0]
            _, first = np.unique(at[free], return_index=True)
            put = free[first]
            self.keys[at[put]], self.values[at[put]] = keys[put], values[put]
            left = np.setdiff1d(left, put)
            at[left] = (at[left] + 1) % size

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> self.shift).astype(np.int64)

    def merges(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """rank << 32 | piece of each pair of ids; _NONE where they do not merge (negative ids never do)."""
        keys = a.astype(np.int64) * self.n + b
        at = self._slot(keys)
        held = self.keys[at]
        out = np.where((held == keys) & (a >= 0) & (b >= 0), self.values[at], _NONE)
        left = np.flatnonzero((held != keys) & (held >= 0) & (a >= 0) & (b >= 0))
        for _ in range(self.probes):
            if not len(left):
                break
            at[left] = (at[left] + 1) % len(self.keys)
            held = self.keys[at[left]]
            hit = held == keys[left]
            out[left[hit]] = self.values[at[left[hit]]]
            left = left[~hit & (held >= 0)]
        return out

    def lookup(self) -> np.ndarray:
        """Id of each code point, of those the model lacks -1 - code point."""
        if not hasattr(self, "_lookup"):
            self._lookup = -1 - np.arange(0x110000, dtype=np.int32)
            for c, i in self.characters.items():
                if c != MARK:
                    self._lookup[c] = i
            self._lookup[32] = self.characters[MARK]
        return self._lookup

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "_lookup"}

    def decode(self, ids: np.ndarray) -> str:
        return b"".join([self.spelt[i] for i in ids.tolist()]).decode()[1:]


def _skipped(key: np.ndarray, start: np.ndarray, mid: np.ndarray, end: np.ndarray, dropout: float) -> np.ndarray:
    """Whether the keyed hash skips the merge of [start, mid) and [mid, end) of a run with this key."""
    h = key + start.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + mid.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + end.astype(np.uint64) * np.uint64(0x165667B19E3779F9)
    return tv.mix(h) < np.uint64(min(int(dropout * 2.0**64), (1 << 64) - 1))


def _agenda(model: MergeModel, ids: list[int], key: int, dropout: float) -> list[int]:
    """One long run, with a heap of candidates."""
    n = len(ids)
    begin, end, after, before = list(range(n)), list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1))
    ids, heap = list(ids), []
    one = np.array([key], np.uint64)

    def offer(i: int, j: int, value: int) -> None:
        if value < _NONE and not (dropout and _skipped(one, np.array([begin[i]]), np.array([begin[j]]), np.array([end[j]]), dropout)[0]):
            heapq.heappush(heap, (value >> 32, begin[i], end[j], i, j, value & 0xFFFFFFFF))

    a = np.array(ids, np.int64)
    found = model.merges(a[:-1], a[1:])
    skip = _skipped(np.full(n - 1, key, np.uint64), np.arange(n - 1), np.arange(1, n), np.arange(2, n + 1), dropout) if dropout else np.zeros(n - 1, bool)
    heap = [(int(v) >> 32, i, i + 2, i, i + 1, int(v) & 0xFFFFFFFF) for i, v in enumerate(found.tolist()) if v < _NONE and not skip[i]]
    heapq.heapify(heap)
    gone = [False] * n
    while heap:
        _, b, e, i, j, piece = heapq.heappop(heap)
        if gone[i] or gone[j] or after[i] != j or begin[i] != b or end[j] != e:
            continue
        ids[i], end[i], gone[j], after[i] = piece, end[j], True, after[j]
        if after[i] < n:
            before[after[i]] = i
            offer(i, after[i], int(model.merges(np.array([piece]), np.array([ids[after[i]]]))[0]))
        if before[i] >= 0:
            offer(before[i], i, int(model.merges(np.array([ids[before[i]]]), np.array([piece]))[0]))
    return [x for x, g in zip(ids, gone, strict=True) if not g]


def encode_runs(model: MergeModel, ids: np.ndarray, offsets: np.ndarray, keys: np.ndarray, dropout: float) -> tuple[np.ndarray, np.ndarray]:
    """(ids, offsets) of the merged runs."""
    length = np.diff(offsets)
    done_run, done_id = [], []
    long = np.flatnonzero(length > LONG)
    for r in long.tolist():
        got = _agenda(model, ids[offsets[r] : offsets[r + 1]].tolist(), int(keys[r]), dropout)
        done_run.append(np.full(len(got), r))
        done_id.append(np.array(got, np.int64))
    run = tv.row_of(offsets)
    begin = np.arange(len(ids)) - np.repeat(offsets[:-1], length)
    stay = (length <= LONG)[run]
    cur, run, begin = ids[stay].astype(np.int64), run[stay], begin[stay].astype(np.int32)
    end = begin + 1

    def candidates(i: np.ndarray) -> np.ndarray:
        """Of the pairs (i, i + 1), all within a run."""
        v = model.merges(cur[i], cur[i + 1])
        if dropout:
            some = np.flatnonzero(v < _NONE)
            j = i[some]
            v[some[_skipped(keys[run[j]], begin[j], begin[j + 1], end[j + 1], dropout)]] = _NONE
        return v

    value = np.full(len(cur), _NONE)
    inner = np.flatnonzero(run[1:] == run[:-1]) if len(run) else np.empty(0, np.int64)
    value[inner] = candidates(inner)
    while len(cur):
        first = np.flatnonzero(np.diff(run, prepend=-1))
        size = np.diff(np.append(first, len(run)))
        # ranks first, then places: the least is the best-scored, leftmost candidate
        best = np.minimum.reduceat(np.where(value < _NONE, (value >> 32 << 32) | begin, _NONE), first)
        busy = best < _NONE
        if not busy.all():
            idle = np.repeat(~busy, size)
            done_run.append(run[idle])
            done_id.append(cur[idle])
            keep = ~idle
            cur, run, begin, end, value = cur[keep], run[keep], begin[keep], end[keep], value[keep]
            best, size = best[busy], size[busy]
            if not len(cur):
                break
            first = np.concatenate([[0], np.cumsum(size)[:-1]])
        wanted = np.repeat(best, size)
        at = np.flatnonzero((begin == (wanted & 0xFFFFFFFF)) & (value >> 32 == wanted >> 32))
        cur[at] = value[at] & 0xFFFFFFFF
        end[at] = end[at + 1]
        keep = np.ones(len(cur), bool)
        keep[at + 1] = False
        now = at - np.arange(len(at))
        cur, run, begin, end, value = cur[keep], run[keep], begin[keep], end[keep], value[keep]
        value[now] = _NONE
        right = now[(now + 1 < len(run)) & (run[np.minimum(now + 1, len(run) - 1)] == run[now])]
        value[right] = candidates(right)
        left = now[(now > 0) & (run[np.maximum(now - 1, 0)] == run[now])] - 1
        value[left] = candidates(left)
    if not done_run:
        return np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    run, cur = np.concatenate(done_run), np.concatenate(done_id)
    order = np.argsort(run, kind="stable")
    return cur[order], np.searchsorted(run[order], np.arange(len(offsets)))


def encode(model: MergeModel, texts: list[str], variant: np.ndarray, seed: int = SEED, dropout: float = DROPOUT) -> tuple[np.ndarray, np.ndarray]:
    """(ids, offsets of the texts); variant: an unsigned number for each text that keys its dropout."""
    joined = "".join([f" {t}" if t else "" for t in texts])
    points = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    if not len(points):
        return np.empty(0, np.int32), np.zeros(len(texts) + 1, np.int64)
    size = np.array([len(t) + 1 if t else 0 for t in texts])
    to = np.concatenate([[0], np.cumsum(size)])
    ids = model.lookup()[points]
    unknown, space = ids < 0, points == 32
    start = np.ones(len(points), bool)
    start[1:] = (space[1:] & ~space[:-1]) | unknown[1:] | unknown[:-1]
    start[to[:-1][size > 0]] = True
    first = np.flatnonzero(start)
    run_to = np.append(first, len(points))
    text_of = np.repeat(np.arange(len(texts)), size)[first]
    up, down = tv.powers(len(points))
    poly = np.empty(len(points) + 1, np.uint64)
    poly[0] = 0
    np.cumsum((points.astype(np.uint64) + np.uint64(1)) * up[: len(points)], out=poly[1:])
    key = tv.mix((poly[run_to[1:]] - poly[run_to[:-1]]) * down[run_to[:-1]])
    if dropout:
        place = np.arange(len(first)) - np.searchsorted(text_of, np.arange(len(texts)))[text_of] + 1
        own = np.diff(run_to) > 1
        key[own] = tv.mix(key[own] + tv.mix(variant[text_of[own]].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) + place[own].astype(np.uint64)) + np.uint64(seed))
    kinds, example, of = np.unique(key, return_index=True, return_inverse=True)
    length = np.diff(run_to)[example]
    ko = np.concatenate([[0], np.cumsum(length)])
    at = np.arange(ko[-1]) - np.repeat(ko[:-1] - first[example], length)
    got, go = encode_runs(model, ids[at], ko, kinds, dropout)
    # unknown characters are runs of their own: spell them
    odd = np.flatnonzero(got < 0)
    if len(odd):
        bits = [model.byte_ids[np.frombuffer(chr(-1 - c).encode(), np.uint8)] for c in got[odd].tolist()]
        extra = np.zeros(len(got) + 1, np.int64)
        extra[odd + 1] = [len(b) - 1 for b in bits]
        moved = np.arange(len(got)) + np.cumsum(extra)[:-1]
        wide = np.empty(len(got) + int(extra.sum()), np.int64)
        wide[moved] = got
        for i, b in zip(moved[odd].tolist(), bits, strict=True):
            wide[i : i + len(b)] = b
        go = np.append(moved, len(wide))[go]
        got = wide
    count = np.diff(go)[of]
    oo = np.concatenate([[0], np.cumsum(count)])
    out = got[np.arange(oo[-1]) - np.repeat(oo[:-1] - go[:-1][of], count)]
    per_text = np.concatenate([[0], np.cumsum(np.bincount(text_of, weights=count, minlength=len(texts)).astype(np.int64))])
    return out.astype(np.int32), per_text


ENCODED = "doc_id long, n_tokens long, ids array<int>, lossless boolean"


def encode_documents(docs: DataFrame, path: str = MODEL, dropout: float = DROPOUT, seed: int = SEED) -> DataFrame:
    """(doc_id, n_tokens, ids, lossless): the pieces of each text and whether they decode to it. A
    document's variant is a hash of its id."""
    model = MergeModel(path)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("doc_id").alias("variant"))

    def run(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        _, offsets = tv.buffers(b["text"])
        for i, j in tv.pieces(offsets):
            texts = b["text"].slice(i, j - i).to_pylist()
            ids, to = encode(model, texts, b["variant"].slice(i, j - i).to_numpy(), seed, dropout)
            back = [model.decode(ids[x:y]) == t for x, y, t in zip(to, to[1:], texts, strict=False)]
            yield pa.record_batch([b["doc_id"].slice(i, j - i), pa.array(np.diff(to)), pa.ListArray.from_arrays(pa.array(to.astype(np.int32)), pa.array(ids)), pa.array(back)], names=["doc_id", "n_tokens", "ids", "lossless"])

    return arrow_map(rows, run, ENCODED)


def decode_documents(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """(doc_id, text) of rows (doc_id, ids)."""
    model = MergeModel(path)

    def run(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.record_batch([b["doc_id"], pa.array([model.decode(np.array(x or [], np.int64)) for x in b["ids"].to_pylist()], pa.string())], names=["doc_id", "text"])

    return arrow_map(encoded.select("doc_id", "ids"), run, "doc_id long, text string")
