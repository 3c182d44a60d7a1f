"""Words and word shingles of a column of texts as numpy arrays, straight from Arrow's buffers.

A batch is cut into pieces of bounded bytes between rows; one text alone may exceed the bound."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE = 1 << 19
SHINGLE = 5

_WS = np.zeros(256, bool)
_WS[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)


def buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary array; nulls count as empty."""
    if texts.null_count:
        texts = pc.fill_null(texts, "" if pa.types.is_string(texts.type) or pa.types.is_large_string(texts.type) else b"")
    wide = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    _, offsets, data = texts.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and len(off) else np.empty(0, np.uint8)
    return raw, off - off[0]


def pieces(offsets: np.ndarray, most: int = PIECE) -> Iterator[tuple[int, int]]:
    """Ranges of rows of at most `most` bytes each, or of one row."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, min(j, n)
        i = j


def mix(x: np.ndarray) -> np.ndarray:
    """A finaliser of 64 bits (multiply and shift, public domain constants), in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@lru_cache(1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n + 1, _BASE, np.uint64), np.full(n + 1, _INVERSE, np.uint64)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    return _powers(max(PIECE + 1, 1 << (n + 1).bit_length()) if n > PIECE + 1 else PIECE + 1)


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of data[start:end] for many spans: differences of one running polynomial."""
    up, down = powers(len(data))
    run = np.empty(len(data) + 1, np.uint64)
    run[0] = 0
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=run[1:])
    h = run[ends] - run[starts]
    h *= down[starts]
    return mix(h)


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, word offsets of the rows) of the white-space separated words of each row."""
    space = _WS[data]
    before = np.empty(len(data) + 1, bool)
    before[0] = True
    before[1:] = space
    after = np.empty(len(data) + 1, bool)
    after[:-1] = space
    after[-1] = True
    before[offsets] = True
    after[offsets] = True
    ink = ~space
    starts = np.flatnonzero(ink & before[:-1])
    ends = np.flatnonzero(ink & after[1:]) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def shingle_hashes(data: np.ndarray, offsets: np.ndarray, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, offsets of the rows) of all runs of `size` words, in order, repeats kept. A row of fewer
    words, but at least one, has one shingle of all its words; a row without words has none."""
    starts, ends, wo = word_spans(data, offsets)
    w = span_hashes(data, starts, ends)
    count = np.diff(wo)
    made = np.where(count >= size, count - size + 1, np.minimum(count, 1))
    so = np.concatenate([[0], np.cumsum(made)])
    at = np.arange(so[-1]) - np.repeat(so[:-1] - wo[:-1], made)
    last = np.repeat(wo[1:], made)
    short = bool((count < size).any())
    padded = np.concatenate([w, np.zeros(size, np.uint64)])
    h = np.zeros(len(at), np.uint64)
    for k in range(size):
        part = padded[at + k] * _ODD[k % len(_ODD)]
        h += np.where(at + k < last, part, np.uint64(0)) if short else part
    return mix(h), so


#: Odd multipliers, one for each place in a shingle.
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)


def row_of(offsets: np.ndarray) -> np.ndarray:
    """For each item its row."""
    return np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))


def sorted_sets(h: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The rows' distinct hashes in ascending order, and their offsets."""
    if not len(h):
        return h, offsets
    row = row_of(offsets)
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return h[keep], np.searchsorted(row[keep], np.arange(len(offsets)))


def reduce_rows(op: np.ufunc, values: np.ndarray, offsets: np.ndarray, empty) -> np.ndarray:
    """op over the values of each row; `empty` where a row has none."""
    full = offsets[1:] > offsets[:-1]
    out = np.full(len(offsets) - 1, empty, values.dtype)
    if full.any():
        out[full] = op.reduceat(values, offsets[:-1][full])
    return out
