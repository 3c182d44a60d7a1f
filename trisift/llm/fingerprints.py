"""Document fingerprints by one-permutation MinHash.

Each five-word shingle is hashed once: its first bits choose one of BINS bins, in which the least value
of the rest stays. An empty bin takes the value of a bin drawn by a hash of (bin, attempt), the same for
all documents, until that one holds a shingle of its own (optimal densification). Of every bin the low
BITS bits are stored; likeness is the share of equal bins, less what chance adds to it.

Defined cases: a null text counts as empty; a text without words has the empty fingerprint, which is like
itself (1) and unlike any other (0); rows with one id follow each other in the order of hashes of their texts; a
null id comes after all others; the only document of a table is its own next; an empty table gives an
empty result; further columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import give_back

BINS, BITS = 512, 4
_EMPTY = np.uint32(0xFFFFFFFF)


def _draws(attempt: int, bins: np.ndarray) -> np.ndarray:
    h = tv.mix(bins.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(attempt * 0xC2B2AE3D27D4EB4F & 0xFFFFFFFFFFFFFFFF))
    return (h >> np.uint64(32)).astype(np.int64) % BINS


def bin_minima(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """rows x BINS least values, bins without a shingle filled by densification; rows without any
    shingle hold only the mark of empty bins."""
    h, so = tv.shingle_hashes(data, offsets)
    n = len(offsets) - 1
    held = np.full(n * BINS, _EMPTY, np.uint32)
    at = tv.row_of(so) * BINS + (h >> np.uint64(64 - 9)).astype(np.int64)
    np.minimum.at(held, at, np.minimum(h & np.uint64(0xFFFFFFFF), np.uint64(0xFFFFFFFE)).astype(np.uint32))
    held = held.reshape(n, BINS)
    own = held != _EMPTY
    row, col = np.nonzero(~own & own.any(1)[:, None])
    attempt = 0
    while len(row):
        drawn = _draws(attempt, col)
        full = own[row, drawn]
        held[row[full], col[full]] = held[row[full], drawn[full]]
        row, col = row[~full], col[~full]
        attempt += 1
    return held


def packed(held: np.ndarray) -> np.ndarray:
    """rows x bytes: the low four bits of two bins to a byte. A bin's number is hashed in first, so that two
    shingles that fill many bins of short texts agree by chance in each bin anew."""
    h = held.astype(np.uint64) + np.arange(BINS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    low = (tv.mix(h) & np.uint64(15)).astype(np.uint8)
    return (low[:, 0::2] << 4) | low[:, 1::2]


def fingerprints(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(rows x bytes, whether the row has any word)."""
    data, offsets = tv.buffers(pa.array(texts, pa.large_string()))
    held = bin_minima(data, offsets)
    return packed(held), (held[:, 0] != _EMPTY) if len(held) else np.empty(0, bool)


def likeness(a: np.ndarray, a_full: np.ndarray, b: np.ndarray, b_full: np.ndarray) -> np.ndarray:
    """Bias-corrected share of equal bins, row by row."""
    x = a ^ b
    equal = ((x >> 4) == 0).sum(1) + ((x & 15) == 0).sum(1)
    chance = 2.0**-BITS
    out = np.clip((equal / BINS - chance) / (1 - chance), 0, 1)
    return np.where(a_full & b_full, out, (a_full == b_full).astype(float))


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
_ARROW = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])


def edited(text: str, following: str) -> str:
    """text with its last half of code points (rounded down) replaced by as many of the following one's first."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _hex(prints: np.ndarray, full: np.ndarray) -> list[str]:
    return [p.tobytes().hex() if f else "" for p, f in zip(prints, full, strict=True)]


def _piece(rows: list[tuple[int | None, str, bool]]) -> pa.RecordBatch:
    """Results of all rows but the last, which only follows."""
    texts = [t for _, t, _ in rows]
    new = [edited(t, f) for t, f in zip(texts, texts[1:], strict=False)]
    p, full = fingerprints(texts)
    q, q_full = fingerprints(new)
    own = np.array([o for _, _, o in rows[:-1]], bool)
    cols = [[i for i, _, _ in rows[:-1]], [len(t) for t in texts[:-1]], [hashlib.sha256(t.encode()).hexdigest() for t in new], _hex(p[:-1], full[:-1]), _hex(q, q_full), likeness(p[:-1], full[:-1], q, q_full).tolist(), likeness(p[:-1], full[:-1], p[1:], full[1:]).tolist()]
    return pa.record_batch([pa.array([x for x, o in zip(c, own, strict=True) if o], t.type) for c, t in zip(cols, _ARROW, strict=True)], schema=_ARROW)


def _walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    rows: list[tuple[int | None, str, bool]] = []
    held = 0
    for batch in batches:
        for i, t, o in zip(batch["doc_id"].to_pylist(), batch["text"], batch["own"].to_pylist(), strict=True):
            rows.append((i, t.as_py() or "", o))
            held += len(rows[-1][1])
            if held >= tv.PIECE // 2 and len(rows) > 1:
                yield _piece(rows)
                rows, held = rows[-1:], len(rows[-1][1])
        give_back()
    if len(rows) > 1:
        yield _piece(rows)


def _places(d: DataFrame, n: int) -> list[tuple[int, int]]:
    """The least (nk, th) of each of at most n ranges of about equal numbers of rows, in order: one job over
    the keys alone, one row of it for each range."""
    dealt = d.select("nk", "th").repartitionByRange(n, "nk", "th").groupBy(F.spark_partition_id()).agg(F.min(F.struct("nk", "th")).alias("lo"))
    return sorted((r["lo"]["nk"], r["lo"]["th"]) for r in dealt.collect())


def _placed(d: DataFrame, lows: list[tuple[int, int]]) -> DataFrame:
    """d with the range (place) of each row: equal steps of nk lead, by an equi-join with a broadcast row for
    each, to the few ranges that begin before or in a step."""
    first, last = float(lows[0][0]), float(lows[-1][0])
    steps = 4 * len(lows)
    width = max((last - first) / steps, 1.0)
    step_of = lambda nk: int(min(float(steps), max(0.0, (float(nk) - first) / width)))
    held: dict[int, list[tuple[int, int, int]]] = {k: [] for k in range(steps + 1)}
    for i, (nk, th) in enumerate(lows):
        end = step_of(lows[i + 1][0]) if i + 1 < len(lows) else steps
        for k in range(step_of(nk), end + 1):
            held[k].append((nk, th, i))
    table = d.sparkSession.createDataFrame([(k, v) for k, v in held.items()], "_step int, _lows array<struct<nk:long,th:long,place:int>>")
    step = F.floor(F.least(F.lit(float(steps)), F.greatest(F.lit(0.0), (F.col("nk").cast("double") - F.lit(first)) / F.lit(width)))).cast("int")
    before = F.filter("_lows", lambda x: (x["nk"] < F.col("nk")) | ((x["nk"] == F.col("nk")) & (x["th"] <= F.col("th"))))
    return d.withColumn("_step", step).join(F.broadcast(table), "_step").withColumn("place", F.coalesce(F.array_max(F.transform(before, lambda x: x["place"])), F.lit(0))).drop("_step", "_lows")


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited text (see `edited`; the next document is the next in
    descending id, after the last the first), and how like they are.

    Documents are dealt to ranges of their ids (and of their texts' hashes, among rows with one id), one
    shuffle of the texts; the first document of each range is also sent to the range before it, whose last
    document it follows. Which those are comes with the ranges, a row for each."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # ascending nk is descending id, null last
    key = F.bitwise_not(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))))
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).select("*", key.alias("nk"), F.xxhash64("text").alias("th"))
    lows = _places(d, n)
    if not lows:
        return spark.createDataFrame([], SCHEMA)
    # a range's first document goes to the range before it, the first range's to the last
    heads = spark.createDataFrame([(nk, th, (i - 1) % len(lows)) for i, (nk, th) in enumerate(lows)], "nk long, th long, before int")
    to = F.array_compact(F.array(F.struct("place", F.lit(True).alias("own")), F.when(F.col("before").isNotNull(), F.struct(F.col("before").alias("place"), F.lit(False).alias("own")))))
    dealt = _placed(d, lows).join(F.broadcast(heads), ["nk", "th"], "left").withColumn("_to", F.explode(to))
    dealt = dealt.select("doc_id", "text", "nk", "th", F.col("_to.place").alias("place"), F.col("_to.own").alias("own"))
    ordered = dealt.repartitionById(n, F.col("place")).sortWithinPartitions("place", F.desc("own"), "nk", "th")
    return ordered.select("doc_id", "text", "own").mapInArrow(_walk, SCHEMA)
