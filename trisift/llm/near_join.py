"""Similarity join on sets of five-word shingles, with Bayesian pruning of candidates.

1. Equal texts become one text each (by digest), which is the unit of all that follows, and get a number.
   Every text has HASHES MinHash values.
2. Texts that agree in all values of a band of ROWS meet in a bucket. Buckets are cut into blocks, so that
   a task sees at most two blocks of one bucket, whatever the bucket's size; a pair is looked at only in
   the first band that it shares. MinHash values are compared a few bands at a time, and a pair is dropped
   as soon as the posterior probability (uniform prior) that its similarity reaches the threshold falls
   below TOLERANCE. A task returns a spanning forest of what is left, not its pairs.
3. The forests' components are cut into blocks likewise, and all pairs inside a component are verified
   exactly on their shingle sets, which are computed once for each text and travel in its stead. Tasks
   return each text's number of links and again a spanning forest.
4. The components of verified links are the classes.

Chance of missing a pair of similarity 0.8 in step 2: (1 - 0.8^4)^40 < 1e-9, and less the more alike; of
pruning it, of the order of the tolerance.

Defined cases: a null text counts as empty; a text of fewer than five words is one shingle of all its
words; texts without words are alike only to equal texts; equal texts are linked to one another, whatever
their ids; different texts under one id, or under none, are compared like any others; a class is named by
its least id (null if it has none; classes whose least ids are the same id of different texts share that
name but not class_text); rows that repeat an id and its text count as copies; an empty table gives an
empty result; further columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import arrow_map, components, give_back, is_small, keep_chosen, text_digest, with_groups, written

THRESHOLD = 0.8
BANDS, ROWS = 40, 4
HASHES = BANDS * ROWS
TOLERANCE = 1e-7
#: Rows of a block: in a bucket, where a row is its MinHash values, and in a component, where it is a set of shingles.
BLOCK, TEXT_BLOCK = 1024, 256
STEP = 8  # bands compared at a time

_A = np.random.default_rng(5).integers(0, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def minhashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rows x HASHES values of 16 bits, number of shingles); rows without words have no meaning."""
    h, so = tv.shingle_hashes(data, offsets)
    out = np.zeros((len(offsets) - 1, HASHES), np.uint16)
    full = np.flatnonzero(so[1:] > so[:-1])
    if len(full):
        x = np.empty_like(h)
        first = so[:-1][full]
        for k in range(HASHES):
            np.multiply(h, _A[k], out=x)
            low = np.minimum.reduceat(x, first)
            out[full, k] = tv.mix(low) >> np.uint64(48)
    return out, np.diff(so)


def least_matches(threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> list[int]:
    """By number of values compared, the least number of equal ones with which the posterior probability
    of reaching the threshold is at least the tolerance: with a uniform prior that probability is the
    chance of at most that many successes in one more trial of the threshold's probability."""
    out = []
    for n in range(HASHES + 1):
        p, m = 0.0, -1
        while p < tolerance:
            m += 1
            p += comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        out.append(m)
    return out


@lru_cache(8)
def _corner(m: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(m, 1)


def surviving(sig: np.ndarray, a: np.ndarray, b: np.ndarray, band: np.ndarray, least: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Of candidate pairs (rows a, b; the band in which each met) those that weren't met in an earlier
    band and outlast the comparison of all values."""
    matches = np.zeros(len(a), np.int64)
    for first in range(0, BANDS, STEP):
        eq = sig[a, first * ROWS : (first + STEP) * ROWS] == sig[b, first * ROWS : (first + STEP) * ROWS]
        matches += eq.sum(1)
        met = eq.reshape(len(a), STEP, ROWS).all(2)
        bands = np.arange(first, first + STEP)
        earlier = (met & (bands[None] < band[:, None])).any(1)
        own = (band >= first) & (band < first + STEP)
        missed = own & ~met[np.arange(len(a)), np.where(own, band - first, 0)]
        keep = ~earlier & ~missed & (matches >= least[(first + STEP) * ROWS])
        a, b, band, matches = a[keep], b[keep], band[keep], matches[keep]
        if not len(a):
            break
    return a, b


def forest(a: np.ndarray, b: np.ndarray) -> Iterator[tuple[int, int]]:
    """Edges of a spanning forest of the graph of edges a-b."""
    up: dict[int, int] = {}

    def find(x: int) -> int:
        while (p := up.get(x, x)) != x:
            up[x] = up.get(p, p)
            x = up[x]
        return x

    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        i, j = find(x), find(y)
        if i != j:
            up[max(i, j)] = min(i, j)
            yield x, y


def grouped(batches: Iterator[pa.RecordBatch], keys: list[str], most_rows: int = 20_000) -> Iterator[pa.Table]:
    """Tables that hold whole groups of rows, which come sorted by keys."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows < most_rows:
            continue
        table = pa.Table.from_batches(held).combine_chunks()
        code = _codes(table, keys)
        cut = int(np.searchsorted(code, code[-1])) if len(code) else 0
        if cut:
            yield table.slice(0, cut)
            give_back()
            held = table.slice(cut).combine_chunks().to_batches()
        else:
            held = table.to_batches()
        rows = sum(x.num_rows for x in held)
    if held and rows:
        yield pa.Table.from_batches(held).combine_chunks()


def _codes(table: pa.Table, keys: list[str]) -> np.ndarray:
    """0, 0, .., 1, 1, ..: the number of each row's group."""
    new = np.zeros(table.num_rows, bool)
    for k in keys:
        x = table[k].to_numpy()
        new[1:] |= x[1:] != x[:-1]
    return np.cumsum(new)


def _met(batches: Iterator[pa.RecordBatch], least: list[int]) -> Iterator[pa.RecordBatch]:
    """Forests of what survives in each (bucket, block, block)."""
    for table in grouped(batches, ["bucket", "lo", "hi"]):
        code = _codes(table, ["bucket", "lo", "hi"])
        rid = table["rid"].to_numpy()
        sig = np.frombuffer(b"".join(table["sig"].to_pylist()), np.uint16).reshape(-1, HASHES)
        band, lo, hi, own = (table[k].to_numpy() for k in ("band", "lo", "hi", "block"))
        at = np.flatnonzero(np.diff(code, prepend=-1))
        size = np.diff(np.append(at, len(code)))
        out_a, out_b = [], []
        for m in np.unique(size):
            if m < 2 or m > 64:
                continue
            first = at[(size == m) & (lo[at] == hi[at])]
            i, j = _corner(int(m))
            for k in range(0, len(first), max(1, 100_000 // len(i))):
                f = first[k : k + max(1, 100_000 // len(i)), None]
                a, b = (f + i).reshape(-1), (f + j).reshape(-1)
                a, b = surviving(sig, a, b, band[a].astype(np.int64), least)
                out_a.append(a)
                out_b.append(b)
        for first, m in zip(at.tolist(), size.tolist(), strict=True):
            rows = np.arange(first, first + m)
            if lo[first] == hi[first]:
                if m <= 64:
                    continue
                left = right = rows
            else:
                left, right = rows[own[rows] == lo[first]], rows[own[rows] == hi[first]]
            for k in range(0, len(left), 64):
                a, b = (x.reshape(-1) for x in np.meshgrid(left[k : k + 64], right, indexing="ij"))
                if lo[first] == hi[first]:
                    a, b = a[a < b], b[a < b]
                a, b = surviving(sig, a, b, band[a].astype(np.int64), least)
                out_a.append(a)
                out_b.append(b)
        if out_a:
            edges = list(forest(rid[np.concatenate(out_a)], rid[np.concatenate(out_b)]))
            if edges:
                yield pa.record_batch([pa.array([x for x, _ in edges], pa.int64()), pa.array([y for _, y in edges], pa.int64())], names=["a", "b"])


def links(h: np.ndarray, so: np.ndarray, left: np.ndarray, right: np.ndarray, threshold: float = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (a of left, b of right, by row; a < b if both are the same rows) of the rows whose sets of
    shingles (distinct hashes, offsets) have at least this Jaccard similarity; exact."""
    n = np.diff(so)
    _, code, seen = np.unique(h, return_inverse=True, return_counts=True)
    shared = seen[code] > 1
    # shingles of one text alone meet nothing
    row, col = tv.row_of(so)[shared], code[shared]
    _, col = np.unique(col, return_inverse=True)
    width = int(col.max()) + 1 if len(col) else 0
    common = np.zeros((len(left), len(right)), np.float32)
    where = np.full((2, len(n)), -1)
    where[0, left], where[1, right] = np.arange(len(left)), np.arange(len(right))
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    for k in range(0, width, 8192):
        i, j = np.searchsorted(col, [k, k + 8192])
        r, c = row[i:j], col[i:j] - k
        x, y = np.zeros((len(left), min(8192, width - k)), np.float32), np.zeros((len(right), min(8192, width - k)), np.float32)
        for w, m in ((where[0][r], x), (where[1][r], y)):
            m[w[w >= 0], c[w >= 0]] = 1
        common += x @ y.T
    both = n[left][:, None] + n[right][None] - common
    near = (common >= threshold * both - 1e-6) & (common > 0)
    a, b = np.nonzero(near)
    a, b = left[a], right[b]
    if left is right:
        a, b = a[a < b], b[a < b]
    return a, b


def _verified(batches: Iterator[pa.RecordBatch], threshold: float) -> Iterator[pa.RecordBatch]:
    """For each (component, block, block): edges (a, b) of a forest, and rows (a, null, weight of links)."""
    for table in grouped(batches, ["comp", "lo", "hi"], 2_000):
        code = _codes(table, ["comp", "lo", "hi"])
        at = np.append(np.flatnonzero(np.diff(code, prepend=-1)), len(code))
        rid, weight, lo, hi, own = (table[k].to_numpy() for k in ("rid", "copies", "lo", "hi", "block"))
        sets = table["codes"].to_pylist()
        out: list[tuple[int, int | None, int]] = []
        for i, j in zip(at, at[1:], strict=False):
            h = np.frombuffer(b"".join(sets[i:j]), np.uint64)
            so = np.concatenate([[0], np.cumsum([len(x) // 8 for x in sets[i:j]])])
            rows = np.arange(j - i)
            if lo[i] == hi[i]:
                a, b = links(h, so, rows, rows, threshold)
            else:
                a, b = links(h, so, rows[own[i:j] == lo[i]], rows[own[i:j] == hi[i]], threshold)
            w = weight[i:j]
            total = np.bincount(a, weights=w[b], minlength=j - i) + np.bincount(b, weights=w[a], minlength=j - i)
            ids = rid[i:j]
            out += [(int(ids[k]), None, int(total[k])) for k in np.flatnonzero(total)]
            out += [(int(ids[x]), int(ids[y]), 0) for x, y in forest(a, b)]
        if out:
            yield pa.record_batch([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.int64())], names=["a", "b", "n"])


def classes(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> tuple[DataFrame, DataFrame, int]:
    """(rows: doc_id, digest; for each text digest, copies, first_id, class_id, class_text, n_links, size, the
    number of its class's rows; the number of rows). class_text is the digest of the text whose row stays."""
    least = least_matches(threshold, tolerance)
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))

    def sign(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        data, offsets = tv.buffers(b["text"])
        for i, j in tv.pieces(offsets):
            part = offsets[i : j + 1]
            sig, n = minhashes(data[part[0] : part[-1]], part - part[0])
            yield pa.record_batch([b["doc_id"].slice(i, j - i), b["digest"].slice(i, j - i), pa.array(n), pa.array([x.tobytes() for x in sig], pa.binary())], names=["doc_id", "digest", "n", "sig"])

    signed = written(arrow_map(base.withColumn("digest", text_digest()), sign, "doc_id long, digest binary, n long, sig binary"), "signed")
    texts = signed.groupBy("digest").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"), F.max("n").alias("n"), F.first("sig").alias("sig"))
    texts = written(texts.withColumn("rid", F.monotonically_increasing_id()), "texts")
    total = signed.count()
    sigs = texts.where("n > 0").select("rid", "sig")

    def bands(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        sig = np.frombuffer(b"".join(b["sig"].to_pylist()), np.uint16).reshape(-1, BANDS, ROWS).astype(np.uint64)
        key = np.zeros(sig.shape[:2], np.uint64)
        for k in range(ROWS):
            key = tv.mix(key + sig[:, :, k] * np.uint64(0x9E3779B97F4A7C15) + np.uint64(k + 1))
        key = tv.mix(key + np.arange(BANDS, dtype=np.uint64)[None] * np.uint64(0xC2B2AE3D27D4EB4F))
        yield pa.record_batch([pa.array(np.repeat(b["rid"].to_numpy(), BANDS)), pa.array(np.tile(np.arange(BANDS, dtype=np.int32), len(key))), pa.array(key.reshape(-1).view(np.int64))], names=["rid", "band", "bucket"])

    met = arrow_map(sigs, bands, "rid long, band int, bucket long")
    many = met.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").withColumn("blocks", F.ceil(F.col("n") / BLOCK).cast("int")).select("bucket", "blocks")
    members = met.join(many, "bucket")
    tasks = _in_blocks(members, "rid").join(sigs, "rid")
    dealt = tasks.select("bucket", "lo", "hi", "block", "band", "rid", "sig").repartition("bucket", "lo", "hi").sortWithinPartitions("bucket", "lo", "hi")
    edges = dealt.mapInArrow(lambda batches: _met(batches, least), "a long, b long")
    coarse = components(edges)

    sized = written(coarse.select("comp", F.col("id").alias("rid")).unionByName(coarse.select("comp", F.col("comp").alias("rid")).distinct()), "coarse")
    blocks = sized.groupBy("comp").agg(F.ceil(F.count("*") / TEXT_BLOCK).cast("int").alias("blocks"), F.count("*").alias("n"))
    placed = with_groups(sized, blocks, ["comp"], "n", total).join(texts.select("rid", "copies", "digest"), "rid").drop("n")
    dealt = _in_blocks(_sets(base, written(placed, "placed")), "rid")
    dealt = dealt.select("comp", "lo", "hi", "block", "rid", "copies", "codes").repartition("comp", "lo", "hi").sortWithinPartitions("comp", "lo", "hi")
    found = written(dealt.mapInArrow(lambda batches: _verified(batches, threshold), "a long, b long, n long"), "links")
    fine = components(found.where("b IS NOT NULL").select("a", "b"))
    counts = found.where("b IS NULL").groupBy(F.col("a").alias("rid")).agg(F.sum("n").alias("more"))
    linked = fine.select(F.col("id").alias("rid"), "comp").join(counts, "rid", "full")
    one = texts.select("rid", "digest", "first_id", "copies").join(linked, "rid", "left")
    one = written(one.select("digest", "first_id", "copies", F.coalesce("comp", "rid").alias("comp"), (F.coalesce("more", F.lit(0).cast("long")) + F.col("copies") - 1).alias("n_links")), "members")
    # the least id, null last; of the texts that have it the least digest
    first = F.min(F.struct(F.col("first_id").isNull().alias("none"), "first_id", "digest"))
    named = one.groupBy("comp").agg(first.alias("f"), F.count("*").alias("n"), F.sum("copies").alias("size"))
    named = named.select("comp", "n", F.col("f.first_id").alias("class_id"), F.col("f.digest").alias("class_text"), "size")
    return signed.select("doc_id", "digest"), written(with_groups(one, named, ["comp"], "n", total).drop("comp", "n"), "classes"), total


def _sets(base: DataFrame, placed: DataFrame) -> DataFrame:
    """placed (digest, ..) with each text's distinct shingle hashes in ascending order, packed (codes). Of
    copies one is taken before anything is shuffled."""
    few = is_small(placed, 64)
    wanted = placed.select("digest")
    rows = base.withColumn("digest", text_digest()).select("digest", "text")
    # where many texts are asked for, each partition gives one of its copies and the shuffle is by text
    texts = (rows.join(F.broadcast(wanted), "digest", "left_semi") if few else rows).dropDuplicates(["digest"])

    def pack(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        data, offsets = tv.buffers(b["text"])
        for i, j in tv.pieces(offsets):
            part = offsets[i : j + 1]
            h, so = tv.sorted_sets(*tv.shingle_hashes(data[part[0] : part[-1]], part - part[0]))
            yield pa.record_batch([*(b[c].slice(i, j - i) for c in ("comp", "rid", "copies", "blocks")), pa.array([h[x:y].tobytes() for x, y in zip(so, so[1:], strict=False)], pa.binary())], names=["comp", "rid", "copies", "blocks", "codes"])

    return arrow_map(texts.join(placed, "digest").select("comp", "rid", "copies", "blocks", "text"), pack, "comp long, rid long, copies long, blocks int, codes binary")


def near_join(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """(doc_id, class_id, n_links, kept, class_text), one row for each row: the class is named by its least
    id, whose row is kept; n_links counts the other rows that are alike to this one, its copies among them;
    class_text (hexadecimal) tells classes apart whose names are equal or null."""
    rows, named, total = classes(docs, threshold, tolerance)
    met = with_groups(rows, named.select("digest", "copies", "class_id", "class_text", "n_links"), ["digest"], "copies", total)
    kept = (F.col("digest") == F.col("class_text")) & F.col("doc_id").eqNullSafe(F.col("class_id"))
    return met.select("doc_id", "class_id", "n_links", kept.alias("kept"), F.lower(F.hex("class_text")).alias("class_text"))


def _in_blocks(rows: DataFrame, key: str) -> DataFrame:
    """Sends each row to all pairs (lo, hi) of its group's blocks of which one is its own (block)."""
    own = F.pmod(F.xxhash64(key), F.col("blocks")).cast("int")
    return rows.withColumn("block", own).withColumn("_x", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("lo", F.least("block", "_x")).withColumn("hi", F.greatest("block", "_x")).drop("_x", "blocks")


def one_of_each(docs: DataFrame) -> DataFrame:
    """docs with one document of each class; the columns stay."""
    rows, named, total = classes(docs)
    several = written(named.where("size > 1").select("digest", F.col("class_id").alias("keep_id"), (F.col("digest") == F.col("class_text")).alias("keeps"), F.col("copies").alias("size")), "several")
    kept = with_groups(rows, several.where("keeps"), ["digest"], "size", total).where(F.col("doc_id").eqNullSafe(F.col("keep_id")))
    twins = kept.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1")
    return keep_chosen(docs, several, twins, total)
