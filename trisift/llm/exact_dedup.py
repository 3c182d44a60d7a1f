"""Exact de-duplication against a minimal perfect hash of historical digests.

History is reduced to its distinct digests, each with the locator (id) of the row that won it and its number
of rows. The digests are dealt into shards by a hash; each shard gets a minimal perfect hash: levels of
bit arrays in which a key rests where it alone fell, the rest going on to the next level, and a key's
slot is its rank among the set bits. A slot holds the full digest, its winner's locator and its count, so a
lookup compares all bytes before it calls a row a repeat. The other rows' digests are looked up in that index,
which alone tells which of them repeat history; those that it doesn't hold are groups of their own.

Defined cases: a null text counts as empty; equal ids with equal texts are copies of one another, one
of which (any) carries kept = true only if it is the winner, so repeated rows with the winner's id are
all kept (`deduplicated` keeps one of them); an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .common import keep_chosen, text_digest, with_groups, written

INDEX = "shard long, n long, bits binary, level_bits array<long>, digests binary, locators array<long>, counts array<long>"
#: Slots, and digests looked up, of a shard, about; bounds what one task holds.
SHARD_SLOTS = 50_000
#: Bits of a level for each key that reaches it.
GAMMA = 2


def _words(digests: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(digests), np.uint64).reshape(-1, 4)


def _places(words: np.ndarray, level: int, size: int) -> np.ndarray:
    h = words[:, level % 4] + words[:, (level + 1) % 4] * np.uint64(2 * level + 1)
    return (tv.mix(h + np.uint64(level)) % np.uint64(size)).astype(np.int64)


def build_shard(digests: list[bytes]) -> tuple[np.ndarray, list[int], np.ndarray]:
    """(bits of all levels one after another, bits of each level, slot of each digest) for distinct digests."""
    words, left = _words(digests), np.arange(len(digests))
    levels, slots, base = [], np.empty(len(digests), np.int64), 0
    while len(left):
        size = max(8, GAMMA * len(left))
        at = _places(words[left], len(levels), size)
        alone = np.bincount(at, minlength=size) == 1
        rank = np.cumsum(alone) - 1
        rests = alone[at]
        slots[left[rests]] = base + rank[at[rests]]
        base += int(alone.sum())
        levels.append(alone)
        left = left[~rests]
    return np.concatenate(levels) if levels else np.empty(0, bool), [len(x) for x in levels], slots


def find_slots(bits: np.ndarray, level_bits: list[int], digests: list[bytes]) -> np.ndarray:
    """The slot each digest would have, -1 where it rests in no level."""
    words, left = _words(digests), np.arange(len(digests))
    out, first, rank = np.full(len(digests), -1, np.int64), 0, np.concatenate([[0], np.cumsum(bits)])
    for level, size in enumerate(level_bits):
        if not len(left):
            break
        at = first + _places(words[left], level, size)
        hit = bits[at]
        out[left[hit]] = rank[at[hit]]
        left = left[~hit]
        first += size
    return out


def _shard_of(digest: str, shards: int) -> Column:
    return F.pmod(F.xxhash64(digest), F.lit(shards))


def build_index(history: DataFrame, shards: int) -> DataFrame:
    """The index of history, rows (digest binary of 32 bytes, distinct; locator, n long): one row a shard."""

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        keys = [bytes(x) for x in pdf["digest"]]
        bits, level_bits, slots = build_shard(keys)
        by_slot = np.empty(len(keys), np.int64)
        by_slot[slots] = np.arange(len(keys))
        held = {k: [pdf[c].to_numpy()[by_slot].tolist()] for k, c in (("locators", "locator"), ("counts", "n"))}
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "n": [len(keys)], "bits": [np.packbits(bits).tobytes()], "level_bits": [level_bits], "digests": [b"".join(keys[i] for i in by_slot)]} | held)

    return history.select("digest", "locator", "n").withColumn("shard", _shard_of("digest", shards)).groupBy("shard").applyInPandas(build, INDEX)


def lookup(index: DataFrame, digests: DataFrame, shards: int) -> DataFrame:
    """(digest, locator, old_n) of those of the distinct `digests` that are members, every one compared in full."""

    def probe(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out: list[tuple[bytes, int, int]] = []
        if len(left) and len(right):
            row = left.iloc[0]
            level_bits = [int(x) for x in row["level_bits"]]
            bits = np.unpackbits(np.frombuffer(row["bits"], np.uint8), count=sum(level_bits)).astype(bool)
            keys, held = [bytes(x) for x in right["digest"]], row["digests"]
            for key, slot in zip(keys, find_slots(bits, level_bits, keys).tolist(), strict=True):
                if slot >= 0 and held[32 * slot : 32 * slot + 32] == key:
                    out.append((key, int(row["locators"][slot]), int(row["counts"][slot])))
        return pd.DataFrame(out, columns=["digest", "locator", "old_n"])

    asked = digests.select("digest").withColumn("shard", _shard_of("digest", shards))
    return index.groupBy("shard").cogroup(asked.groupBy("shard")).applyInPandas(probe, "digest binary, locator long, old_n long")


def decide(docs: DataFrame, is_history: Column, text: str = "text", doc_id: str = "doc_id") -> tuple[DataFrame, DataFrame, int]:
    """(rows: doc_id, digest, old; what became of each digest on each side: digest, old, keep_id, size; the
    number of rows)."""
    rows = written(docs.select(F.col(doc_id).cast("long").alias("doc_id"), text_digest(text).alias("digest"), is_history.alias("old")), "digests")
    history = written(rows.where("old").groupBy("digest").agg(F.max("doc_id").alias("locator"), F.count("*").alias("n")), "history")
    fresh = written(rows.where("NOT old").groupBy("digest").agg(F.max("doc_id").alias("new_id"), F.count("*").alias("new_n")), "fresh")
    shards = max(1, -(-max(history.count(), fresh.count()) // SHARD_SLOTS))
    index = written(build_index(history, shards), "index")
    members = written(lookup(index, fresh, shards), "members")
    # a repeat of history takes the locator that its slot holds; of a text that isn't in it the largest id stays
    none = F.lit(0).cast("long")
    new = fresh.join(members, "digest", "left").select("digest", F.lit(False).alias("old"), F.coalesce("locator", "new_id").alias("keep_id"), (F.col("new_n") + F.coalesce("old_n", none)).alias("size"))
    met = fresh.join(members.select("digest"), "digest").select("digest", "new_n")
    old = history.join(met, "digest", "left").select("digest", F.lit(True).alias("old"), F.col("locator").alias("keep_id"), (F.col("n") + F.coalesce("new_n", none)).alias("size"))
    return rows, written(new.unionByName(old), "won"), rows.count()


def exact_dedup(docs: DataFrame, is_history: Column, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Finds the exact copies among docs, of which those rows where is_history holds are a corpus that
    came before the rest; every id of history must be above all others' for the row with the largest id
    to win everywhere. Returns (doc_id, keep_id, group_size, kept, text_sha256), one row for each row."""
    rows, won, total = decide(docs, is_history, text, doc_id)
    met = with_groups(rows, won, ["digest", "old"], "size", total)
    return met.select("doc_id", "keep_id", F.col("size").alias("group_size"), F.coalesce(F.col("doc_id") == F.col("keep_id"), F.lit(False)).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def upper_half(docs: DataFrame) -> Column:
    """Whether a row's id is in the upper half of the range of ids; rows without one aren't."""
    lo, hi = docs.agg(F.min("doc_id"), F.max("doc_id")).first()
    return F.coalesce(F.col("doc_id") >= F.lit(0 if lo is None else (lo + hi + 1) // 2).cast("long"), F.lit(False))


def op10(docs: DataFrame) -> DataFrame:
    """exact_dedup with the upper half of the range of ids as history."""
    return exact_dedup(docs, upper_half(docs))


def deduplicated(docs: DataFrame) -> DataFrame:
    """docs with one row of each text: the one that op10 keeps, or one of those where rows repeat its id; of a
    text of which no row has an id any one. The columns stay."""
    rows, won, total = decide(docs, upper_half(docs))
    several = won.where("size > 1").groupBy("digest").agg(F.max("keep_id").alias("keep_id"), F.max("size").alias("size"))
    several = written(several.select("digest", "keep_id", F.lit(True).alias("keeps"), "size"), "several")
    kept = with_groups(rows, several, ["digest"], "size", total).where(F.col("doc_id").eqNullSafe(F.col("keep_id")))
    twins = kept.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1")
    return keep_chosen(docs, several, twins, total)


#: DuckDB SQL of op10.
SQL = """
WITH d AS (SELECT doc_id, sha256(coalesce(text, '')) AS h FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, h AS text_sha256
FROM d WINDOW w AS (PARTITION BY h)
"""

