"""What several operators of this package share: written tables in the cluster's shared folder,
the word count of a text, connected components."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

_TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)

#: A word is a run of anything but these ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; where a session on one machine (tests) has none, one of our
    own. On a cluster a session must name one that its executors share."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="trisift-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def written(df: DataFrame, what: str) -> DataFrame:
    """Cuts the lineage of df: writes it once as Parquet in the shared folder and reads it back, so
    that a lost executor costs no recomputation of what came before and later uses see the same rows."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._written_at = path
    return back


def discard(table: DataFrame) -> None:
    """Deletes a written table that nothing reads any more."""
    spark = table.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(table._written_at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


#: Bytes of a table of decisions up to which it is broadcast.
BROADCAST_BYTES = 32 << 20
#: A group is hot if it has over this share of all rows (one in so many) and over LEAST_HOT of them, so
#: that there are fewer hot groups than HOT_SHARE, which bounds a broadcast of one row for each.
HOT_SHARE, LEAST_HOT = 100_000, 1_000


def is_small(table: DataFrame, bytes_each: int) -> bool:
    """Whether a written table of rows of so many bytes may be broadcast."""
    return table.count() * bytes_each <= BROADCAST_BYTES


def hot_rows(total: int) -> int:
    return max(LEAST_HOT, total // HOT_SHARE)


def with_groups(rows: DataFrame, groups: DataFrame, key: list[str], size: str, total: int) -> DataFrame:
    """rows joined to the one row that groups has for their key (not null) and number of rows (size). Rows of
    hot groups meet theirs in a broadcast of fewer than HOT_SHARE rows, so that no task gets all rows of one
    group; the others are shuffled. total: the number of rows, or a bound for it."""
    most = hot_rows(total)
    hot, cold = groups.where(F.col(size) > most), groups.where(F.col(size) <= most)
    there = rows.join(F.broadcast(hot), key)
    rest = rows.join(F.broadcast(hot.select(*key)), key, "left_anti").join(cold, key)
    return there.unionByName(rest)


def attach(rows: DataFrame, table: DataFrame, key: list[str], total: int, size: str = "n", bytes_each: int = 160) -> DataFrame:
    """rows joined to the one row of a written table for their key (not null): by a broadcast if the table is
    small, else as with_groups does (by its column `size`, where it has one) or by a shuffled join."""
    if is_small(table, bytes_each):
        return rows.join(F.broadcast(table), key)
    return with_groups(rows, table, key, size, total) if size in table.columns else rows.join(table, key)


def text_digest(text: str = "text") -> Column:
    """SHA-256 of a text, null counting as empty."""
    return F.unhex(F.sha2(F.coalesce(F.col(text), F.lit("")).cast("binary"), 256))


def keep_chosen(docs: DataFrame, decided: DataFrame, twins: DataFrame, total: int) -> DataFrame:
    """docs without the rows that lose: of the rows with a text of `decided` (digest, keep_id, keeps, size;
    one row a digest) those stay, if keeps, whose doc_id is keep_id; of a digest of `twins` (digest) one of
    these. Rows of other texts stay. The columns stay as they are.

    Rows are told by their texts, not by their ids, so rows that share an id are judged each by itself.
    Decisions are broadcast if they are small, else the documents are shuffled to them but for those of hot
    groups."""
    small = is_small(decided, 64)
    decided = decided.select(F.col("digest").alias("__digest"), F.struct("keep_id", "keeps").alias("__won"), F.col("size").alias("__size"))
    rows = docs.withColumn("__digest", text_digest())
    if small:
        joined = rows.join(F.broadcast(decided), "__digest", "left")
    else:
        most = hot_rows(total)
        hot = F.broadcast(decided.where(F.col("__size") > most))
        joined = rows.join(hot, "__digest").unionByName(rows.join(hot.select("__digest"), "__digest", "left_anti").join(decided.where(F.col("__size") <= most), "__digest", "left"))
    stay = joined.where(F.col("__won").isNull() | (F.col("__won.keeps") & F.col("doc_id").eqNullSafe(F.col("__won.keep_id"))))
    again = written(twins.select(F.col("digest").alias("__digest")), "twins")
    if again.isEmpty():
        return stay.select(docs.columns)
    again = F.broadcast(again) if is_small(again, 40) else again
    one = stay.join(again, "__digest", "left_semi").dropDuplicates(["__digest"])
    return stay.join(again, "__digest", "left_anti").unionByName(one).select(docs.columns)


def n_words(text: Column) -> Column:
    """Number of words in a text, null for a null text."""
    return F.regexp_count(text, F.lit(WORD)).cast("long")


def give_back() -> None:
    """Returns what Arrow's and the C library's allocators keep for later to the system: executors share
    their memory between the JVM and several Python workers."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def arrow_map(df: DataFrame, f: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema: str | StructType) -> DataFrame:
    """Applies f to every Arrow batch of df."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield from f(batch)
            give_back()

    return df.mapInArrow(run, schema)


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected graph given as rows (a long, b long).

    Alternates the two star operations (every vertex links its larger, then its smaller, neighbours to
    the least one it knows) until nothing changes; every round is two aggregations and two joins over
    the edges, and is written, so no neighbourhood is ever gathered in a task; hubs meet their least
    neighbour in a broadcast (see with_groups). A round's table is deleted after the next one. Returns
    (id, comp), comp being the least id of the component, for each vertex that has an edge to another one.
    """
    e = edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi <> lo").distinct()
    e = written(e, "edges")
    before = (e.count(), None)
    for _ in range(max_rounds):
        # large star: each vertex hands the least of its neighbourhood to its larger neighbours
        both = e.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(e.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("degree"))
        large = with_groups(both.where("v > u"), least, ["u"], "degree", 2 * before[0]).select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()
        large = written(large, "large")
        # small star: the same among smaller neighbours, and the vertex itself joins the least
        down = large.groupBy("hi").agg(F.min("lo").alias("m"), F.count("*").alias("degree"))
        small = with_groups(large, down, ["hi"], "degree", 2 * before[0]).select(F.col("lo").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").unionByName(down.select("hi", F.col("m").alias("lo"))).distinct()
        new = written(small, "edges")
        now = tuple(new.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())
        discard(e)
        discard(large)
        e = new
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return e.select(F.col("hi").alias("id"), F.col("lo").alias("comp"))
