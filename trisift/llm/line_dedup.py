"""Line de-duplication by frequency within a site, with DataFrame functions only.

For each host, the pages that hold a line are counted (a page counts once, however often it repeats the
line) and divided by the host's pages; lines above a ratio of boilerplate go from all pages of that
host. Lines are compared after spaces at their ends are trimmed. Counts are summed before they are
shuffled, keyed by two 64-bit hashes of the line. A host's list of boilerplate lines is bounded by the
mean number of lines on its pages over the ratio; these lists are joined to the pages by a broadcast if
they are few (counted), else by a shuffle in which large hosts are salted.

Defined cases: a null text is a page without lines and stays null; a null host is a host of its own;
blank lines are neither counted nor dropped; a line on fewer than least_pages pages of a host stays,
however few pages the host has; repeated rows count as pages each; further columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

#: Share of a host's pages, and number of them, that hold a line of boilerplate: over the one, at least the other.
RATIO, LEAST_PAGES = 0.1, 3
#: Lines in all lists together up to which these are broadcast (16 bytes a line).
BROADCAST_LINES = 500_000
#: Pages for each salt of a large host.
SALT_PAGES = 50_000


def _hash(line: Column) -> Column:
    return F.struct(F.xxhash64(line).alias("a"), F.xxhash64(F.lit("line"), line).alias("b"))


def _lines(text: Column) -> Column:
    return F.split(text, "\n")


def boilerplate(docs: DataFrame, ratio: float = RATIO, least_pages: int = LEAST_PAGES, host: str = "source", text: str = "text") -> DataFrame:
    """(host, pages, lines array of hashes) for hosts that have boilerplate."""
    d = docs.select(F.col(host).alias("host"), F.col(text).alias("text"))
    totals = d.groupBy("host").agg(F.count("*").alias("pages"))
    own = F.array_distinct(F.transform(F.filter(F.transform(_lines(F.col("text")), lambda x: F.trim(x)), lambda x: x != ""), _hash))
    counts = d.where("text IS NOT NULL").select("host", F.explode(own).alias("line")).groupBy("host", "line").agg(F.count("*").alias("n")).where(F.col("n") >= least_pages)
    hits = counts.alias("c").join(totals.alias("t"), F.col("c.host").eqNullSafe(F.col("t.host"))).where(F.col("n") / F.col("pages") > ratio)
    return hits.groupBy("t.host").agg(F.first("pages").alias("pages"), F.collect_list("line").alias("lines"))


def line_dedup(docs: DataFrame, ratio: float = RATIO, least_pages: int = LEAST_PAGES, host: str = "source", text: str = "text", doc_id: str = "doc_id", broadcast_lines: int = BROADCAST_LINES, salt_pages: int = SALT_PAGES) -> DataFrame:
    """(doc_id, host, text, n_lines, n_dropped): each page without its host's boilerplate lines; the
    lines that stay are as they were."""
    lists = written(boilerplate(docs, ratio, least_pages, host, text), "boilerplate")
    n = lists.agg(F.coalesce(F.sum(F.size("lines")), F.lit(0))).first()[0]
    d = docs.select(F.col(doc_id).alias("doc_id"), F.col(host).alias("host"), F.col(text).alias("text"))
    if n <= broadcast_lines:
        right = F.broadcast(lists.select(F.col("host").alias("h"), "lines"))
        joined = d.join(right, F.col("host").eqNullSafe(F.col("h")), "left")
    else:
        # at most all pages / salt_pages hosts are large, which is what the broadcast holds
        large = F.broadcast(lists.where(F.col("pages") > salt_pages).select(F.col("host").alias("lh"), F.ceil(F.col("pages") / salt_pages).alias("salts")))
        left = d.join(large, F.col("host").eqNullSafe(F.col("lh")), "left").withColumn("salt", F.when(F.col("salts").isNull(), F.lit(0).cast("long")).otherwise(F.pmod(F.xxhash64("doc_id"), F.col("salts"))))
        right = lists.select(F.col("host").alias("h"), "lines", F.explode(F.sequence(F.lit(0).cast("long"), F.when(F.col("pages") > salt_pages, F.ceil(F.col("pages") / salt_pages) - 1).otherwise(F.lit(0).cast("long")))).alias("s"))
        joined = left.join(right, F.col("host").eqNullSafe(F.col("h")) & (F.col("salt") == F.col("s")), "left")
    lines = _lines(F.col("text"))
    kept = F.when(F.col("lines").isNull(), lines).otherwise(F.filter(lines, lambda x: ~F.array_contains(F.col("lines"), _hash(F.trim(x)))))
    out = joined.select("doc_id", "host", "text", lines.alias("all"), kept.alias("kept"))
    n_of = lambda c: F.coalesce(F.size(c).cast("long"), F.lit(0).cast("long"))
    return out.select("doc_id", "host", F.when(F.col("text").isNull(), F.lit(None)).otherwise(F.array_join("kept", "\n")).alias("text"), F.when(F.col("text").isNull(), F.lit(0).cast("long")).otherwise(n_of("all")).alias("n_lines"), F.when(F.col("text").isNull(), F.lit(0).cast("long")).otherwise(n_of("all") - n_of("kept")).alias("n_dropped"))


#: DuckDB SQL of op1.
SQL = f"""
WITH d AS (SELECT *, row_number() OVER () AS page FROM documents),
l AS (SELECT page, source, unnest(string_split(text, chr(10))) AS line FROM d WHERE text IS NOT NULL),
h AS (SELECT source, count(*) AS pages FROM documents GROUP BY source),
b AS (SELECT l.source, trim(line, ' ') AS line FROM l JOIN h ON l.source IS NOT DISTINCT FROM h.source
      WHERE trim(line, ' ') <> '' GROUP BY l.source, trim(line, ' '), pages
      HAVING count(DISTINCT page) >= {LEAST_PAGES} AND count(DISTINCT page)::DOUBLE / pages > {RATIO}),
g AS (SELECT source, list(line) AS lines FROM b GROUP BY source),
k AS (SELECT doc_id, d.source AS host, text, string_split(text, chr(10)) AS al,
             CASE WHEN g.lines IS NULL THEN string_split(text, chr(10))
                  ELSE list_filter(string_split(text, chr(10)), lambda x: NOT list_contains(g.lines, trim(x, ' '))) END AS kept
      FROM documents d LEFT JOIN g ON d.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, host, CASE WHEN text IS NULL THEN NULL ELSE array_to_string(kept, chr(10)) END AS text,
       CASE WHEN text IS NULL THEN 0 ELSE len(al) END::BIGINT AS n_lines,
       CASE WHEN text IS NULL THEN 0 ELSE len(al) - len(kept) END::BIGINT AS n_dropped
FROM k
"""
