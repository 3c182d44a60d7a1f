"""Mixing sources to target weights.

Every document gets a random key from a hash of its id and text. Within its source, documents are sorted by
that key through equal ranges of the key's first hexadecimal digits (hashed keys fill them evenly, so no
sampling is needed, and a source with a third of all rows spreads over all ranges). Sums by range and
running sums of those tell in which range a source's budget ends, after as many whole epochs as it holds;
only that range is sorted, and running sums within it give the key at which the budget is cut. Whether a
document is taken once more then depends on its key alone: one row for each source goes to the documents,
which aren't shuffled, and no source is ever gathered in a task.

Defined cases: a null text has size 0; sources are weighed in order of code points, null last; documents
of size 0 take 0 words; rows that repeat an id and its text are treated alike: where the budget ends among
them each takes an equal whole number of words; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, attach, n_words, written

#: Weights of the sources in order, repeating.
WEIGHTS = (3, 1, 2)
#: The mix's size and a source's highest target, as shares of the sizes.
TOTAL, MOST = 1.5, 2
#: Documents that one range of keys should hold, about.
RANGE_ROWS = 20_000


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, total: float = TOTAL, most: int = MOST) -> DataFrame:
    """From rows (source, source_size, ..), each source once, adds its weight and its target: by weight, but
    at most `most` times its size, the excess being dealt again by weight among those below their limit.

    The level L at which the targets min(limit, L * weight) meet the total is found by a few aggregations:
    L only rises from one to the next, as ever more sources are held to their limit."""
    ranked = ranked_sources(sizes, weights)
    whole = ranked.agg(F.coalesce(F.sum("source_size"), F.lit(0))).first()[0]
    level = -1.0
    while True:
        held = F.col("source_size") * most <= F.lit(level) * F.col("weight")
        limits, free = ranked.agg(F.coalesce(F.sum(F.when(held, F.col("source_size") * most)), F.lit(0)), F.coalesce(F.sum(F.when(~held, F.col("weight"))), F.lit(0))).first()
        if not free:
            break
        now = (total * whole - limits) / free
        if now <= level:
            break
        level = now
    return ranked.withColumn("target", F.least((F.col("source_size") * most).cast("double"), F.lit(level) * F.col("weight")))


def ranked_sources(sizes: DataFrame, weights: tuple[int, ...]) -> DataFrame:
    """Adds to each source the weight of its place in the order of code points, null last: sources are
    dealt to ranges and sorted there, and a place is that in its range after the counts of the ranges before."""
    last = F.col("source").asc_nulls_last()
    s = written(sizes.repartitionByRange(last).sortWithinPartitions(last).withColumn("_at", F.monotonically_increasing_id()), "sources")
    s = s.withColumn("_range", F.shiftright("_at", 33)).withColumn("_nth", F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)))
    # a row for each range
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = s.groupBy("_range").agg(F.count("*").alias("_n")).select("_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    ws = F.array(*[F.lit(int(w)) for w in weights])
    weight = F.element_at(ws, (F.pmod(F.col("_before") + F.col("_nth"), F.lit(len(weights))) + 1).cast("int")).cast("long")
    return s.join(F.broadcast(ranges), "_range").withColumn("weight", weight).drop("_at", "_range", "_nth", "_before")


def _key(seed: str) -> Column:
    """The random key of a row: 32 hexadecimal digits."""
    return F.md5(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.md5(F.coalesce("text", F.lit("")).cast("binary"))).cast("binary"))


#: The sources' key in joins, where null is a source of its own.
def _source(source: str = "source") -> Column:
    return F.when(F.col(source).isNull(), F.lit("~")).otherwise(F.concat(F.lit("!"), F.col(source)))


def cuts(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, total: float = TOTAL, most: int = MOST, seed: str = "mix", range_rows: int = RANGE_ROWS) -> tuple[DataFrame, DataFrame, int]:
    """(rows: doc_id, source, size, key; for each source what decides its documents' words; number of rows).

    The latter are source, source_size, n, target, epochs, and the place (cut_key, cut_size) at which the last
    epoch ends: rows before it take their words once more, rows at it cut_share words, rows after it none."""
    zero = F.lit(0).cast("long")
    rows = written(docs.select("doc_id", "source", F.coalesce(n_words(F.col("text")), zero).alias("size"), _key(seed).alias("key")), "sizes")
    n = rows.count()
    digits = 0
    while 16**digits * range_rows < n:
        digits += 1
    ranged = rows.withColumn("range", F.substring("key", 1, digits) if digits else F.lit("")).withColumn("_source", _source())
    sums = written(ranged.groupBy("source", "range").agg(F.sum("size").alias("range_size"), F.count("*").alias("n")), "ranges")
    sources = sums.groupBy("source").agg(F.sum("range_size").alias("source_size"), F.sum("n").alias("n"))
    plan = targets(sources, weights, total, most).withColumn("epochs", F.when(F.col("source_size") > 0, F.expr("CAST(floor(target) AS BIGINT) DIV source_size")).otherwise(zero))
    plan = written(plan.withColumn("rest", F.floor("target").cast("long") - F.col("epochs") * F.col("source_size")).withColumn("_source", _source()), "plan")
    # the range in which the budget ends: at most one of each source
    before = F.coalesce(F.sum("range_size").over(Window.partitionBy("_source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), zero)
    ends = sums.withColumn("_source", _source()).select("_source", "range", "range_size", "n", before.alias("before")).join(plan.select("_source", "rest"), "_source").where("rest >= before AND rest < before + range_size").select("_source", "range", "n", (F.col("rest") - F.col("before")).alias("left"))
    inside = attach(ranged, written(ends, "ends"), ["_source", "range"], n).groupBy("_source", "key", "size", "left").agg(F.count("*").alias("copies"))
    run = Window.partitionBy("_source").orderBy("key", "size").rowsBetween(Window.unboundedPreceding, -1)
    within = F.coalesce(F.sum(F.col("size") * F.col("copies")).over(run), zero)
    cut = inside.select("_source", "key", "size", "copies", (F.col("left") - within).alias("left")).where("left >= 0 AND left < size * copies")
    cut = cut.select("_source", F.col("key").alias("cut_key"), F.col("size").alias("cut_size"), F.expr("left DIV copies").alias("cut_share"))
    return rows, written(plan.drop("source", "rest", "weight").join(cut, "_source", "left"), "cuts"), n


def _extra(size: Column, at: Column) -> Column:
    """What a row takes besides whole epochs: `at` at the cut; sizes are needed only among equal keys."""
    key, cut = F.col("key"), F.col("cut_key")
    return F.when(key < cut, size).when(key == cut, F.when(size < F.col("cut_size"), size).when(size == F.col("cut_size"), at).otherwise(0)).otherwise(0)


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, total: float = TOTAL, most: int = MOST, seed: str = "mix") -> DataFrame:
    """(doc_id, size, source, source_size, target, taken) for each row of docs. `taken` counts words, those
    of repeated epochs again; within a source it sums to the whole part of its target, less at most a word
    for each row that repeats the document at which it is cut."""
    rows, plan, n = cuts(docs, weights, total, most, seed)
    joined = attach(rows.withColumn("_source", _source()), plan, ["_source"], n)
    taken = F.col("epochs") * F.col("size") + _extra(F.col("size"), F.col("cut_share"))
    return joined.select("doc_id", "size", "source", "source_size", "target", taken.cast("long").alias("taken"))


def op9(docs: DataFrame) -> DataFrame:
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


def mixed(docs: DataFrame, seed: str = "mix") -> DataFrame:
    """The mix as documents: each is repeated as often as its taken words hold it, to the nearest whole
    time (documents are never cut here; those without words go). The columns stay."""
    _, plan, n = cuts(docs, seed=seed)
    named = plan.select(F.col("_source").alias("__mix_source"), F.struct("epochs", "cut_key", "cut_size", "cut_share").alias("__mix"), F.col("n").alias("__mix_n"))
    joined = attach(docs.withColumn("__mix_source", _source()), written(named, "mix"), ["__mix_source"], n, "__mix_n")
    key, size, cut = _key(seed), F.coalesce(n_words(F.col("text")), F.lit(0).cast("long")), F.col("__mix.cut_key")
    again = F.when(key < cut, 1).when(key == cut, F.when((size < F.col("__mix.cut_size")) | ((size == F.col("__mix.cut_size")) & (F.col("__mix.cut_share") * 2 >= size)), 1).otherwise(0)).otherwise(0)
    times = F.when(F.coalesce(F.col("text").rlike(WORD), F.lit(False)), (F.col("__mix.epochs") + again).cast("int")).otherwise(0)
    return joined.withColumn("__mix_times", times).where("__mix_times > 0").withColumn("__mix_copy", F.explode(F.sequence(F.lit(1), F.col("__mix_times")))).select(docs.columns)


#: DuckDB SQL of op9.
SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5('mix' || coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, ''))) AS k
  FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST)) - 1) % 3 + 1] AS w
  FROM d GROUP BY source),
lim AS (
  SELECT *, row_number() OVER (ORDER BY source_size * 2.0::DOUBLE / w, source NULLS LAST) AS i FROM s),
lev AS (
  SELECT *, (1.5::DOUBLE * sum(source_size) OVER ()::DOUBLE
             - coalesce(sum(source_size * 2) OVER (ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
            / (sum(w) OVER (ORDER BY i ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level
  FROM lim),
l AS (SELECT coalesce(arg_min(level, i) FILTER (level * w < source_size * 2), arg_max(level, i)) AS level FROM lev),
t AS (SELECT source, source_size, least((source_size * 2)::DOUBLE, l.level * w) AS target FROM lev, l),
g AS (SELECT source, k, size, count(*) AS n FROM d GROUP BY ALL),
p AS (
  SELECT *, coalesce(sum(size * n) OVER (PARTITION BY source ORDER BY k, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM g),
e AS (
  SELECT p.*, source_size, target, CASE WHEN source_size > 0 THEN floor(target)::BIGINT // source_size ELSE 0 END AS epochs
  FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, d.size, source_size, target,
       (epochs * d.size + greatest(0, least(d.size * n, floor(target)::BIGINT - epochs * source_size - before)) // n)::BIGINT AS taken
FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source AND d.k = e.k AND d.size = e.size
"""
