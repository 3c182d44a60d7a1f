"""Documents with every kind of odd row: nulls in each column, empty and long texts, ties, repeated rows, and
further columns whose names the operators use inside."""

from pyspark.sql import functions as F

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i % 977}x{i % 13}." if i % 17 == 0 else f"w{i % 977}" for i in range(30_000))
A = "the quick brown fox jumps over the lazy dog and then it runs far away from here. It was late. Nobody saw it go."
B = A.replace("lazy", "sleepy")
NAMES = ("digest", "key", "size", "host", "lines", "h", "g", "later", "range", "target", "weight", "comp", "rid", "n", "bucket", "variant", "place", "own", "low", "letter", "salt", "old", "_id", "taken")

ROWS = [
    (1, None, None, None, None),
    (2, "", "en", "a", 0),
    (3, A, "en", "a", len(A)),
    (3, A, "en", "a", len(A)),
    (4, A, "en", None, None),
    (5, B, None, "b", len(B)),
    (None, "a text without an id has words of its own here", "en", "b", 5),
    (6, LONG, "en", "c", len(LONG)),
    (7, "▁ été \U0001f600\n\ttab  two  spaces ", "fr", "c", 9),
    (8, "1234 5678 !!!", "en", "c", 13),
    (9, " \n \n", "en", "d", 5),
    (10, "ein kurzer Satz auf Deutsch mit acht Wörtern hier", "de", "d", 40),
    (11, "x" * 5000, "de", "d", 5000),
]


def documents(spark):
    d = spark.createDataFrame(ROWS, SCHEMA)
    for k, name in enumerate(NAMES):
        d = d.withColumn(name, F.lit(k))
    return d


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def frame(spark, rows):
    """Documents (id, text, source)."""
    return spark.createDataFrame([(i, t, "en", s, None if t is None else len(t)) for i, t, s in rows], SCHEMA)
