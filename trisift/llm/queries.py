"""The queries of this package and, where SQL can express them, their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import exact_dedup, fingerprints, language, line_dedup, merge_dropout, mixing, near_join, quality, span_dedup, style_tree


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_line_dedup": lambda s, d: line_dedup.line_dedup(_docs(s, d)),
        "op2_html_text": lambda s, d: style_tree.extract(s.read.parquet(f"{d}/pages.parquet")),
        "op3_ngram_join": lambda s, d: near_join.near_join(_docs(s, d)),
        "op4_quality": lambda s, d: quality.op4(_docs(s, d), s.read.parquet(f"{d}/labels.parquet")),
        "op5_fingerprints": lambda s, d: fingerprints.fingerprint_documents(_docs(s, d)),
        "op6_sentencepiece": lambda s, d: merge_dropout.encode_documents(_docs(s, d)),
        "op7_language": lambda s, d: language.op7(_docs(s, d)),
        "op8_span_dedup": lambda s, d: span_dedup.span_dedup(_docs(s, d)),
        "op9_mixing": lambda s, d: mixing.op9(_docs(s, d)),
        "op10_exact_dedup": lambda s, d: exact_dedup.op10(_docs(s, d)),
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": line_dedup.SQL, "op9_mixing": mixing.SQL, "op10_exact_dedup": exact_dedup.SQL}
