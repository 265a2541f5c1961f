"""Awkward rows that every operator must take, and plain models of the operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, predicted int, key long, bucket int, h long"


def docs(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Documents with extra columns whose names operators use themselves."""
    full = [(i, t, "en", s, len(t or ""), 0.5, 1, 7, 3, 9) for i, t, s in rows]
    return spark.createDataFrame(full, DOCS)


def awkward(spark: SparkSession) -> DataFrame:
    long = " ".join(f"word{i % 997}x{i % 13}" for i in range(40_000))
    rows = [(1, None, "a"), (2, "", "a"), (3, "  \n\t ", None), (4, "same text here for all of us today", "a"), (5, "same text here for all of us today", "b"), (5, "same text here for all of us today", "b"), (None, "no number at all in this one", "c"), (7, long, "c"), (8, "Ünï çødé ŝtring Σ日本 \U0001f600 | & <b>", "d"), (9, "x", "d")]
    return docs(spark, rows)


def empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], DOCS)


def labels(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(4, 1, 0), (7, 0, 1), (8, 1, 0), (9, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
