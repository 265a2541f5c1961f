"""Corpus preparation in five stages; each takes all that the one before kept, from a Parquet table.

Toxic documents go, then documents of low quality; boilerplate lines go; of near duplicates one
stays; what is left is packed into sequences.
"""

from __future__ import annotations

from blockbudget import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockbudget.llm.common import settle, table
from blockbudget.llm.jaccard import keep_one
from blockbudget.llm.line_spread import LONG_SITES, SHORT_SITES, drop_boilerplate
from blockbudget.llm.packing import pack
from blockbudget.llm.quality import keep_good
from blockbudget.llm.toxicity import drop_toxic


def _toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def _quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_good(docs, table(spark, sf_dir, "labels"))


def _lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    cleaned = drop_boilerplate(docs, SHORT_SITES, LONG_SITES)
    if "n_chars" in docs.columns:
        cleaned = cleaned.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return cleaned.select(*docs.columns)


def _near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return keep_one(docs)


def _packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("toxicity", _toxicity),
    ("quality", _quality),
    ("line_dedup", _lines),
    ("ngram_jaccard_join", _near_duplicates),
    ("best_fit_packing", _packing),
]

#: Learned scores and sequential packing are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
