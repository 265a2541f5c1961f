"""Queries of this subpackage: each applies one operator to its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from blockbudget import _tokenizer_assets

    from .bpe import round_trip_digests

    return round_trip_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op2_lattice_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    from blockbudget import _tokenizer_assets

    from .lattice_lm import score_documents

    return score_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op3_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import score_quality

    return score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_spread import drop_boilerplate

    return drop_boilerplate(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", "text")


def op6_lattice_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lattice_hash import near_vectors

    return near_vectors(table(spark, sf_dir, "embeddings"))


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from blockbudget import _tokenizer_assets

    from .packing import pack

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import score_toxicity

    return score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .extraction import extract_text

    return extract_text(table(spark, sf_dir, "pages"))


def op10_weighted_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .weighted_sampling import fingerprints

    return fingerprints(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_bpe_round_trip": op1_bpe_round_trip,
    "op2_lattice_scores": op2_lattice_scores,
    "op3_shingle_join": op3_shingle_join,
    "op4_quality": op4_quality,
    "op5_line_spread": op5_line_spread,
    "op6_lattice_neighbours": op6_lattice_neighbours,
    "op7_best_fit_packing": op7_best_fit_packing,
    "op8_toxicity": op8_toxicity,
    "op9_main_text": op9_main_text,
    "op10_weighted_sampling": op10_weighted_sampling,
}
