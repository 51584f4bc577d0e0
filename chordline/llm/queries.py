"""The registered query of each operator: contract columns, whole tables, production parameters."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from . import best_fit_packing, bpe_stream, chat_format, embedding_dedup, language_id, license_scan, lm_score, ngram_join, quality_mil, spot_signatures
from ._common import bounded_batches, table


def op9_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.jaccard_components(table(spark, sf_dir, "documents", "doc_id", "text"))


def vocabulary(name: str) -> str:
    """Place of a public vocabulary file; the same on every machine."""
    from chordline import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan_licenses(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_bpe_round_trip(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return bpe_stream.round_trip_digests(table(spark, sf_dir, "documents", "doc_id", "text"), path or vocabulary("word_bpe_49k.json"))


def op1_quality_mil(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_mil.score_quality(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "quality"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.predict_languages(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op2_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))


def op5_spot_signatures(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spot_signatures.fingerprint_edits(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_lm_score(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return lm_score.score_texts(table(spark, sf_dir, "documents", "doc_id", "text"), path or vocabulary("byte_bpe_50k.tiktoken"))


def op7_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.format_chat(table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"))


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_fit_packing.pack(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


def _in_small_batches(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    @wraps(f)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        bounded_batches(spark)
        return f(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {
        "op1_quality_mil": op1_quality_mil,
        "op2_embedding_dedup": op2_embedding_dedup,
        "op3_license_scan": op3_license_scan,
        "op4_language_id": op4_language_id,
        "op5_spot_signatures": op5_spot_signatures,
        "op6_bpe_round_trip": op6_bpe_round_trip,
        "op7_chat_format": op7_chat_format,
        "op8_lm_score": op8_lm_score,
        "op9_ngram_jaccard": op9_ngram_jaccard,
        "op10_best_fit_packing": op10_best_fit_packing,
    }
    return {name: _in_small_batches(f) for name, f in found.items()}


def oracle_sql() -> dict[str, str]:
    return {"op3_license_scan": license_scan.oracle()}
