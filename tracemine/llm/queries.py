"""The registered queries of the training-data operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tracemine.llm import oracles
from tracemine.llm.common import table


def vocabulary(name: str) -> str:
    from tracemine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def surrogate_key(spark: SparkSession) -> bytes:
    """The secret of the surrogates: the session's ``spark.tracemine.surrogate.key``, or a public one for the given tables."""
    return spark.conf.get("spark.tracemine.surrogate.key", "public key of the synthetic tables").encode()


def op1_forest_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.ann_forest import near_duplicates

    return near_duplicates(table(spark, sf_dir, "embeddings", "vec_id", "embedding"))


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.token_count import count_documents

    return count_documents(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary("byte_bpe_50k.json"))


def op3_pu_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.pu_quality import score_documents

    return score_documents(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "quality"))


def op4_preference_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.preference_format import format_branches

    return format_branches(table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.quality_rules import apply_rules

    return apply_rules(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.pii import anonymise

    return anonymise(table(spark, sf_dir, "documents", "doc_id", "text"), surrogate_key(spark))


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.ngram_join import join_documents

    return join_documents(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.bpe_codec import round_trip

    return round_trip(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary("byte_bpe_50k.json"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents", "doc_id", "text"), vocabulary("word_bpe_49k.json"))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tracemine.llm.substring_dedup import removed_words

    return removed_words(table(spark, sf_dir, "documents", "doc_id", "text"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_forest_dedup": op1_forest_dedup,
    "op2_token_counts": op2_token_counts,
    "op3_pu_quality": op3_pu_quality,
    "op4_preference_format": op4_preference_format,
    "op5_quality_rules": op5_quality_rules,
    "op6_pii_surrogates": op6_pii_surrogates,
    "op7_ngram_join": op7_ngram_join,
    "op8_bpe_codec": op8_bpe_codec,
    "op9_best_fit_packing": op9_best_fit_packing,
    "op10_substring_dedup": op10_substring_dedup,
}

ORACLE_SQL: dict[str, str] = {
    "op4_preference_format": oracles.preference_format(),
    "op5_quality_rules": oracles.quality_rules(),
    "op7_ngram_join": oracles.ngram_join(),
    "op10_substring_dedup": oracles.substring_dedup(),
}
