"""Queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontaminate, jaccard, lines, mixing, packing, pii, quality, secrets, tokens
from .common import table

#: The vocabulary of op8 and op9; the operators take any path.
VOCABULARY = "byte_bpe_50k.json"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from spanvalue import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.report(table(spark, sf_dir, "documents"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_verdicts(table(spark, sf_dir, "documents"))


def op4_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.similar_components(table(spark, sf_dir, "documents"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(table(spark, sf_dir, "documents")).drop("redacted")


def op6_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan(table(spark, sf_dir, "documents")).drop("redacted")


def op7_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digests(chat.windows(chat.with_probe(table(spark, sf_dir, "conversations"))))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.token_counts(table(spark, sf_dir, "documents"), vocabulary_path())


def op9_packed_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.round_trip(table(spark, sf_dir, "documents"), vocabulary_path())


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.report(table(spark, sf_dir, "documents"), mixing.DEFAULT)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_decontamination": op1_decontamination,
    "op2_line_dedup": op2_line_dedup,
    "op3_quality_rules": op3_quality_rules,
    "op4_ngram_jaccard_join": op4_ngram_jaccard_join,
    "op5_secret_scan": op5_secret_scan,
    "op6_personal_data": op6_personal_data,
    "op7_chat_formatting": op7_chat_formatting,
    "op8_token_counts": op8_token_counts,
    "op9_packed_ids": op9_packed_ids,
    "op10_source_mixing": op10_source_mixing,
}
ORACLES: dict[str, str] = {
    "op1_decontamination": decontaminate.ORACLE,
    "op2_line_dedup": lines.ORACLE,
    "op10_source_mixing": mixing.ORACLE,
}
