"""The thin queries opN_<name>: each operator with production parameters over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, fingerprints, jaccard_join, language_id, line_dedup, oracles, packing, private_data, quality, substring_dedup, url_rules
from .common import table


def public_tokenizer(name: str) -> str:
    from evenkeel import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from evenkeel import _tokenizer_assets

    return bpe.round_trip_digests(table(spark, sf_dir, "documents"), public_tokenizer("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op3_private_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return private_data.private_spans(table(spark, sf_dir, "documents"))


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_fingerprints(table(spark, sf_dir, "documents"))


def op5_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judged(table(spark, sf_dir, "pages")).drop("component")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_digests(table(spark, sf_dir, "documents")).drop("keep_bitmap")


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.dedup_substrings(table(spark, sf_dir, "documents"), with_text=False)


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judged(table(spark, sf_dir, "documents"), public_tokenizer("piece_bpe_32k.model"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), public_tokenizer("word_bpe_49k.json"), with_ids=False)


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join_rows(table(spark, sf_dir, "documents"), n=3, percent=90)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_language_id, op2_byte_bpe, op3_private_data, op4_fingerprints, op5_url_rules, op6_line_dedup, op7_substring_dedup, op8_quality_rules, op9_best_fit_packing, op10_jaccard_join)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return dict(oracles.SQL)
