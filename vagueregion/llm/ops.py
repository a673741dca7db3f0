"""The thin queries opN_<name>: each applies one operator, with production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from vagueregion import _tokenizer_assets

from . import bottom_k, chunk_codec, interpolation, language, line_spread, near, packing, quality, token_count, token_file

WORD_VOCABULARY = _tokenizer_assets.path("word_bpe_49k.json")
BYTE_VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.json")


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interpolation.score_all(_documents(spark, sf_dir))


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_tokens(_documents(spark, sf_dir), WORD_VOCABULARY)


def op3_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_file.read(spark, token_file.write(_documents(spark, sf_dir), WORD_VOCABULARY))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_documents(spark, sf_dir), WORD_VOCABULARY)


def op5_near_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near.join(_documents(spark, sf_dir))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(_documents(spark, sf_dir))


def op7_chunk_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chunk_codec.encode_decode(_documents(spark, sf_dir), BYTE_VOCABULARY)


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(_documents(spark, sf_dir))


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bottom_k.fingerprint_edits(_documents(spark, sf_dir))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_spread.clean(_documents(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_lm_scoring, op2_token_counts, op3_token_file, op4_packing, op5_near_join, op6_language_id, op7_chunk_codec, op8_quality_rules, op9_fingerprints, op10_line_dedup)}


def oracle_sql() -> dict[str, str]:
    return {"op10_line_dedup": line_spread.SQL}
