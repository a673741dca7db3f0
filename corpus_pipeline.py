"""The corpus pipeline: from raw documents to packed training sequences.

Every stage takes what the one before it kept, as a table with the columns of
``documents``; the last gives the pieces of the packed sequences.  Each result
is written before the next stage reads it.  A document whose text a stage
empties (all its lines were boilerplate) goes on as an empty document.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from vagueregion.llm import language, line_spread, near, packing, quality
from vagueregion.llm.ops import WORD_VOCABULARY
from vagueregion.session import stored


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language (no letter, null text) go; a null lang is filled in."""
    return language.keep_identified(docs)


def apply_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the plain rules or leave their language's perplexity band go."""
    return quality.keep_good(docs)


def remove_spread_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines shown on many sites go from all documents but the first; n_chars follows."""
    out = line_spread.remove_spread_lines(docs).drop("__n_lines", "__n_removed")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.char_length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group that near-duplicate links connect, the document with the lowest id stays."""
    return near.keep_one(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of 2048 tokens that mirror the mixture of sources."""
    return packing.pack(docs, WORD_VOCABULARY)


STAGES = [
    ("language_id", identify_language),
    ("quality_rules", apply_quality_rules),
    ("line_dedup", remove_spread_lines),
    ("near_copies", keep_one_of_near_copies),
    ("packing", pack_sequences),
]

#: The models and the tokenizer can't be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each stored in the shared folder before the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs, name)
    return docs
