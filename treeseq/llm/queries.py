"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bin_pack, chat_format, common, decontaminate, language_id, license_scan, media_match, secret_scan, shingle_join, suffix_dedup, token_count


def vocabulary(name: str) -> str:
    """Place of a public tokenizer's file; the operators take it as a parameter."""
    from treeseq import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_matches(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


def op2_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.contract(common.table(spark, sf_dir, "documents"))


def op3_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.find_secrets(common.table(spark, sf_dir, "documents"))


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(common.table(spark, sf_dir, "documents"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.contract(common.table(spark, sf_dir, "documents"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bin_pack.pack(common.table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op7_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_join.join(common.table(spark, sf_dir, "documents"))


def op8_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no pictures; a vector of 64 is read as a grey raster of 8 x 8 and enlarged."""
    images = common.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("image_id"), F.col("embedding").alias("pixels"))
    return media_match.match(images, 8).withColumnRenamed("image_id", "vec_id")


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_tokens(common.table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op10_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.digest(chat_format.with_probe(common.table(spark, sf_dir, "conversations")))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_benchmark_decontamination, op2_license_scans, op3_secret_scans, op4_suffix_array_dedup, op5_language_id, op6_best_fit_packing, op7_ngram_jaccard_join, op8_media_columns, op9_token_counts, op10_chat_formatting)}

ORACLES: dict[str, str] = {"op10_chat_formatting": chat_format.ORACLE}
