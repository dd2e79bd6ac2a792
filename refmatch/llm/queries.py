"""The operators as queries over the given tables: (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from collections.abc import Callable

from refmatch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import decontam, langid, mixing, neardup, oracles, quality, search, secrets, substring, tokens, warczip
from .shared import table


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(table(spark, sf_dir, "documents"))


def op2_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.digest(table(spark, sf_dir, "documents"))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.digest(table(spark, sf_dir, "documents"))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.digest(table(spark, sf_dir, "documents"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.digest(table(spark, sf_dir, "documents"))


def op8_warc_packages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warczip.digest(table(spark, sf_dir, "pages"))


def op9_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.digest(table(spark, sf_dir, "documents"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.digest(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_secret_scan, op2_minhash_near_dedup, op3_language_id, op4_source_mixing, op5_decontamination, op6_quality_classifier, op7_substring_dedup, op8_warc_packages, op9_topk_search, op10_token_counts)
}

ORACLES: dict[str, str] = {
    "op1_secret_scan": oracles.op1(),
    "op2_minhash_near_dedup": oracles.op2(),
    "op4_source_mixing": oracles.op4(),
    "op5_decontamination": oracles.op5(),
    "op7_substring_dedup": oracles.op7(),
    "op8_warc_packages": oracles.op8(),
    "op9_topk_search": oracles.op9(),
}
