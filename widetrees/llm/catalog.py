"""Queries of this subpackage: one per operator over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from widetrees import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from widetrees.llm import bpe, decontaminate, langid, licenses, lm, pii, quality_fm, quality_rules, simhash, toxicity
from widetrees.llm.common import read_table

TOKENIZER = "word_bpe_49k.json"


def op1_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_fm.quality_scores(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op2_language_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.languages(read_table(spark, sf_dir, "documents"))


def op3_toxicity_channel(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op4_simhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicate_components(read_table(spark, sf_dir, "documents"))


def op5_pii_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return pii.personal_data(docs, pii.train(docs))


def op6_license_diagonals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.license_scan(read_table(spark, sf_dir, "documents"))


def op7_bpe_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.token_digests(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER))


def op8_interpolated_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.lm_scores(read_table(spark, sf_dir, "documents"))


def op9_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.overlapping_pairs(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def op10_decision_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_quality_fm, op2_language_spans, op3_toxicity_channel, op4_simhash_neardup, op5_pii_spans, op6_license_diagonals, op7_bpe_roundtrip, op8_interpolated_lm, op9_spaced_seeds, op10_decision_list)}


def oracle_sql() -> dict[str, str]:
    return {}
