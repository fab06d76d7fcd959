"""The operators' queries over the given tables, with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from starweave.llm import kneser_ney, licenses, mixing, packing, quality_classifier, quality_rules, quotations, simhash, spotsigs, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.license_scan(_table(spark, sf_dir, "documents"))


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(_table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_rules(_table(spark, sf_dir, "documents"))


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_classifier.quality_scores(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op5_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser_ney.model_scores(_table(spark, sf_dir, "documents"), kneser_ney.Settings(order=3))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_scores(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op8_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spotsigs.fingerprint_and_edit(_table(spark, sf_dir, "documents"))


def op9_quotation_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quotations.reply_ordered(_table(spark, sf_dir, "conversations"))


def op10_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(_table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    named = (op1_license_scan, op2_source_mixing, op3_quality_rules, op4_quality_classifier, op5_lm_scoring, op6_toxicity, op7_packing, op8_document_fingerprints, op9_quotation_linking, op10_simhash_near_dedup)
    return {f.__name__: f for f in named}


def oracle_sql() -> dict[str, str]:
    return {"op2_source_mixing": mixing.ORACLE, "op8_document_fingerprints": spotsigs.oracle(), "op9_quotation_linking": quotations.ORACLE}
