"""Registered queries of the training-data operators; each takes (spark, sf_dir)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, license_scan, near_dup, packing, pii, ppm, quality_model, quality_rules, token_store, url_filter


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.find(_table(spark, sf_dir, "documents"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(_table(spark, sf_dir, "pages"))


def op3_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_model.score(docs, quality_model.train(docs, quality_model.grades(_table(spark, sf_dir, "labels"))))


def op4_ppm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm.score(_table(spark, sf_dir, "documents"))


def op5_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.read(token_store.write(_table(spark, sf_dir, "documents")))


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(_table(spark, sf_dir, "documents"))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.find(_table(spark, sf_dir, "documents"))


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(_table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {"op1_near_dup": op1_near_dup, "op2_url_filter": op2_url_filter, "op3_quality_model": op3_quality_model, "op4_ppm_score": op4_ppm_score, "op5_token_store": op5_token_store, "op6_pii": op6_pii, "op7_license_scan": op7_license_scan, "op8_decontaminate": op8_decontaminate, "op9_packing": op9_packing, "op10_quality_rules": op10_quality_rules}


def oracle_sql() -> dict[str, str]:
    return {"op1_near_dup": near_dup.ORACLE, "op2_url_filter": url_filter.ORACLE, "op10_quality_rules": quality_rules.ORACLE}
