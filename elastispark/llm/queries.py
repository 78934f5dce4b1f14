"""The queries of this subpackage, one for each operator and one for the pipeline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, importance, mixing, pii, quality_rules, secrets, sharding, simhash, suffixes, toxicity
from .common import load
from .oracles import ORACLES as SQL


def op1_simhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.components(load(spark, sf_dir, "documents"))


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan_all(load(spark, sf_dir, "documents"))


def op3_rendezvous_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assignment(load(spark, sf_dir, "documents"))


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.matches(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark")).drop("uid")


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(load(spark, sf_dir, "documents"))


def op6_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return importance.resample(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.assess(load(spark, sf_dir, "documents"))


def op8_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(load(spark, sf_dir, "documents"))


def op9_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.remove_repeats(load(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


#: SQL versions, where SQL can express them.
ORACLES: dict[str, str] = SQL

QUERIES = {f.__name__: f for f in (op1_simhash_near_duplicates, op2_secret_scan, op3_rendezvous_shards, op4_benchmark_decontamination, op5_personal_data, op6_importance_resampling, op7_quality_rules, op8_source_mix, op9_repeated_strings, op10_toxicity)}
