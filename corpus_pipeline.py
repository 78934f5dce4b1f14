"""A corpus pipeline of five stages.  Each reads the Parquet that the stage before has written.

Defined results: null, empty and blank texts fail the quality rules; very long texts pass every stage whole; of rows that
are equal in id and text one stays after the near-duplicate stage, ties go to the smallest id; a row without an id is
kept or dropped by its text like any other; an empty table stays empty; further columns are kept, and those of the mix
and of the shards that clash with new ones are replaced by the last stage alone.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from elastispark.llm import decontaminate, mixing, near_copies, quality_rules, sharding
from elastispark.llm.common import load, scratch_dir


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_copies.keep_one(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, load(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def shards(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.assign(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mix", mix), ("shards", shards)]
#: The near-duplicate stage needs shingle sets of 64-bit hashes and graph components, which DuckDB SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, base = load(spark, sf_dir, "documents"), f"{scratch_dir(spark)}/elastispark/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}-{name}")
        docs = spark.read.parquet(f"{base}/{k}-{name}")
    return docs
