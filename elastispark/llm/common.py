"""Shared plumbing: table loading, row identity and tables in the shared scratch folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Words are maximal runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"

_LOCAL_SCRATCH: dict[str, str] = {}


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; a temporary one only in local mode, where it is unset."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL_SCRATCH:
        _LOCAL_SCRATCH[app] = "file://" + tempfile.mkdtemp(prefix="elastispark-")
    return _LOCAL_SCRATCH[app]


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/elastispark/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def row_uid(*names: str) -> Column:
    """Content identity of a row, 128 bits.  Nulls and empty strings differ, repeated rows share it."""
    parts = [F.concat(F.when(F.col(n).isNull(), "n").otherwise("v"), F.coalesce(F.col(n).cast("string"), F.lit(""))) for n in names]
    return F.unhex(F.md5(F.concat_ws(":", *parts)))


#: Ids of rows are broadcast up to this number (about 80 bytes each in memory).
FEW = 500_000


def few(ids: DataFrame) -> DataFrame:
    """``ids`` marked for a broadcast if a count shows that they are few, else for a hashed join, which sorts nothing."""
    return F.broadcast(ids) if ids.limit(FEW + 1).count() <= FEW else ids.hint("shuffle_hash")


def without(docs: DataFrame, bad: DataFrame) -> DataFrame:
    """``docs`` without the rows whose identity (id and text) is in the written table ``bad`` (uid)."""
    uid = "__uid"
    return docs.withColumn(uid, row_uid("doc_id", "text")).join(few(bad.select(F.col("uid").alias(uid))), uid, "left_anti").drop(uid)


def numbered(docs: DataFrame, repeated: DataFrame, uid: str, nth: str) -> DataFrame:
    """``docs`` (with its identity in ``uid``) with a number in ``nth``: only rows whose identity is in the written
    table ``repeated`` are sorted for it, all others are the first of their kind."""
    if repeated.isEmpty():
        return docs.withColumn(nth, F.lit(1))
    marked = few(repeated.select(F.col("uid").alias(uid)))
    again = docs.join(marked, uid, "left_semi").withColumn(nth, F.row_number().over(Window.partitionBy(uid).orderBy(F.lit(0))))
    return docs.join(marked, uid, "left_anti").withColumn(nth, F.lit(1)).unionByName(again)


def keep(docs: DataFrame, rows: DataFrame, kept: DataFrame) -> DataFrame:
    """One row of ``docs`` for each identity in ``kept`` (distinct); ``rows`` has the identity of each row of ``docs``."""
    uid, nth = "__uid", "__nth"
    times = materialise(rows.groupBy("uid").count().join(kept.withColumn("kept", F.lit(True)), "uid", "left").where("kept IS NULL OR count > 1"), "times")
    out = without(docs, times.where("kept IS NULL").select("uid")).withColumn(uid, row_uid("doc_id", "text"))
    return numbered(out, times.where("kept").select("uid"), uid, nth).where(F.col(nth) == 1).drop(uid, nth)
