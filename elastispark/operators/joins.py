"""Joins over time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, tolerance_seconds: int | None = None) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before its time: a union and one window, no range join."""
    columns = left.columns
    a = left.select(*columns, F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"), F.lit(None).cast("timestamp").alias("__t"), F.lit(1).alias("__side"))
    blank = [F.lit(None).cast(kind).alias(c) for c, kind in left.dtypes if c not in (key, time)]
    b = right.select(key, time, *blank, F.col(value).alias("__v"), F.col(time).alias("__t"), F.lit(0).alias("__side"))
    w = Window.partitionBy(key).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = a.unionByName(b).withColumn("__last", F.last("__v", ignorenulls=True).over(w)).withColumn("__at", F.last("__t", ignorenulls=True).over(w))
    out = both.where("__side = 1")
    if tolerance_seconds is not None:
        near = F.unix_seconds(time) - F.unix_seconds("__at") <= tolerance_seconds
        out = out.withColumn("__last", F.when(near, F.col("__last")))
    return out.select(*columns, F.col("__last").alias(value))


def interval_join(left: DataFrame, periods: DataFrame, key: str, time: str, start: str, end: str, bucket_seconds: int = 86_400) -> DataFrame:
    """``left`` with every period of its key that holds its time (end exclusive, null for open).

    Periods are cut into buckets of time, so key and bucket are an equal-join key at any size; an open period ends
    with the last time in ``left``.  Periods should span few buckets each: choose ``bucket_seconds`` near their usual length.
    """
    at = lambda c: F.floor(F.unix_seconds(c) / bucket_seconds)
    last = left.agg(F.max(time).alias("__last"))
    until = F.least(F.coalesce(F.col(end), F.col("__last")), F.col("__last"))
    cut = periods.join(F.broadcast(last)).where(F.col(start) <= until)  # one row
    cut = cut.withColumn("__bucket", F.explode(F.sequence(at(F.col(start)), at(until)))).drop("__last")
    joined = left.withColumn("__bucket", at(F.col(time))).join(cut, [key, "__bucket"])
    return joined.where((F.col(time) >= F.col(start)) & (F.col(end).isNull() | (F.col(time) < F.col(end)))).drop("__bucket")
