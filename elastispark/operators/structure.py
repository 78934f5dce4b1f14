"""Dependency model: reading, checking, closure and change of element trees."""

from __future__ import annotations

import json
import xml.etree.ElementTree as ET
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import CLUSTER, ELEMENT, LEVELS, RANK, VM

COLUMNS = ("service_id", "element_id", "name", "level", "parent_id", "cluster_id")
#: Own tag names, with aliases.
TAGS = {"service": "SERVICE", "topology": "SERVICE_TOPOLOGY", "unit": "SERVICE_UNIT", "cluster": "VIRTUAL_CLUSTER", "vm": "VM", "machine": "VM"}


def _walk(node: dict, service: str, parent: str | None) -> list[tuple]:
    level = TAGS.get(str(node["kind"]).lower(), str(node["kind"]))
    if level not in LEVELS:
        raise ValueError(f"unknown level {node['kind']}")
    rows = [(service, node["id"], node.get("name"), level, parent, node.get("cluster"))]
    for child in node.get("children", []):
        rows += _walk(child, service, node["id"])
    return rows


def _xml_node(x: ET.Element) -> dict:
    return {"kind": x.tag, **x.attrib, "children": [_xml_node(c) for c in x]}


def read_structure(spark: SparkSession, source: str | DataFrame, fmt: str = "xml") -> DataFrame:
    """Elements from a nested description (XML or JSON text) or from a table of edges."""
    if fmt == "table":
        return source.select(*[F.col(c) if c in source.columns else F.lit(None).cast("string").alias(c) for c in COLUMNS])
    top = _xml_node(ET.fromstring(source)) if fmt == "xml" else json.loads(source)
    return spark.createDataFrame(_walk(top, top["id"], None), "service_id string, element_id string, name string, level string, parent_id string, cluster_id string")


def read_structure_file(spark: SparkSession, path: str, fmt: str | None = None) -> DataFrame:
    """Elements from a file that Spark can reach: nested XML or JSON, or a CSV table of edges with a header."""
    fmt = fmt or path.rpartition(".")[2].lower()
    if fmt == "csv":
        return read_structure(spark, spark.read.option("header", True).csv(path), "table")
    return read_structure(spark, spark.read.text(path, wholetext=True).first()[0], fmt)


def structure_from_columns(df: DataFrame, levels: list[tuple[str, str]], service: str) -> DataFrame:
    """Elements from columns of data, outermost level first."""
    parts, parent = [], F.lit(None).cast("string")
    for level, column in levels:
        parts.append(df.select(F.lit(service).alias("service_id"), F.col(column).cast("string").alias("element_id"), F.lit(level).alias("level"), parent.alias("parent_id")).distinct())
        parent = F.col(column).cast("string")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("cluster_id", F.lit(None).cast("string"))


def at_level(elements: DataFrame, level: str) -> DataFrame:
    return elements.where(F.col("level") == level)


def check_structure(elements: DataFrame) -> DataFrame:
    """element_id and problem: unknown level, repeated id, missing parent, level not under its parent's."""
    rank = F.create_map(*[F.lit(x) for kv in RANK.items() for x in kv])
    known = elements.select("element_id", "level", "parent_id")
    parents = known.select(F.col("element_id").alias("parent_id"), F.col("level").alias("parent_level")).distinct()
    bad_level = known.where(~F.col("level").isin(*LEVELS)).select("element_id", F.lit("unknown level").alias("problem"))
    twice = known.groupBy("element_id").count().where("count > 1").select("element_id", F.lit("repeated id").alias("problem"))
    orphan = known.where("parent_id IS NOT NULL").join(parents, "parent_id", "left_anti").select("element_id", F.lit("missing parent").alias("problem"))
    order = known.join(parents, "parent_id").where(F.coalesce(rank[F.col("level")] >= rank[F.col("parent_level")], F.lit(True))).select("element_id", F.lit("level not under its parent").alias("problem"))
    return bad_level.unionByName(twice).unionByName(orphan).unionByName(order)


VALID = ("valid_from", "valid_to")


def has_validity(df: DataFrame) -> bool:
    return set(VALID) <= set(df.columns)


def holds_at(window: str = "window_start") -> Column:
    """Whether an interval (null: open) holds at a window."""
    return (F.col("valid_from").isNull() | (F.col(window) >= F.col("valid_from"))) & (F.col("valid_to").isNull() | (F.col(window) < F.col("valid_to")))


def _both(rows: DataFrame, tail: str) -> DataFrame:
    """``rows`` with the common part of their validity and of that in the columns with ``tail``; without those that have none."""
    start = F.greatest("valid_from", f"valid_from{tail}")  # nulls are open and passed over
    end = F.least("valid_to", f"valid_to{tail}")
    return rows.withColumn("valid_from", start).withColumn("valid_to", end).drop(f"valid_from{tail}", f"valid_to{tail}").where("valid_from IS NULL OR valid_to IS NULL OR valid_from < valid_to")


def closure(elements: DataFrame, via: str = "logical", max_hops: int = 4) -> DataFrame:
    """Pairs of ancestor and descendant.  via: the logical tree, or the clusters of machines.

    Levels bound the depth, so the hops are unrolled: each is one equi-join on the element table.  If elements have
    validity (an element may have several rows, one an interval), a pair has one row for each interval in which the
    descendant, the ancestor and all between them hold.
    """
    dated = has_validity(elements)
    valid = list(VALID) if dated else []
    node = elements.select("element_id", "level", "parent_id", *valid)
    tail = lambda df, t: df.select(*[F.col(c).alias(c + t) if c in valid else F.col(c) for c in df.columns])
    meet = lambda df, t: _both(df, t) if dated else df
    if via == "cluster":
        hosted = elements.where((F.col("level") == VM) & F.col("cluster_id").isNotNull())
        return hosted.select(F.col("cluster_id").alias("ancestor_id"), F.lit(CLUSTER).alias("ancestor_level"), F.col("element_id").alias("descendant_id"), F.lit(VM).alias("descendant_level"), F.lit(1).alias("hops"), *valid)
    up = tail(node.where("parent_id IS NOT NULL").select(F.col("element_id").alias("at"), F.col("parent_id").alias("next"), *valid), "_up")
    above = tail(node.select(F.col("element_id").alias("ancestor_id"), F.col("level").alias("ancestor_level"), *valid).distinct(), "_up")
    step = node.select(F.col("element_id").alias("descendant_id"), F.col("level").alias("descendant_level"), F.col("parent_id").alias("at"), *valid).where("at IS NOT NULL")
    hops = []
    for h in range(1, max_hops + 1):
        if h > 1:
            step = meet(step.join(up, "at").drop("at").withColumnRenamed("next", "at"), "_up")
        hops.append(step.select(F.col("at").alias("ancestor_id"), "descendant_id", "descendant_level", F.lit(h).alias("hops"), *valid))
    out = meet(reduce(DataFrame.unionByName, hops).join(above, "ancestor_id"), "_up")
    return out.select("ancestor_id", "ancestor_level", "descendant_id", "descendant_level", "hops", *valid)


def apply_scaling(elements: DataFrame, changes: DataFrame) -> DataFrame:
    """``elements`` with validity intervals from a whole log of changes (element_id, at, action add or remove).

    An add is open until the next change of the element; one that the log removes first was there from the start;
    one that the log never names always holds.  Ids that ``elements`` lack are new elements, if the log has their
    level and parent_id (cluster_id too, where there is one).
    """
    w = Window.partitionBy("element_id").orderBy("at")
    later = changes.withColumn("next_at", F.lead("at").over(w)).withColumn("nth", F.row_number().over(w))
    spans = later.where("action = 'add'").select("element_id", F.col("at").alias("valid_from"), F.col("next_at").alias("valid_to"))
    spans = spans.unionByName(later.where("action = 'remove' AND nth = 1").select("element_id", F.lit(None).cast("timestamp").alias("valid_from"), F.col("at").alias("valid_to")))
    known = elements.drop(*VALID).distinct()
    if {"level", "parent_id"} <= set(changes.columns):
        extra = [F.col(c) if c in changes.columns else F.lit(None).cast(kind).alias(c) for c, kind in known.dtypes]
        known = known.unionByName(changes.where("level IS NOT NULL").select(*extra).distinct().join(known.select("element_id"), "element_id", "left_anti").select(*known.columns))
    return known.join(spans, "element_id", "left")


def hosted(elements: DataFrame, found: DataFrame) -> DataFrame:
    """``elements`` whose machines stand under the units, and for the time, that a metric reports (``detect_structure``)."""
    open_ = [F.lit(None).cast("timestamp").alias(c) for c in VALID]
    machines = elements.where(F.col("level") == VM).drop("parent_id", *VALID).distinct().join(found, "element_id")
    return elements.where(F.col("level") != VM).drop(*VALID).distinct().select("*", *open_).unionByName(machines.select(*[c for c in elements.columns if c not in VALID], *VALID))


def detect_structure(readings: DataFrame, hosted: str = "hosted_units", gap_seconds: int = 3600) -> DataFrame:
    """Which machine hosted which unit from when to when, from a metric that names the units (comma-separated)."""
    seen = readings.select("element_id", F.explode(F.split(hosted, ",")).alias("parent_id"), "ts").distinct()
    w = Window.partitionBy("element_id", "parent_id").orderBy("ts")
    new = F.when(F.unix_seconds("ts") - F.unix_seconds(F.lag("ts").over(w)) <= gap_seconds, 0).otherwise(1)
    runs = seen.withColumn("new", new).withColumn("run", F.sum("new").over(w))
    ends = F.max("ts") + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(float(gap_seconds)))
    return runs.groupBy("element_id", "parent_id", "run").agg(F.min("ts").alias("valid_from"), ends.alias("valid_to")).drop("run")


def as_of(intervals: DataFrame, windows: DataFrame) -> DataFrame:
    """Intervals that hold at each window_start.  Both sides meet by day, so the join is an equi-join with a check."""
    day = lambda c: F.date_trunc("day", c)
    last = F.coalesce(F.col("valid_to"), F.col("__last"))
    horizon = windows.agg(F.max("window_start").alias("__last"))
    spread = intervals.join(F.broadcast(horizon)).withColumn("__day", F.explode(F.sequence(day("valid_from"), F.greatest(day("valid_from"), day(last)), F.expr("INTERVAL 1 DAY"))))
    w = windows.select("window_start", day("window_start").alias("__day"))
    return spread.join(w, "__day").where("window_start >= valid_from AND (valid_to IS NULL OR window_start < valid_to)").drop("__day", "__last")


ELEMENT_SCHEMA = ELEMENT
