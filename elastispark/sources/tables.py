"""Readers of the given tables as measurements and structures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import CLUSTER, SERVICE, TOPOLOGY, UNIT, VM

TOPOLOGIES = {"event_processing": ("load_balancer", "event_worker"), "data_end": ("data_controller", "data_node")}
UNIT_OF = {"click": "load_balancer", "view": "event_worker", "purchase": "event_worker", "signup": "data_controller", "error": "data_node"}


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table, with its zoneless timestamps cast once (watermarks need the zoned type)."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    zoneless = [c for c, kind in df.dtypes if kind == "timestamp_ntz"]
    return df.withColumns({c: F.col(c).cast("timestamp") for c in zoneless}) if zoneless else df


def fleet_vm() -> Column:
    return F.concat(F.lit("vm-"), F.col("event_type"), F.lit("-"), (F.col("user_id") % 8).cast("string"))


def fleet_events(events: DataFrame) -> DataFrame:
    """Event rows as readings of machines: window_start, element_id, user_id, value, k."""
    k = F.get_json_object("props", "$.k").cast("int")
    return events.select(F.date_trunc("hour", "ts").alias("window_start"), fleet_vm().alias("element_id"), "event_id", "ts", "user_id", "value", k.alias("k"))


def fleet_metrics() -> dict[str, Column]:
    """The metrics of a machine in an hour, as aggregates over its readings."""
    return {
        "activeConnections": F.count_distinct("user_id").cast("double"),
        "throughput": F.count("*").cast("double"),
        "operations": F.sum(1 + F.col("k") % 10).cast("double"),
        "responseTime": F.avg("value"),
        "writeLatency": F.avg("value"),
        "cpuUsage": F.avg("k"),
    }


def fleet_structure(spark: SparkSession, machines: int = 8, clusters: int = 2) -> DataFrame:
    """The pilot service: two topologies, four units, the machines of five event types, two clusters."""
    rows = [("pilot", "pilot", SERVICE, None, None)]
    for t, units in TOPOLOGIES.items():
        rows.append(("pilot", t, TOPOLOGY, "pilot", None))
        rows += [("pilot", u, UNIT, t, None) for u in units]
    rows += [("pilot", f"cluster-{c}", CLUSTER, "pilot", None) for c in range(clusters)]
    rows += [("pilot", f"vm-{e}-{i}", VM, u, f"cluster-{i % clusters}") for e, u in UNIT_OF.items() for i in range(machines)]
    return spark.createDataFrame(rows, "service_id string, element_id string, level string, parent_id string, cluster_id string")


def gaussian_load(events: DataFrame, lo: float = 50, hi: float = 350, mu: float = 360, sigma: float = 120, start: str = "2024-01-01") -> DataFrame:
    """Thin the events so that the load rises from ``lo`` to ``hi`` and falls again."""
    hour = F.floor((F.unix_seconds("ts") - F.unix_seconds(F.lit(start).cast("timestamp"))) / 3600).cast("double")
    target = F.lit(float(lo)) + F.lit(float(hi - lo)) * F.exp(-(hour - mu) * (hour - mu) / F.lit(2.0 * sigma * sigma))
    draw = ((F.col("event_id") * 2654435761) % 4294967296).cast("double") / 4294967296.0
    return events.where(draw < target / F.lit(float(hi)))


def synthetic_load(spark: SparkSession, steps: int = 720, lo: float = 50, hi: float = 350, ops_max: int = 10) -> DataFrame:
    """step, clients, operations of a generated load curve."""
    x = F.col("id").cast("double") - steps / 2
    clients = F.round(F.lit(float(lo)) + F.lit(float(hi - lo)) * F.exp(-x * x / F.lit(2.0 * (steps / 6.0) ** 2)))
    return spark.range(steps).select(F.col("id").alias("step"), clients.alias("clients"), (clients * (1 + F.pmod(F.xxhash64("id"), F.lit(ops_max)))).alias("operations"))


def supply_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers as machines, months as windows: window_start, element_id, clients, throughput, revenue, returnShare."""
    orders = load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_discount", "l_returnflag")
    joined = lines.join(orders, "l_orderkey")
    month = F.date_trunc("month", "l_shipdate").alias("window_start")
    return joined.select(month, "l_suppkey", "o_custkey", "l_quantity", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"), (F.col("l_returnflag") == "R").cast("double").alias("returned"))


def supply_structure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Service market, regions as topologies, nations as units, suppliers as machines."""
    kind = "service_id string, element_id string, level string, parent_id string, cluster_id string"
    top = spark.createDataFrame([("market", "market", SERVICE, None, None)], kind)
    one = lambda df, level, ident, parent: df.select(F.lit("market").alias("service_id"), ident.alias("element_id"), F.lit(level).alias("level"), parent.alias("parent_id"), F.lit(None).cast("string").alias("cluster_id"))
    key = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string"))
    regions = one(load_table(spark, sf_dir, "region"), TOPOLOGY, key("region-", "r_regionkey"), F.lit("market"))
    nations = one(load_table(spark, sf_dir, "nation"), UNIT, key("nation-", "n_nationkey"), key("region-", "n_regionkey"))
    suppliers = one(load_table(spark, sf_dir, "supplier"), VM, key("supplier-", "s_suppkey"), key("nation-", "s_nationkey"))
    return top.unionByName(regions).unionByName(nations).unionByName(suppliers)


def embedding_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "embeddings").select(F.lit("vectors").alias("element_id"), F.col("vec_id").alias("ord"), F.col("embedding").cast("array<double>").alias("vector"), "label")


def quality_ticks(spark: SparkSession, sf_dir: str, per_tick: int = 50) -> DataFrame:
    """unit (language), tick, n_chars and quality means; quality is missing where no text is labelled."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    joined = docs.join(load_table(spark, sf_dir, "labels"), "doc_id", "left")
    return joined.groupBy(F.col("lang").alias("element_id"), F.floor(F.col("doc_id") / per_tick).cast("long").alias("tick")).agg(F.avg("n_chars").alias("n_chars"), F.avg(F.col("quality").cast("double")).alias("quality"), F.avg(F.col("toxic").cast("double")).alias("toxic"))


def conversation_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "conversations").select(F.col("role").alias("element_id"), "conv_id", "turn", F.length("text").cast("double").alias("length"))
