"""The experiment workloads on the given tables."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import CLUSTER, SERVICE, TOPOLOGY, UNIT, VM
from .operators import baselines, snapshot, space, structure
from .operators.pathway import View, situation_share
from .operators.som import SomPathway
from .plans.rules import Rule, cost_rules, performance_rules
from .storage import state_of, stored
from .sources.tables import fleet_events, fleet_metrics, fleet_structure, gaussian_load, load_table, supply_months, supply_structure

LIMIT, LOAD_LIMIT = 0.75, 0.55


def pilot_rules(price: float = 0.12) -> list[Rule]:
    return cost_rules("load_balancer", "event_processing", price) + performance_rules()


@dataclass
class Snapshot:
    """All levels of a composed snapshot, with the structure and rules that made it."""

    levels: dict[str, DataFrame]
    elements: DataFrame
    rules: list[Rule] = field(default_factory=list)
    known: DataFrame | None = None

    @property
    def long(self) -> DataFrame:
        return snapshot.to_long(self.levels, self.rules) if self.known is None else self.known


def readings(spark: SparkSession, sf_dir: str, load: bool = False) -> DataFrame:
    events = load_table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    return fleet_events(gaussian_load(events) if load else events)


_KEPT: dict[tuple, Snapshot] = {}


def pilot(spark: SparkSession, sf_dir: str, load: bool = False, rules: list[Rule] | None = None) -> Snapshot:
    """The pilot service, hour by hour, at every level.

    With the standard rules each level is written once for a session and the state of the input (path, time, size):
    later questions are asked of the stored snapshot, not of the raw readings.  ``forget`` drops what is known.
    """
    key = (spark.sparkContext.applicationId, *state_of(spark, f"{sf_dir}/events.parquet"), load)
    if rules is None and key in _KEPT:
        return _KEPT[key]
    elements = fleet_structure(spark)
    machines = snapshot.initial_snapshot(readings(spark, sf_dir, load), fleet_metrics())
    if rules is not None:
        return Snapshot(snapshot.compose(machines, elements, rules), elements, rules)
    rules = pilot_rules()
    levels = snapshot.compose(machines, elements, rules, keep=lambda df, level: stored(df, f"level-{level.lower()}"))
    long = stored(snapshot.to_long(levels, rules), "snapshot")
    _KEPT[key] = Snapshot(levels, elements, rules, long)
    return _KEPT[key]


def composed(spark: SparkSession, sf_dir: str, load: bool = False) -> Snapshot:
    """The same from the raw readings, not from what the session has stored: for questions about a level of few rows."""
    return pilot(spark, sf_dir, load, pilot_rules())


def seen_elements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """element_id, level of the machines that have readings and of all that stands above them."""
    machines = readings(spark, sf_dir).select(F.col("element_id").alias("descendant_id")).distinct()
    above = structure.closure(fleet_structure(spark)).join(machines, "descendant_id").select(F.col("ancestor_id").alias("element_id"), F.col("ancestor_level").alias("level"))
    return above.unionByName(machines.select(F.col("descendant_id").alias("element_id"), F.lit(VM).alias("level"))).distinct()


def forget() -> None:
    _KEPT.clear()


def wish(spark: SparkSession, limit: float) -> DataFrame:
    return space.requirements(spark, space.requirement("pilot", "costPerClientHour", upper=limit))


def gated(spark: SparkSession, sf_dir: str, limit: float = LIMIT, load: bool = False) -> DataFrame:
    return space.gate(pilot(spark, sf_dir, load).long, wish(spark, limit))


def cost_snapshot(spark, sf_dir, price: float = 0.12):
    return pilot(spark, sf_dir, rules=cost_rules("load_balancer", "event_processing", price)).long


def performance_snapshot(spark, sf_dir):
    return pilot(spark, sf_dir).long.where(F.col("metric").isin("responseTime", "writeLatency", "throughput", "cpuUsage") & (F.col("level") != VM))


def full_snapshot(spark, sf_dir, at: str | None = None):
    p = pilot(spark, sf_dir)
    long = p.long if at is None else p.long.where(F.col("window_start") == F.lit(at).cast("timestamp"))
    return snapshot.snapshot_tree(long, p.elements)


def verdicts(spark, sf_dir, limit: float = LIMIT, load: bool = False):
    return space.fulfils(space.evaluate(pilot(spark, sf_dir, load).long, wish(spark, limit)))


def service_pathway(spark, sf_dir, load: bool = False):
    return SomPathway().fit(View(("costPerClientHour",)).vectors(pilot(spark, sf_dir, load).levels[SERVICE]))


def subscription_check(spark, sf_dir, limit: float = LIMIT, need: float = 1.0):
    return space.sustainable(verdicts(spark, sf_dir, limit), need)


def learnt_space(spark, sf_dir, limit: float = LIMIT, load: bool = False):
    return space.MinMaxSpace().fit(gated(spark, sf_dir, limit, load))


def topology_space_at(spark, sf_dir, at: str, limit: float = LIMIT, topology: str = "event_processing"):
    g = gated(spark, sf_dir, limit)
    return space.series(g.where((F.col("window_start") == F.lit(at).cast("timestamp")) & (F.col("element_id") == topology)), space.MinMaxSpace().fit(g))


def topology_pathway(spark, sf_dir, topology: str = "event_processing", load: bool = False):
    rows = pilot(spark, sf_dir, load).levels[TOPOLOGY].where(F.col("element_id") == topology)
    return SomPathway().fit(View(("numberOfClients", "responseTime", "throughput", "costPerHour")).vectors(rows))


def unit_pathway(spark, sf_dir, unit: str = "data_controller", load: bool = False):
    rows = pilot(spark, sf_dir, load).levels[UNIT].where(F.col("element_id") == unit)
    return SomPathway().fit(View(("writeLatency", "cpuUsage")).vectors(rows))


def high_response_few_clients(spark, sf_dir, rt_high: float, clients_low: float, load: bool = False):
    rows = pilot(spark, sf_dir, load).levels[TOPOLOGY].where(F.col("element_id") == "event_processing").dropna(subset=["responseTime", "numberOfClients"])
    return situation_share(rows, f"responseTime > {rt_high} AND numberOfClients < {clients_low}", "snapshots")


def drill_down(spark, sf_dir, limit: float = LIMIT, load: bool = False):
    g = gated(spark, sf_dir, limit, load)
    return space.violation_sources(g, space.MinMaxSpace().fit(g))


def derive_requirements(spark, sf_dir, limit: float = LIMIT, load: bool = False):
    return space.derived_requirements(learnt_space(spark, sf_dir, limit, load))


def refine_and_recompute(spark, sf_dir, limits: tuple[float, float] = (0.75, 0.55)):
    """Bounds under two limits side by side, from the same stored snapshots."""
    long = pilot(spark, sf_dir).long
    keys = list(space.EM)
    a, b = (space.recompute(long, wish(spark, x)).select(*keys, F.col("lower").alias(f"lower_{n}"), F.col("upper").alias(f"upper_{n}")) for n, x in zip("ab", limits, strict=True))
    return a.join(b, keys, "full")


def scaling_timeline(spark, sf_dir, lookback: int = 3):
    counts = pilot(spark, sf_dir).levels[UNIT].select("element_id", "window_start", F.col("numberOfVMs").alias("value"))
    return space.detect_reconfiguration(counts, lookback)


def static_vs_elastic(spark, sf_dir, capacity: float = 8, vms: int = 40):
    load = pilot(spark, sf_dir, load=True).levels[SERVICE].select("window_start", F.col("numberOfClients").alias("clients"), F.col("costPerHour").alias("elastic_cost")).where("clients IS NOT NULL")
    return baselines.static_service(load, capacity, vms)


def supply_levels(spark, sf_dir, price: float = 0.12) -> tuple[dict[str, DataFrame], DataFrame]:
    """Supplier, nation, region and market by month.  Customers are counted anew at each level: suppliers share them."""
    from .functions.expressions import broadcast_checked

    folded = supply_months(spark, sf_dir).groupBy("window_start", "l_suppkey", "o_custkey").agg(F.sum("l_quantity").alias("quantity"), F.sum("revenue").alias("revenue"), F.sum("returned").alias("returned"), F.count("returned").alias("lines"))
    # Lines and orders are joined once; every level is asked of the folded table.
    rows = stored(folded, "supply").withColumn("element_id", F.concat(F.lit("supplier-"), F.col("l_suppkey").cast("string")))
    elements = supply_structure(spark, sf_dir)
    pairs = stored(structure.closure(elements), "closure")
    sums = [F.sum(c).alias(c) for c in ("quantity", "revenue", "returned", "lines")]
    customer = ["window_start", "element_id", "o_custkey"]

    def level_of(part: DataFrame, machines: DataFrame | None) -> DataFrame:
        """Rows of one customer each, so clients are a plain count; machines of the level are counted from their own table."""
        seen = part.groupBy("window_start", "element_id").agg(F.count("o_custkey").cast("double").alias("clients"), F.sum("quantity").alias("throughput"), F.sum("revenue").alias("revenue"), F.try_divide(F.sum("returned"), F.sum("lines")).alias("returnShare"))
        if machines is None:
            return seen.withColumn("costPerMonth", F.lit(price))
        return seen.join(machines.groupBy("window_start", "element_id").agg((F.count("*") * F.lit(price)).alias("costPerMonth")), ["window_start", "element_id"])

    # Customers are folded from level to level; each machine appears once a window in ``machines``.
    part, machines = rows.select(*customer, "quantity", "revenue", "returned", "lines"), rows.select("window_start", "element_id").distinct()
    levels = {VM: level_of(part, None)}
    for level in (UNIT, TOPOLOGY, SERVICE):
        up = broadcast_checked(pairs.where((F.col("ancestor_level") == level) & (F.col("hops") == 1)).select(F.col("descendant_id").alias("element_id"), "ancestor_id"))
        lift = lambda df, up=up: df.join(up, "element_id").drop("element_id").withColumnRenamed("ancestor_id", "element_id")
        # Written once a level: its own rows and the level above both read it.
        part, machines = stored(lift(part).groupBy(*customer).agg(*sums), "supply"), stored(lift(machines), "supply")
        levels[level] = level_of(part, machines)
    return {k: v.withColumn("costPerClient", F.try_divide("costPerMonth", "clients")) for k, v in levels.items()}, elements


def supply_space(spark, sf_dir, limit: float):
    levels, _ = supply_levels(spark, sf_dir)
    long = stored(snapshot.to_long(levels, []), "supply-long")
    return space.MinMaxSpace().fit(space.gate(long, space.requirements(spark, space.requirement("market", "costPerClient", upper=limit))))


__all__ = ["CLUSTER", "LIMIT", "LOAD_LIMIT", "pilot", "gated", "verdicts"]
