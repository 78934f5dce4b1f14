"""Registered queries over the engine, each beside the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads as wl
from .functions.expressions import broadcast_checked, distance, encounter_table
from .model import CLUSTER, SERVICE, TOPOLOGY, UNIT, VM
from .operators import baselines, joins, pathway, snapshot, som, space, structure
from .operators.pathway import View
from .oracles import CLOSED, CLOSED_SPACE, CONTROLS, FLEET, GATED, LEVELS, LOADED, LONG, SCALED, SCALED_SPACE, SCALING, SPACE, SPACE_OF
from .plans.rules import Add, Avg, Const, Div, Fold, Keep, Max, Metric, Min, Mul, Rule, Sub, Sum, live_rules, relevant
from .sources import tables
from .storage import scratch, stored
from .streaming import pipelines

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def shown(df: DataFrame, digits: int = 6) -> DataFrame:
    """Rounded doubles, zoneless timestamps, counts as long."""
    out = []
    for c, kind in df.dtypes:
        if kind == "double":
            out.append((F.round(F.col(c), digits) + F.lit(0.0)).alias(c))
        elif kind == "timestamp":
            out.append(F.col(c).cast("timestamp_ntz").alias(c))
        elif kind in ("int", "smallint", "tinyint"):
            out.append(F.col(c).cast("long").alias(c))
        else:
            out.append(F.col(c))
    return df.select(*out)


# --- structure -----------------------------------------------------------------------------------------------

SUPPLY_CLOSURE = """WITH s AS (SELECT 'supplier-'||s_suppkey s, 'nation-'||s_nationkey n FROM supplier), n AS (SELECT 'nation-'||n_nationkey n, 'region-'||n_regionkey r FROM nation), r AS (SELECT 'region-'||r_regionkey r FROM region)
SELECT n ancestor_id, s descendant_id, CAST(1 AS BIGINT) hops FROM s UNION ALL SELECT r, s, 2 FROM s JOIN n USING (n) UNION ALL SELECT 'market', s, 3 FROM s JOIN n USING (n) JOIN r USING (r)
UNION ALL SELECT r, n, 1 FROM n UNION ALL SELECT 'market', n, 2 FROM n JOIN r USING (r) UNION ALL SELECT 'market', r, 1 FROM r"""


@query(SUPPLY_CLOSURE)
def structure_closure_supply(spark, sf_dir):
    return shown(structure.closure(tables.supply_structure(spark, sf_dir)).select("ancestor_id", "descendant_id", "hops"))


def _hosting(spark, sf_dir):
    unit = F.create_map(*[F.lit(x) for kv in tables.UNIT_OF.items() for x in kv])
    rows = wl.readings(spark, sf_dir).select("element_id", F.col("window_start").alias("ts")).distinct()
    return structure.detect_structure(rows.withColumn("hosted_units", unit[F.split("element_id", "-")[1]]), gap_seconds=7200)


VALIDITY = FLEET + """, t AS (SELECT DISTINCT element_id, parent_id, window_start ts FROM vm), g AS (SELECT *, CASE WHEN epoch(ts) - epoch(lag(ts) OVER (PARTITION BY element_id, parent_id ORDER BY ts)) <= 7200 THEN 0 ELSE 1 END nw FROM t),
u AS (SELECT *, sum(nw) OVER (PARTITION BY element_id, parent_id ORDER BY ts) run FROM g), valid AS (SELECT element_id, parent_id, min(ts) valid_from, max(ts) + INTERVAL 2 HOUR valid_to FROM u GROUP BY element_id, parent_id, run)"""


@query(VALIDITY + " SELECT * FROM valid")
def structure_detected_validity(spark, sf_dir):
    return shown(_hosting(spark, sf_dir))


@query(VALIDITY + ", w AS (SELECT DISTINCT window_start FROM vm) SELECT w.window_start, count(*) vms FROM w JOIN valid ON w.window_start >= valid_from AND w.window_start < valid_to GROUP BY 1")
def structure_asof_vm_count(spark, sf_dir):
    windows = wl.readings(spark, sf_dir).select("window_start").distinct()
    return shown(structure.as_of(_hosting(spark, sf_dir), windows).groupBy("window_start").agg(F.count("*").alias("vms")))


# --- composition ---------------------------------------------------------------------------------------------


@query(FLEET + " SELECT window_start, element_id, activeConnections, throughput, operations, round(responseTime,6) responseTime, round(writeLatency,6) writeLatency, round(cpuUsage,6) cpuUsage FROM vm")
def initial_snapshot_vm(spark, sf_dir):
    return shown(snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics()))


def _one(spark, sf_dir, op, target=UNIT, name="x", ids=(), before=()):
    """The table of one rule's result."""
    p = wl.pilot(spark, sf_dir, rules=[*before, Rule(target, Metric(name), op, ids)])
    return shown(p.levels[target].select("window_start", "element_id", name).where(F.col(name).isNotNull()))


COUNTER = Rule(VM, Metric("numberOfVMs"), Const(1.0))
BY_UNIT = " SELECT window_start, parent_id element_id, {} x FROM vm GROUP BY 1, 2"


@query(FLEET + " SELECT window_start, parent_id element_id, CAST(count(*) AS DOUBLE) numberOfVMs FROM vm GROUP BY 1, 2")
def compose_set_vm_count(spark, sf_dir):
    return _one(spark, sf_dir, Sum("numberOfVMs", VM), name="numberOfVMs", before=(COUNTER,))


@query(FLEET + BY_UNIT.format("sum(throughput)"))
def compose_sum(spark, sf_dir):
    return _one(spark, sf_dir, Sum("throughput", VM))


@query(FLEET + BY_UNIT.format("round(avg(cpuUsage),6)"))
def compose_avg(spark, sf_dir):
    return _one(spark, sf_dir, Avg("cpuUsage", VM))


@query(FLEET + BY_UNIT.format("round(max(responseTime),6)"))
def compose_max(spark, sf_dir):
    return _one(spark, sf_dir, Max("responseTime", VM))


@query(FLEET + BY_UNIT.format("round(min(responseTime),6)"))
def compose_min(spark, sf_dir):
    return _one(spark, sf_dir, Min("responseTime", VM))


@query(FLEET + " SELECT window_start, 'load_balancer' element_id, activeConnections x FROM vm WHERE element_id = 'vm-click-3'")
def compose_keep(spark, sf_dir):
    return _one(spark, sf_dir, Keep("activeConnections", VM, "vm-click-3"), ids=("load_balancer",))


@query(FLEET + BY_UNIT.format("sum(throughput) + sum(operations) - 2"))
def compose_arith_add_sub(spark, sf_dir):
    return _one(spark, sf_dir, Sub(Add(Sum("throughput", VM), Sum("operations", VM)), 2))


@query(FLEET + BY_UNIT.format("round(sum(operations) * 3 / sum(throughput), 6)"))
def compose_arith_mul_div(spark, sf_dir):
    return _one(spark, sf_dir, Div(Mul(Sum("operations", VM), 3), Sum("throughput", VM)))


@query(FLEET + BY_UNIT.format("round((count(*) * CAST(0.12 AS DOUBLE)) / (sum(activeConnections) + 1) - avg(cpuUsage) / 100, 6)"))
def compose_nested_tree(spark, sf_dir):
    tree = Sub(Div(Mul(Sum("numberOfVMs", VM), 0.12), Add(Sum("activeConnections", VM), 1)), Div(Avg("cpuUsage", VM), 100))
    return _one(spark, sf_dir, tree, before=(COUNTER,))


@query(FLEET + " SELECT window_start, parent_id element_id, round(avg(responseTime),6) x FROM vm WHERE parent_id = 'event_worker' GROUP BY 1, 2")
def compose_target_id(spark, sf_dir):
    return _one(spark, sf_dir, Avg("responseTime", VM), ids=("event_worker",))


@query(FLEET + " SELECT window_start, topology element_id, sum(throughput) x FROM vm WHERE element_id = 'vm-view-1' GROUP BY 1, 2")
def compose_source_id(spark, sf_dir):
    return _one(spark, sf_dir, Sum("throughput", VM, "vm-view-1"), TOPOLOGY)


@query(FLEET + " SELECT window_start, 'event_processing' element_id, sum(activeConnections) numberOfClients FROM vm WHERE parent_id = 'load_balancer' GROUP BY 1")
def compose_lift_rename(spark, sf_dir):
    unit = Rule(UNIT, Metric("connections"), Sum("activeConnections", VM), ("load_balancer",))
    return _one(spark, sf_dir, Keep("connections", UNIT, "load_balancer"), TOPOLOGY, "numberOfClients", ("event_processing",), (unit,))


@query(LEVELS + " SELECT window_start, element_id, numberOfVMs, round(costPerHour,6) costPerHour, numberOfClients, round(costPerClientHour,6) costPerClientHour FROM service")
def compose_cost_client_hour(spark, sf_dir):
    return shown(wl.composed(spark, sf_dir).levels[SERVICE])


@query(FLEET + " SELECT window_start, parent_id element_id, round(sum(CAST(0.1 AS DOUBLE) + CAST(0.01 AS DOUBLE) * CAST(right(element_id, 1) AS INT)),6) cost FROM vm GROUP BY 1, 2")
def compose_price_table(spark, sf_dir):
    elements = tables.fleet_structure(spark)
    prices = structure.at_level(elements, VM).select("element_id", (F.lit(0.1) + F.lit(0.01) * F.substring("element_id", -1, 1).cast("int")).alias("price"))
    machines = snapshot.attach_prices(snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics()), prices)
    levels = snapshot.compose(machines, elements, [Rule(UNIT, Metric("cost"), Sum("price", VM))])
    return shown(levels[UNIT])


@query(LEVELS + " SELECT window_start, element_id, round(cpuUsage,6) cpuUsage, round(responseTime,6) responseTime, throughput, round(writeLatency,6) writeLatency FROM unit")
def compose_performance(spark, sf_dir):
    return shown(wl.pilot(spark, sf_dir).levels[UNIT].select("window_start", "element_id", "cpuUsage", "responseTime", "throughput", "writeLatency"))


@query(LEVELS + " SELECT window_start, element_id, round(cpuUsage,6) cpuUsage FROM cluster")
def compose_cluster_level(spark, sf_dir):
    return shown(wl.composed(spark, sf_dir).levels[CLUSTER])


@query(LONG + " SELECT window_start, element_id, level, metric, round(value,6) \"value\" FROM long")
def multilevel_snapshot_long(spark, sf_dir):
    return shown(wl.pilot(spark, sf_dir).long.select("window_start", "element_id", "level", "metric", "value"))


TREE = LONG + """, par AS (SELECT DISTINCT element_id, 'pilot/'||topology||'/'||parent_id||'/'||element_id path FROM vm UNION SELECT DISTINCT parent_id, 'pilot/'||topology||'/'||parent_id FROM vm UNION SELECT DISTINCT topology, 'pilot/'||topology FROM vm UNION SELECT DISTINCT element_id, 'pilot/'||element_id FROM cluster UNION SELECT 'pilot', 'pilot')
SELECT window_start, path, level, count(*) metrics, round(max("value") FILTER (WHERE metric='costPerHour'),6) cost_per_hour FROM long JOIN par USING (element_id) GROUP BY 1,2,3"""


@query(TREE)
def snapshot_tree_json(spark, sf_dir):
    """The nested JSON text of every window, read back and laid out by path."""
    node = "element_id string, level string, cost map<string,double>, quality map<string,double>, resource map<string,double>"
    for _ in range(3):
        node = f"{node.split(', children')[0]}, children array<struct<{node}>>"
    rows = wl.full_snapshot(spark, sf_dir).select("window_start", F.from_json("snapshot", node).alias("x")).select("window_start", F.lit("").alias("above"), "x.*")
    parts = []
    for depth in range(4):
        here = rows.withColumn("path", F.concat("above", "element_id"))
        cells = sum((F.greatest(F.size(F.coalesce(c, F.create_map().cast("map<string,double>"))), F.lit(0)) for c in ("cost", "quality", "resource")), F.lit(0))
        parts.append(here.select("window_start", "path", "level", cells.cast("long").alias("metrics"), F.try_element_at("cost", F.lit("costPerHour")).alias("cost_per_hour")))
        if depth < 3:
            rows = here.select("window_start", F.concat("path", F.lit("/")).alias("above"), F.inline("children"))
    return shown(parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3]))


def _scaled(spark, sf_dir):
    """The pilot while machines come and go."""
    kind = "element_id string, at string, action string"
    changes = spark.createDataFrame(list(SCALING), kind).withColumn("at", F.col("at").cast("timestamp"))
    elements = structure.apply_scaling(tables.fleet_structure(spark), changes)
    machines = snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics())
    rules = wl.pilot_rules()
    return snapshot.compose(machines, elements, rules, keep=lambda df, level: stored(df, f"scaled-{level.lower()}")), rules


@query(SCALED + " SELECT window_start, element_id, numberOfVMs, round(costPerHour,6) costPerHour, numberOfClients FROM unit UNION ALL SELECT window_start, element_id, numberOfVMs, round(costPerHour,6), numberOfClients FROM topology UNION ALL SELECT window_start, element_id, numberOfVMs, round(costPerHour,6), numberOfClients FROM service")
def compose_after_scaling(spark, sf_dir):
    """A removed machine does not count while it is away, one that comes back counts once."""
    levels, _ = _scaled(spark, sf_dir)
    parts = [levels[lv].select("window_start", "element_id", "numberOfVMs", "costPerHour", "numberOfClients") for lv in (UNIT, TOPOLOGY, SERVICE)]
    return shown(parts[0].unionByName(parts[1]).unionByName(parts[2]))


@query(FLEET + " SELECT window_start, parent_id element_id, CAST(count(*) AS DOUBLE) numberOfVMs, round(avg(cpuUsage),6) cpuUsage FROM vm GROUP BY 1, 2")
def compose_detected_structure(spark, sf_dir):
    """The units composed from which machine hosts what, and when, as a metric reports it."""
    elements = stored(structure.hosted(tables.fleet_structure(spark), _hosting(spark, sf_dir)), "hosted")
    machines = snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics())
    rules = [COUNTER, Rule(UNIT, Metric("numberOfVMs"), Sum("numberOfVMs", VM)), Rule(UNIT, Metric("cpuUsage"), Avg("cpuUsage", VM))]
    return shown(snapshot.compose(machines, elements, rules, order=(VM, UNIT))[UNIT].select("window_start", "element_id", "numberOfVMs", "cpuUsage"))


@query(FLEET + " SELECT window_start, topology element_id, sum(activeConnections) clients, sum(operations) operations FROM vm GROUP BY 1, 2")
def compose_by_unit(spark, sf_dir):
    """Two metrics of one name and different units stay apart, and references choose by unit."""
    clients, operations = Metric("load", "clients", "quality"), Metric("load", "operations", "resource")
    rules = [Rule(UNIT, clients, Sum("activeConnections", VM)), Rule(UNIT, operations, Sum("operations", VM))]
    rules += [Rule(TOPOLOGY, Metric("clients"), Fold("SUM", Metric("load", "clients"), UNIT)), Rule(TOPOLOGY, Metric("operations"), Fold("SUM", Metric("load", "operations"), UNIT))]
    return shown(wl.pilot(spark, sf_dir, rules=rules).levels[TOPOLOGY].select("window_start", "element_id", "clients", "operations"))


@query(LEVELS + " SELECT window_start, element_id, round(costPerHour,6) costPerHour, numberOfClients, round(costPerClientHour,6) costPerClientHour FROM topology")
def compose_cost_client_topology(spark, sf_dir):
    return shown(wl.composed(spark, sf_dir).levels[TOPOLOGY].select("window_start", "element_id", "costPerHour", "numberOfClients", "costPerClientHour"))


@query("""WITH m AS (SELECT date_trunc('hour', ts) + INTERVAL 30 MINUTE * CAST(extract(minute FROM ts) >= 30 AS INT) window_start, event_type element_id, ts, event_id, "value" v FROM events)
SELECT window_start, element_id, round(avg(v),6) "avg", round(sum(v),4) "sum", round(max(v),6) "max", round(min(v),6) "min" FROM m GROUP BY 1,2""")
def bin_measurements_half_hours(spark, sf_dir):
    """Long measurements binned to windows of any width by any of the folds, then laid out wide."""
    long = tables.load_table(spark, sf_dir, "events").select(F.col("event_type").alias("element_id"), "ts", F.lit("m").alias("metric"), "value")
    parts = [snapshot.bin_measurements(long, "30 minutes", agg).withColumn("metric", F.lit(agg)) for agg in ("avg", "sum", "max", "min")]
    wide = snapshot.widen(parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3]), ["avg", "sum", "max", "min"])
    return shown(wide.withColumn("sum", F.round("sum", 4)))


@query("SELECT 'market' service_id, 'SERVICE_TOPOLOGY' level, 'region-'||r_regionkey element_id, CAST(NULL AS VARCHAR) parent_id FROM region WHERE r_regionkey IN (SELECT n_regionkey FROM nation) UNION ALL SELECT 'market', 'SERVICE_UNIT', 'nation-'||n_nationkey, 'region-'||n_regionkey FROM nation")
def structure_from_columns_supply(spark, sf_dir):
    """Elements from the columns of a table, outermost level first."""
    key = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string")).alias(p[:-1])
    named = tables.load_table(spark, sf_dir, "nation").select(key("region-", "n_regionkey"), key("nation-", "n_nationkey"))
    return structure.structure_from_columns(named, [(TOPOLOGY, "region"), (UNIT, "nation")], "market").select("service_id", "level", "element_id", "parent_id")


SUPPLY = """WITH l AS (SELECT date_trunc('month', l_shipdate) window_start, 'supplier-'||l_suppkey vm, 'nation-'||s_nationkey unit, 'region-'||n_regionkey topology, o_custkey, l_quantity, l_extendedprice*(1-l_discount) revenue, CASE WHEN l_returnflag='R' THEN 1.0 ELSE 0.0 END returned FROM lineitem JOIN orders ON l_orderkey=o_orderkey JOIN supplier ON l_suppkey=s_suppkey JOIN nation ON s_nationkey=n_nationkey),
e AS (SELECT *, vm element_id, 'VM' level FROM l UNION ALL SELECT *, unit, 'SERVICE_UNIT' FROM l UNION ALL SELECT *, topology, 'SERVICE_TOPOLOGY' FROM l UNION ALL SELECT *, 'market', 'SERVICE' FROM l),
s AS (SELECT window_start, element_id, level, CAST(count(DISTINCT o_custkey) AS DOUBLE) clients, sum(l_quantity) throughput, sum(revenue) revenue, avg(returned) returnShare, count(DISTINCT vm)*CAST(0.12 AS DOUBLE) costPerMonth, count(DISTINCT vm)*CAST(0.12 AS DOUBLE)/count(DISTINCT o_custkey) costPerClient FROM e GROUP BY 1,2,3)"""


@query(SUPPLY + " SELECT window_start, element_id, clients, throughput, round(revenue,4) revenue, round(returnShare,6) returnShare, round(costPerMonth,6) costPerMonth, round(costPerClient,6) costPerClient FROM s WHERE level IN ('SERVICE_TOPOLOGY','SERVICE')")
def compose_supply_rollup(spark, sf_dir):
    levels, _ = wl.supply_levels(spark, sf_dir)
    both = levels[TOPOLOGY].unionByName(levels[SERVICE])
    return shown(both.withColumn("revenue", F.round("revenue", 4)))


@query(FLEET + " SELECT topology, parent_id unit, element_id vm, sum(throughput) throughput, count(*) n FROM vm GROUP BY ROLLUP(topology, parent_id, element_id)")
def rollup_control(spark, sf_dir):
    elements = tables.fleet_structure(spark)
    units = elements.where(F.col("level") == UNIT).select(F.col("element_id").alias("unit"), F.col("parent_id").alias("topology"))
    up = elements.where(F.col("level") == VM).select(F.col("element_id"), F.col("parent_id").alias("unit")).join(units, "unit")
    rows = snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics()).join(broadcast_checked(up), "element_id").withColumnRenamed("element_id", "vm")
    return rows.rollup("topology", "unit", "vm").agg(F.sum("throughput").alias("throughput"), F.count("*").alias("n"))


# --- requirements and spaces ---------------------------------------------------------------------------------


@query(GATED + " SELECT w.window_start, round(costPerClientHour,6) \"value\", costPerClientHour <= 0.75 ok FROM w LEFT JOIN service USING (window_start)")
def requirement_evaluation(spark, sf_dir):
    judged = space.evaluate(wl.pilot(spark, sf_dir).long, wl.wish(spark, wl.LIMIT))
    return shown(judged.select("window_start", "value", "ok"))


@query(GATED + " SELECT window_start, verdict FROM verdict")
def fulfils_gate_service(spark, sf_dir):
    return shown(wl.verdicts(spark, sf_dir).select("window_start", "verdict"))


TWO = (space.requirement("pilot", "costPerClientHour", upper=0.75), space.requirement("event_worker", "responseTime", upper=60.0))


def _scoped(spark, sf_dir, scope):
    p = wl.pilot(spark, sf_dir)
    gated = space.gate(p.long, space.requirements(spark, *TWO), structure.closure(p.elements), scope)
    return gated.groupBy("element_id", "verdict").agg(F.count("*").alias("n"))


JUDGED = LONG + """, w AS (SELECT DISTINCT window_start FROM long), j AS (SELECT w.window_start, r.element_id, l.value <= r.upper ok FROM w CROSS JOIN (VALUES ('pilot','costPerClientHour',0.75),('event_worker','responseTime',60.0)) r(element_id, metric, upper) LEFT JOIN long l ON l.window_start=w.window_start AND l.element_id=r.element_id AND l.metric=r.metric)"""
VERDICT = "CASE WHEN count(*) FILTER (WHERE NOT ok) > 0 THEN 'out' WHEN count(*) FILTER (WHERE ok IS NULL) > 0 THEN 'unknown' ELSE 'in' END verdict"


@query(JUDGED + f", v AS (SELECT window_start, element_id, {VERDICT} FROM j GROUP BY 1,2) SELECT long.element_id, coalesce(verdict,'in') verdict, count(*) n FROM long LEFT JOIN v USING (window_start, element_id) GROUP BY 1,2")
def fulfils_gate_element(spark, sf_dir):
    return _scoped(spark, sf_dir, "element")


@query(JUDGED + f", up AS (SELECT DISTINCT element_id d, parent_id a FROM vm UNION SELECT DISTINCT element_id, 'pilot' FROM vm UNION SELECT DISTINCT parent_id, 'pilot' FROM vm UNION SELECT DISTINCT topology, 'pilot' FROM vm UNION SELECT DISTINCT element_id, element_id FROM long UNION SELECT DISTINCT element_id, 'pilot' FROM cluster), v AS (SELECT window_start, d element_id, {VERDICT} FROM j JOIN up ON up.a=j.element_id GROUP BY 1,2) SELECT long.element_id, coalesce(verdict,'in') verdict, count(*) n FROM long LEFT JOIN v USING (window_start, element_id) GROUP BY 1,2")
def fulfils_gate_ancestors(spark, sf_dir):
    return _scoped(spark, sf_dir, "ancestors")


BOUNDS = "round(lower,6) \"lower\", round(upper,6) \"upper\", round(seen_lower,6) seen_lower, round(seen_upper,6) seen_upper, n_in, n_out, n_unknown, lower_binds, upper_binds"


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space")
def space_minmax_service(spark, sf_dir):
    return shown(wl.learnt_space(spark, sf_dir))


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE element_id='data_controller' AND metric IN ('writeLatency','cpuUsage')")
def space_data_controller(spark, sf_dir):
    return shown(wl.learnt_space(spark, sf_dir).where("element_id = 'data_controller' AND metric IN ('writeLatency', 'cpuUsage')"))


@query(LOADED + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE level IN ('SERVICE_TOPOLOGY','SERVICE_UNIT','SERVICE')")
def space_binding_sides(spark, sf_dir):
    return shown(wl.learnt_space(spark, sf_dir, wl.LOAD_LIMIT, load=True).where(F.col("level").isin(TOPOLOGY, UNIT, SERVICE)))


@query(GATED + " SELECT window_start, count(*) metrics, 'pilot.costPerClientHour' req_id, 'upper' side, round(any_value(costPerClientHour),6) \"value\" FROM gated JOIN service USING (window_start) WHERE verdict='out' GROUP BY 1")
def rejected_snapshots(spark, sf_dir):
    long, reqs = wl.pilot(spark, sf_dir).long, wl.wish(spark, wl.LIMIT)
    judged = space.evaluate(long, reqs)
    rows = space.rejected(space.gate(long, reqs), judged).withColumn("f", F.explode("failed"))
    return shown(rows.select("window_start", "metrics", "f.req_id", "f.side", "f.value"))


@query(GATED + """, o AS (SELECT *, verdict='in' ok, lag(verdict='in') OVER x pok, epoch(window_start)-epoch(lag(window_start) OVER x) > 3600 late FROM verdict WINDOW x AS (ORDER BY window_start)), s AS (SELECT *, CASE WHEN ok AND (coalesce(NOT pok, TRUE) OR late) THEN 1 ELSE 0 END st FROM o), r AS (SELECT *, sum(st) OVER (ORDER BY window_start) run FROM s)
SELECT min(window_start) run_start, max(window_start) run_end, count(*) length FROM r WHERE ok GROUP BY run""")
def elastic_runs_compliance(spark, sf_dir):
    return shown(space.detect(wl.verdicts(spark, sf_dir)).drop("run"))


@query(FLEET + """, c AS (SELECT window_start, parent_id element_id, CAST(count(*) AS DOUBLE) "value" FROM vm GROUP BY 1,2), p AS (SELECT *, lag("value") OVER (PARTITION BY element_id ORDER BY window_start) previous FROM c), a AS (SELECT *, CASE WHEN "value" > previous THEN 'scale_out' WHEN "value" < previous THEN 'scale_in' ELSE 'steady' END "action" FROM p)
SELECT element_id, window_start, "value", previous, "action", max(CASE WHEN "action" <> 'steady' THEN 1 ELSE 0 END) OVER (PARTITION BY element_id ORDER BY window_start ROWS 2 PRECEDING) = 1 elastic FROM a""")
def elastic_runs_reconfiguration(spark, sf_dir):
    return shown(wl.scaling_timeline(spark, sf_dir))


@query(GATED + " SELECT element_id, level, metric, round(quantile_cont(\"value\", 0.01),6) \"lower\", round(quantile_cont(\"value\", 0.99),6) \"upper\", count(*) n_in FROM gated WHERE verdict='in' AND level <> 'VM' GROUP BY 1,2,3")
def space_quantile(spark, sf_dir):
    return shown(space.QuantileSpace(exact=True).fit(wl.gated(spark, sf_dir).where(F.col("level") != VM)))


@query(GATED + " SELECT element_id, level, metric, round(avg(\"value\") - 2*coalesce(stddev_samp(\"value\"),0),3) \"lower\", round(avg(\"value\") + 2*coalesce(stddev_samp(\"value\"),0),3) \"upper\", count(*) n_in FROM gated WHERE verdict='in' AND level <> 'VM' GROUP BY 1,2,3")
def space_sigma(spark, sf_dir):
    return shown(space.SigmaSpace(2.0).fit(wl.gated(spark, sf_dir).where(F.col("level") != VM)), 3)


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE level <> 'VM'")
def space_merge_incremental(spark, sf_dir):
    gated, fn = wl.gated(spark, sf_dir).where(F.col("level") != VM), space.MinMaxSpace()
    early = F.col("window_start") < F.lit("2024-01-16").cast("timestamp")
    return shown(fn.merge(fn.fit(gated.where(early)), fn.fit(gated.where(~early))))


def _diff_sql() -> str:
    part = "SELECT element_id, level, metric, min(\"value\") FILTER (WHERE c <= {0}) lo, max(\"value\") FILTER (WHERE c <= {0}) hi FROM long LEFT JOIN (SELECT window_start, costPerClientHour c FROM service) USING (window_start) GROUP BY 1,2,3"
    return LONG + f", a AS ({part.format(0.75)}), b AS ({part.format(0.55)})"


@query(_diff_sql() + " SELECT element_id, level, metric, round(a.lo,6) lower_a, round(a.hi,6) upper_a, round(b.lo,6) lower_b, round(b.hi,6) upper_b FROM a FULL JOIN b USING (element_id, level, metric)")
def space_recompute_new_requirement(spark, sf_dir):
    return shown(wl.refine_and_recompute(spark, sf_dir))


@query(_diff_sql() + " SELECT element_id, metric, round(a.hi - b.hi,6) upper_moved, round(b.lo - a.lo,6) lower_moved FROM a FULL JOIN b USING (element_id, level, metric) WHERE level <> 'VM' AND (round(a.hi - b.hi,6) > 0 OR round(b.lo - a.lo,6) > 0)")
def space_diff_full_outer(spark, sf_dir):
    d = wl.refine_and_recompute(spark, sf_dir).where(F.col("level") != VM)
    moved = d.select("element_id", "metric", F.round(F.col("upper_a") - F.col("upper_b"), 6).alias("upper_moved"), F.round(F.col("lower_b") - F.col("lower_a"), 6).alias("lower_moved"))
    return shown(moved.where("upper_moved > 0 OR lower_moved > 0"))


@query(SPACE + " SELECT element_id, metric, round(upper,6) \"upper\", CAST(0.75 AS DOUBLE) asked_upper, round(0.75-upper,6) slack_upper FROM space WHERE element_id='pilot' AND metric='costPerClientHour'")
def boundary_gap(spark, sf_dir):
    return shown(space.boundary_gap(wl.learnt_space(spark, sf_dir), wl.wish(spark, wl.LIMIT)).select("element_id", "metric", "upper", "asked_upper", "slack_upper"))


@query(SPACE + " SELECT metric, round(\"value\",6) \"value\", round(lower,6) \"lower\", round(upper,6) \"upper\", \"value\" BETWEEN lower AND upper inside FROM long JOIN space USING (element_id, level, metric) WHERE window_start = TIMESTAMP '2024-01-15 12:00:00' AND element_id='event_processing'")
def space_snapshot_hour(spark, sf_dir):
    return shown(wl.topology_space_at(spark, sf_dir, "2024-01-15 12:00:00").select("metric", "value", "lower", "upper", "inside"))


VIOLATION = SPACE + """, x AS (SELECT g.window_start, g.level, g.element_id, g.metric, g.value, CASE WHEN g.value > upper AND upper <> 0 THEN (g.value-upper)/abs(upper) WHEN g.value < lower AND lower <> 0 THEN (lower-g.value)/abs(lower) END excess FROM gated g JOIN space USING (element_id, level, metric) WHERE verdict='out'), v AS (SELECT *, row_number() OVER (PARTITION BY window_start, level ORDER BY round(excess,9) DESC, element_id, metric) "rank" FROM x WHERE excess > 0)"""


@query(VIOLATION + " SELECT window_start, level, element_id, metric, round(\"value\",6) \"value\", round(excess,6) excess, \"rank\" FROM v")
def violation_sources(spark, sf_dir):
    return shown(wl.drill_down(spark, sf_dir))


@query(VIOLATION + " SELECT window_start, level, element_id, metric, round(excess,6) excess FROM v WHERE \"rank\" = 1")
def top_k_violations(spark, sf_dir):
    return shown(wl.drill_down(spark, sf_dir).where(F.col("rank") <= 1).select("window_start", "level", "element_id", "metric", "excess"))


@query(LOADED + " SELECT element_id, metric, CASE WHEN lower_binds THEN round(lower,6) END \"lower\", CASE WHEN upper_binds THEN round(upper,6) END \"upper\" FROM space WHERE (lower_binds OR upper_binds)")
def derived_requirements(spark, sf_dir):
    return shown(wl.derive_requirements(spark, sf_dir, wl.LOAD_LIMIT, load=True).select("element_id", "metric", "lower", "upper"))


SHARE = " SELECT count(*) FILTER (WHERE verdict <> 'unknown') judged, count(*) FILTER (WHERE verdict='in') inside, round(avg(CASE WHEN verdict='in' THEN 1.0 WHEN verdict='out' THEN 0.0 END),6) \"share\" FROM verdict"


@query(GATED + SHARE)
def compliance_share(spark, sf_dir):
    return shown(space.compliance(wl.verdicts(spark, sf_dir)))


@query(GATED + f" SELECT *, \"share\" >= 1.0 sustainable FROM ({SHARE})")
def sustainability_verdict(spark, sf_dir):
    return shown(wl.subscription_check(spark, sf_dir))


@query(LEVELS + ", s AS (SELECT min(numberOfVMs) v, min(numberOfClients) FILTER (WHERE costPerClientHour <= 0.75) c FROM service) SELECT v min_vms, CAST(ceil(round(v*0.12/0.75, 9)) AS BIGINT) analytic_clients, c learnt_clients FROM s")
def break_even_clients(spark, sf_dir):
    s = wl.composed(spark, sf_dir).levels[SERVICE]
    row = s.agg(F.min("numberOfVMs").alias("min_vms"), F.min(F.when(F.col("costPerClientHour") <= wl.LIMIT, F.col("numberOfClients"))).alias("learnt_clients"))
    return row.select("min_vms", F.ceil(F.round(F.col("min_vms") * 0.12 / wl.LIMIT, 9)).cast("long").alias("analytic_clients"), "learnt_clients")


@query(GATED + ", b AS (SELECT window_start, element_id, level, metric, CASE WHEN verdict='in' THEN \"value\" END v FROM gated WHERE level IN ('SERVICE','SERVICE_TOPOLOGY')) SELECT window_start, element_id, level, metric, round(min(v) OVER x,6) \"lower\", round(max(v) OVER x,6) \"upper\" FROM b WINDOW x AS (PARTITION BY element_id, level, metric ORDER BY window_start ROWS UNBOUNDED PRECEDING)")
def space_history_expanding(spark, sf_dir):
    return shown(space.history(wl.gated(spark, sf_dir).where(F.col("level").isin(SERVICE, TOPOLOGY))))


@query(SPACE + ", par AS (SELECT DISTINCT element_id, parent_id FROM vm UNION SELECT DISTINCT parent_id, topology FROM vm UNION SELECT DISTINCT topology, 'pilot' FROM vm UNION SELECT DISTINCT element_id, 'pilot' FROM cluster UNION SELECT 'pilot', NULL) SELECT s.element_id, par.parent_id, s.metric, round(s.lower,6) \"lower\", round(s.upper,6) \"upper\", round(p.lower,6) parent_lower, round(p.upper,6) parent_upper FROM space s JOIN par ON s.element_id=par.element_id LEFT JOIN space p ON p.element_id=par.parent_id AND p.metric=s.metric")
def space_tree_links(spark, sf_dir):
    return shown(space.space_tree(wl.learnt_space(spark, sf_dir), tables.fleet_structure(spark)))


@query(SPACE + " SELECT window_start, element_id, bool_and(\"value\" BETWEEN lower AND upper) inside FROM long JOIN space USING (element_id, level, metric) WHERE level='SERVICE_UNIT' AND lower IS NOT NULL GROUP BY 1,2")
def snapshots_inside_space(spark, sf_dir):
    g = wl.gated(spark, sf_dir).where(F.col("level") == UNIT)
    return shown(space.inside(g, space.MinMaxSpace().fit(g).where("lower IS NOT NULL")))


@query(GATED + """, o AS (SELECT *, verdict='in' ok, lag(verdict='in') OVER x pok, epoch(window_start)-epoch(lag(window_start) OVER x) > 3600 late FROM verdict WINDOW x AS (ORDER BY window_start)), s AS (SELECT *, CASE WHEN ok AND (coalesce(NOT pok, TRUE) OR late) THEN 1 ELSE 0 END st FROM o), r AS (SELECT *, sum(st) OVER (ORDER BY window_start) run FROM s), long_runs AS (SELECT run FROM r WHERE ok GROUP BY run HAVING count(*) >= 3)
SELECT element_id, metric, count(*) n, round(min("value"),6) "lower", round(max("value"),6) "upper" FROM long JOIN r USING (window_start) JOIN long_runs USING (run) WHERE ok AND level='SERVICE' GROUP BY 1,2""")
def space_of_elastic_runs(spark, sf_dir):
    long = wl.pilot(spark, sf_dir).long.where(F.col("level") == SERVICE)
    runs = space.detect(wl.verdicts(spark, sf_dir), min_len=3)
    return shown(space.extract(long, runs).groupBy("element_id", "metric").agg(F.count("*").alias("n"), F.min("value").alias("lower"), F.max("value").alias("upper")))


@query(SCALED_SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE level <> 'VM'")
def space_recompute_after_scaling(spark, sf_dir):
    """The space anew after a change of the structure."""
    levels, rules = _scaled(spark, sf_dir)
    long = stored(snapshot.to_long(levels, rules).where(F.col("level") != VM), "scaled")
    return shown(space.recompute(long, wl.wish(spark, wl.LIMIT)))


ROOT = {(SERVICE, "costPerClientHour")}


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE (level='SERVICE' AND metric='costPerClientHour') OR (level='SERVICE_TOPOLOGY' AND metric IN ('costPerHour','numberOfClients')) OR (level='SERVICE_UNIT' AND metric='numberOfClients') OR (level='VM' AND metric IN ('numberOfVMs','activeConnections'))")
def space_relevant_metrics(spark, sf_dir):
    """The space of what drives the requirement alone: rules that it does not need never reach the plan."""
    rules = live_rules(wl.pilot_rules(), ROOT)
    p = wl.pilot(spark, sf_dir, rules=rules)
    return shown(space.MinMaxSpace().fit(space.only(space.gate(stored(p.long, "relevant"), wl.wish(spark, wl.LIMIT)), relevant(rules, ROOT))))


@query(GATED + """ SELECT element_id, level, metric, round(min("value") FILTER (WHERE verdict='in'),6) "lower", round(max("value") FILTER (WHERE verdict='in'),6) "upper", count(*) FILTER (WHERE verdict='in') n_in FROM gated WHERE level IN ('SERVICE_TOPOLOGY') GROUP BY 1,2,3
UNION ALL SELECT element_id, level, metric, round(quantile_cont("value",0.05),6), round(quantile_cont("value",0.95),6), count(*) FROM gated WHERE level='SERVICE' AND verdict='in' GROUP BY 1,2,3""")
def space_registered_functions(spark, sf_dir):
    """Each level by the function registered for it; min and max elsewhere."""
    g = wl.gated(spark, sf_dir).where(F.col("level").isin(SERVICE, TOPOLOGY))
    return shown(space.fit_registered(g, {SERVICE: [space.QuantileSpace(0.05, 0.95, exact=True)]}))


CHANGED = GATED + """, g2 AS (SELECT * FROM gated WHERE NOT (level='SERVICE_UNIT' AND metric='cpuUsage' AND window_start < TIMESTAMP '2024-01-16') AND NOT (level='SERVICE_TOPOLOGY' AND metric='responseTime' AND window_start >= TIMESTAMP '2024-01-16'))""" + SPACE_OF.replace("FROM gated", "FROM g2")


@query(CHANGED + f" SELECT element_id, level, metric, {BOUNDS} FROM space")
def space_after_rule_change(spark, sf_dir):
    """Rules change half-way: what is learnt stays, a new metric joins, one that is taken out keeps its bounds."""
    machines = stored(snapshot.initial_snapshot(wl.readings(spark, sf_dir), tables.fleet_metrics()), "machines")
    early, rules = F.col("window_start") < F.lit("2024-01-16").cast("timestamp"), wl.pilot_rules()
    live = pipelines.LiveSpace(spark, scratch(spark, "live"), tables.fleet_structure(spark), [r for r in rules if (r.target, r.result.name) != (UNIT, "cpuUsage")], wl.wish(spark, wl.LIMIT))
    live(machines.where(early), 0)
    live.change(rules=[r for r in rules if (r.target, r.result.name) != (TOPOLOGY, "responseTime")])
    live(machines.where(~early), 1)
    return shown(live.current())


# --- pathways ------------------------------------------------------------------------------------------------


@query(LOADED + " SELECT element_id, round(avg(CASE WHEN responseTime > 60 AND numberOfClients < 3 THEN 1.0 ELSE 0.0 END),6) \"share\", count(*) n FROM topology WHERE element_id='event_processing' AND responseTime IS NOT NULL AND numberOfClients IS NOT NULL GROUP BY 1")
def situation_share_rt_clients(spark, sf_dir):
    return shown(wl.high_response_few_clients(spark, sf_dir, 60.0, 3.0, load=True))


@query(LEVELS + " SELECT element_id, round(avg(CASE WHEN cpuUsage > 95 THEN 1.0 ELSE 0.0 END),6) over95, round(avg(CASE WHEN cpuUsage > 90 THEN 1.0 ELSE 0.0 END),6) over90, round(avg(CASE WHEN cpuUsage > 50 THEN 1.0 ELSE 0.0 END),6) over50 FROM unit WHERE element_id='data_controller' GROUP BY 1")
def situation_share_cpu(spark, sf_dir):
    u = wl.composed(spark, sf_dir).levels[UNIT].where("element_id = 'data_controller'")
    return shown(u.groupBy("element_id").agg(*[F.avg((F.col("cpuUsage") > x).cast("double")).alias(f"over{x}") for x in (95, 90, 50)]))


HISTOGRAM = LEVELS + ", b AS (SELECT element_id, CAST(floor(cpuUsage/10) AS BIGINT) bin_cpuUsage, CAST(floor(numberOfVMs) AS BIGINT) bin_numberOfVMs, count(*) hits FROM unit WHERE cpuUsage IS NOT NULL GROUP BY 1,2,3), m AS (SELECT *, hits/sum(hits) OVER (PARTITION BY element_id) r, hits-avg(hits) OVER (PARTITION BY element_id) dev FROM b), a AS (SELECT *, avg(abs(dev)) OVER (PARTITION BY element_id) aad FROM m), c AS (SELECT *, CASE WHEN dev > aad THEN 'DOMINANT' WHEN dev < -aad THEN 'RARE' ELSE 'NON-DOMINANT' END \"class\" FROM a)"
CPU_VMS = View(("cpuUsage", "numberOfVMs"))


def _histogram(spark, sf_dir):
    return pathway.HistogramPathway({"cpuUsage": 10.0}).fit(wl.pilot(spark, sf_dir).levels[UNIT], CPU_VMS)


@query(HISTOGRAM + " SELECT element_id, bin_cpuUsage, bin_numberOfVMs, hits, round(r,6) encounter_rate, round(dev,6) deviation, round(aad,6) aad, \"class\" FROM c")
def pathway_histogram_classes(spark, sf_dir):
    classes = pathway.HistogramPathway({"cpuUsage": 10.0}).fit(wl.composed(spark, sf_dir).levels[UNIT], CPU_VMS)
    return shown(classes.drop("mean_hits"))


@query(HISTOGRAM + " SELECT element_id, \"class\", count(*) groups, sum(hits)::BIGINT hits FROM c GROUP BY CUBE(element_id, \"class\")")
def cube_level_class(spark, sf_dir):
    return _histogram(spark, sf_dir).cube("element_id", "class").agg(F.count("*").alias("groups"), F.sum("hits").alias("hits"))


@query(LONG + " SELECT level, metric, count(*) n, CAST(grouping(level)*2+grouping(metric) AS BIGINT) gid FROM long GROUP BY GROUPING SETS ((level), (metric), ())")
def grouping_sets_levels(spark, sf_dir):
    long = wl.pilot(spark, sf_dir).long
    return long.groupingSets([("level",), ("metric",), ()], "level", "metric").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("gid")).select("level", "metric", "n", "gid")


def _pairs_sql(table: str, keys: str, pairs: list[tuple[str, str]]) -> str:
    one = "SELECT element_id, '{0}' x, '{1}' y, count(*) n, corr({0},{1}) c, regr_slope({1},{0}) s, regr_intercept({1},{0}) i, regr_r2({1},{0}) r FROM {2} WHERE {0} IS NOT NULL AND {1} IS NOT NULL {3} GROUP BY 1"
    return " UNION ALL ".join(one.format(x, y, table, keys) for x, y in pairs)


EP = "AND element_id='event_processing'"


def _event_processing(spark, sf_dir, load=True):
    return wl.pilot(spark, sf_dir, load).levels[TOPOLOGY].where("element_id = 'event_processing'")


@query(LOADED + f" SELECT element_id, x, y, n, round(c,3) corr, round(s,3) slope, round(i,3) intercept, round(r,3) r2 FROM ({_pairs_sql('topology', EP, [('numberOfClients', 'costPerHour'), ('numberOfClients', 'throughput'), ('costPerHour', 'throughput')])})")
def pathway_linear_relation(spark, sf_dir):
    return shown(pathway.LinearPathway().fit(_event_processing(spark, sf_dir), View(("numberOfClients", "costPerHour", "throughput"))), 3)


@query(LOADED + f", p AS ({_pairs_sql('topology', EP, [('numberOfClients', 'costPerHour'), ('numberOfClients', 'numberOfVMs'), ('costPerHour', 'numberOfVMs')])}), d AS (SELECT * FROM (VALUES ('numberOfClients','quality'),('costPerHour','cost'),('numberOfVMs','resource')) t(m, dim)) SELECT element_id, x, y, a.dim x_dim, b.dim y_dim, round(c,3) corr, row_number() OVER (PARTITION BY element_id ORDER BY round(abs(c),9) DESC, x, y) strength FROM p JOIN d a ON a.m=x JOIN d b ON b.m=y WHERE a.dim <> b.dim AND c IS NOT NULL")
def dependency_pairs(spark, sf_dir):
    dims = {"numberOfClients": "quality", "costPerHour": "cost", "numberOfVMs": "resource"}
    rows = pathway.dependency_pairs(_event_processing(spark, sf_dir), View(("numberOfClients", "costPerHour", "numberOfVMs")), dims)
    return shown(rows.select("element_id", "x", "y", "x_dim", "y_dim", "corr", "strength"), 3)


STATES = GATED + ", t AS (SELECT 'pilot' element_id, verdict state, lead(verdict) OVER (ORDER BY window_start) next_state FROM verdict), c AS (SELECT element_id, state, next_state, count(*) n FROM t WHERE next_state IS NOT NULL GROUP BY 1,2,3)"


def _transitions(spark, sf_dir):
    return pathway.transitions(wl.verdicts(spark, sf_dir).select(F.lit("pilot").alias("element_id"), "window_start", F.col("verdict").alias("state")))


@query(STATES + " SELECT *, round(n/sum(n) OVER (PARTITION BY element_id, state),6) rate FROM c")
def pathway_transitions(spark, sf_dir):
    return shown(_transitions(spark, sf_dir))


@query(STATES + " SELECT element_id, state, next_state, n FROM (SELECT *, row_number() OVER (PARTITION BY element_id, state ORDER BY n DESC, next_state) r FROM c) WHERE r=1")
def pathway_next_class(spark, sf_dir):
    return shown(pathway.next_state(_transitions(spark, sf_dir)).drop("rate"))


@query(LEVELS + ", l AS (SELECT *, lag(numberOfVMs, 2) OVER (PARTITION BY element_id ORDER BY window_start) p FROM unit) SELECT element_id, count(*) n, round(corr(p, cpuUsage),3) corr FROM l WHERE p IS NOT NULL AND cpuUsage IS NOT NULL GROUP BY 1")
def pathway_lag(spark, sf_dir):
    return shown(pathway.lagged(wl.pilot(spark, sf_dir).levels[UNIT], "numberOfVMs", "cpuUsage", 2), 3)


CLASS_STEPS = HISTOGRAM + """, u AS (SELECT unit.element_id, window_start, "class" state FROM unit JOIN c ON unit.element_id=c.element_id AND CAST(floor(unit.cpuUsage/10) AS BIGINT)=bin_cpuUsage AND CAST(floor(unit.numberOfVMs) AS BIGINT)=bin_numberOfVMs), st AS (SELECT element_id, window_start, state, lead(state) OVER (PARTITION BY element_id ORDER BY window_start) next_state FROM u),
tr AS (SELECT element_id, state, next_state, count(*) n FROM st WHERE next_state IS NOT NULL GROUP BY 1,2,3), nx AS (SELECT element_id, state, next_state AS "expected" FROM (SELECT *, row_number() OVER (PARTITION BY element_id, state ORDER BY n DESC, next_state) r FROM tr) WHERE r=1)"""


def _class_states(spark, sf_dir):
    """Each snapshot of a unit with the class of its situation."""
    exact, wide = pathway.HistogramPathway({"cpuUsage": 10.0}), wl.pilot(spark, sf_dir).levels[UNIT]
    bins = ["element_id", "bin_cpuUsage", "bin_numberOfVMs"]
    classes = exact.fit(wide, CPU_VMS).select(*bins, F.col("class").alias("state"))
    return exact.bins(wide, CPU_VMS).join(classes, bins).select("element_id", "window_start", "state")


@query(CLASS_STEPS + " SELECT element_id, state, next_state, n, round(n/sum(n) OVER (PARTITION BY element_id, state),6) rate FROM tr")
def pathway_class_transitions(spark, sf_dir):
    """How dominant, non-dominant and rare situations follow each other."""
    return shown(pathway.transitions(_class_states(spark, sf_dir)))


@query(CLASS_STEPS + " SELECT element_id, count(*) steps, count(*) FILTER (WHERE next_state = expected) foreseen FROM st JOIN nx USING (element_id, state) WHERE next_state IS NOT NULL GROUP BY 1")
def pathway_foreseen_classes(spark, sf_dir):
    """How often the likeliest next class is the one that comes."""
    states = _class_states(spark, sf_dir)
    return shown(pathway.foresee(states, pathway.transitions(states)).where("next_state IS NOT NULL").groupBy("element_id").agg(F.count("*").alias("steps"), F.count_if(F.col("next_state") == F.col("expected")).alias("foreseen")))


@query()
def som_group_transitions(spark, sf_dir):
    """How the groups of a learnt map follow each other."""
    rows = View(("numberOfClients", "costPerHour")).vectors(_event_processing(spark, sf_dir))
    states = som.predict(rows, som.SomPathway().fit(rows)).select("element_id", "window_start", F.col("group_id").cast("string").alias("state"))
    return shown(pathway.transitions(states))


def _digest(df):
    return shown(df.select("element_id", "group_id", "centroid", F.size("members").alias("cells"), "hits", "encounter_rate", "deviation", "aad", "class"))


@query()
def som_service_cost(spark, sf_dir):
    return _digest(wl.service_pathway(spark, sf_dir, load=True))


@query()
def som_event_processing(spark, sf_dir):
    return _digest(wl.topology_pathway(spark, sf_dir, load=True))


@query()
def som_data_controller(spark, sf_dir):
    return _digest(wl.unit_pathway(spark, sf_dir, load=True))


@query()
def som_random_init(spark, sf_dir):
    rows = View(("costPerClientHour",)).vectors(wl.composed(spark, sf_dir, True).levels[SERVICE])
    return _digest(som.SomPathway(init="random").fit(rows))


@query()
def som_batch(spark, sf_dir):
    rows = stored(View(("numberOfClients", "costPerHour")).vectors(wl.pilot(spark, sf_dir, True).levels[SERVICE]), "vectors")
    weights = som.BatchSomPathway(epochs=3).fit(rows, 2)
    counted = som.assign(rows, weights.tolist()).groupBy("element_id", F.col("cell").alias("group_id")).agg(F.count("*").alias("hits"), F.avg("distance").alias("distance"))
    return shown(encounter_table(counted, "hits", ["element_id"]))


@query()
def som_embeddings_purity(spark, sf_dir):
    """Vectors of one element alone: the batch map, as the exact one would learn them all in one task."""
    rows = stored(tables.embedding_snapshots(spark, sf_dir), "vectors")
    cells = som.BatchSomPathway(epochs=8).fit(rows, 64).tolist()  # 100 cells
    return shown(som.som_quality(rows, cells, 10, "label"))


@query("""WITH c AS (SELECT i, i // 10 y, i % 10 x FROM range(100) t(i)), p AS (SELECT a.i winner, b.i cell, greatest(abs(a.y-b.y), abs(a.x-b.x)) ring FROM c a, c b), n AS (SELECT *, count(*) OVER (PARTITION BY winner, ring) k FROM p)
SELECT winner, cell, CAST(ring AS BIGINT) ring, round(CASE WHEN ring=0 THEN 1.0 ELSE 1.0/ring/ring/k END,6) pull FROM n WHERE ring <= 2""")
def som_ring_table(spark, sf_dir):
    pull = som.ring_weights()
    rows = [(int(w), int(c), int(max(abs(w // 10 - c // 10), abs(w % 10 - c % 10))), round(float(pull[w, c]), 6)) for w in range(100) for c in range(100) if pull[w, c] > 0]
    return spark.createDataFrame(rows, "winner long, cell long, ring long, pull double")


CODES = [[2.0, 20.0], [5.0, 40.0], [8.0, 60.0], [12.0, 80.0]]
CODE_SQL = "(VALUES " + ",".join(f"({i}, {float(a)}::DOUBLE, {float(b)}::DOUBLE)" for i, (a, b) in enumerate(CODES)) + ") t(cell, a, b)"


@query(LEVELS + f", d AS (SELECT window_start, cell, sqrt((numberOfClients-a)*(numberOfClients-a) + (responseTime-b)*(responseTime-b)) d FROM topology, {CODE_SQL} WHERE element_id='event_processing' AND numberOfClients IS NOT NULL AND responseTime IS NOT NULL), r AS (SELECT *, row_number() OVER (PARTITION BY window_start ORDER BY d, cell) k FROM d) SELECT window_start, CAST(cell AS BIGINT) cell, round(d,6) distance FROM r WHERE k=1")
def som_assign_fixed_codebook(spark, sf_dir):
    rows = View(("numberOfClients", "responseTime")).vectors(wl.composed(spark, sf_dir).levels[TOPOLOGY].where("element_id = 'event_processing'"))
    return shown(som.assign(rows, CODES).select("window_start", "cell", "distance"))


@query("WITH c AS (SELECT event_type, count(*) hits FROM events GROUP BY 1), m AS (SELECT *, hits-avg(hits) OVER () dev FROM c), a AS (SELECT *, avg(abs(dev)) OVER () aad FROM m) SELECT event_type, hits, round(dev,6) deviation, round(aad,6) aad, CASE WHEN dev > aad THEN 'DOMINANT' WHEN dev < -aad THEN 'RARE' ELSE 'NON-DOMINANT' END \"class\" FROM a")
def aad_classes_on_counts(spark, sf_dir):
    counted = tables.load_table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("hits")).withColumn("all", F.lit(1))
    return shown(encounter_table(counted, "hits", ["all"]).select("event_type", "hits", "deviation", "aad", "class"))


@query("WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) v FROM embeddings), z AS (SELECT v c FROM e WHERE vec_id = 0) SELECT vec_id, round(sqrt(list_sum(list_transform(range(1,65), lambda i: (v[i]-c[i])*(v[i]-c[i])))),3) l2, round(list_sum(list_transform(range(1,65), lambda i: abs(v[i]-c[i]))),3) l1 FROM e, z")
def vector_distance_scalars(spark, sf_dir):
    rows = tables.load_table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    zero = F.broadcast(rows.where("vec_id = 0").select(F.col("v").alias("c")))  # one row
    return shown(rows.join(zero).select("vec_id", distance(F.col("v"), F.col("c")).alias("l2"), distance(F.col("v"), F.col("c"), "l1").alias("l1")), 3)


FINER = HISTOGRAM.replace("CASE WHEN dev > aad THEN 'DOMINANT' WHEN dev < -aad THEN 'RARE'", "CASE WHEN dev > 2*aad THEN 'DOMINANT-2' WHEN dev < -2*aad THEN 'RARE-2' WHEN dev > aad THEN 'DOMINANT-1' WHEN dev < -aad THEN 'RARE-1'")


@query(FINER + " SELECT element_id, bin_cpuUsage, bin_numberOfVMs, hits, \"class\" FROM c")
def pathway_finer_classes(spark, sf_dir):
    """Classes by more than one multiple of the average absolute deviation."""
    fine = pathway.HistogramPathway({"cpuUsage": 10.0}, (1.0, 2.0)).fit(wl.composed(spark, sf_dir).levels[UNIT], CPU_VMS)
    return fine.select("element_id", "bin_cpuUsage", "bin_numberOfVMs", "hits", "class")


@query(HISTOGRAM + " SELECT 'SERVICE_UNIT' level, 'histogram' \"function\", element_id, count(*) n FROM c GROUP BY 3 UNION ALL SELECT 'SERVICE_UNIT', 'relation', element_id, 1 FROM unit GROUP BY 3 UNION ALL SELECT 'SERVICE_TOPOLOGY', 'relation', element_id, 3 FROM topology GROUP BY 3")
def pathways_registered(spark, sf_dir):
    """Every pathway function registered for a level, over all elements of that level."""
    linear = pathway.LinearPathway()
    functions = {UNIT: [("histogram", pathway.HistogramPathway({"cpuUsage": 10.0}), CPU_VMS), ("relation", linear, CPU_VMS)], TOPOLOGY: [("relation", linear, View(("numberOfVMs", "costPerHour", "throughput")))]}
    return pathway.evaluate_pathways(wl.pilot(spark, sf_dir).levels, functions).groupBy("level", "function", "element_id").agg(F.count("*").alias("n"))


@query(LEVELS + " SELECT 'SERVICE' level, 'map' \"function\", 'pilot' element_id, CAST(count(*) AS BIGINT) hits FROM service WHERE costPerClientHour IS NOT NULL UNION ALL SELECT 'SERVICE_TOPOLOGY', 'map', element_id, count(*) FROM topology GROUP BY 3 UNION ALL SELECT 'SERVICE_UNIT', 'map', element_id, count(*) FROM unit GROUP BY 3 UNION ALL SELECT 'SERVICE_UNIT', 'histogram', element_id, count(*) FROM unit WHERE cpuUsage IS NOT NULL GROUP BY 3 UNION ALL SELECT 'VIRTUAL_CLUSTER', 'map', element_id, count(*) FROM cluster GROUP BY 3")
def pathways_of_all_levels(spark, sf_dir):
    """Maps and histograms registered from the clusters up to the service; every snapshot is in one group of each."""
    learn = som.MapPathway(som.SomPathway())
    functions = {SERVICE: [("map", learn, View(("costPerClientHour",)))], TOPOLOGY: [("map", learn, View(("numberOfVMs", "costPerHour")))], UNIT: [("map", learn, CPU_VMS), ("histogram", pathway.HistogramPathway({"cpuUsage": 10.0}), CPU_VMS)], CLUSTER: [("map", learn, View(("cpuUsage",)))]}
    rows = pathway.evaluate_pathways(wl.pilot(spark, sf_dir).levels, functions)
    return rows.groupBy("level", "function", "element_id").agg(F.sum(F.get_json_object("row", "$.hits").cast("long")).alias("hits"))


@query(LEVELS + ", s AS (SELECT element_id, min(cpuUsage) a, max(cpuUsage) b FROM unit GROUP BY 1) SELECT window_start, element_id, round(CASE WHEN b = a THEN 0 ELSE (cpuUsage-a)/(b-a) END,6) cpu_minmax FROM unit JOIN s USING (element_id) WHERE cpuUsage IS NOT NULL")
def view_minmax(spark, sf_dir):
    rows = View(("cpuUsage",), "minmax").vectors(wl.pilot(spark, sf_dir).levels[UNIT])
    return shown(rows.select("window_start", "element_id", F.col("vector")[0].alias("cpu_minmax")))


@query(LEVELS + ", s AS (SELECT element_id, avg(numberOfVMs) m, stddev_pop(numberOfVMs) d FROM unit GROUP BY 1) SELECT window_start, element_id, round(CASE WHEN d = 0 THEN 0 ELSE (numberOfVMs-m)/d END,6) vms_zscore FROM unit JOIN s USING (element_id) WHERE numberOfVMs IS NOT NULL")
def view_zscore(spark, sf_dir):
    rows = View(("numberOfVMs",), "zscore").vectors(wl.pilot(spark, sf_dir).levels[UNIT])
    return shown(rows.select("window_start", "element_id", F.col("vector")[0].alias("vms_zscore")))


@query()
def pathway_kmeans(spark, sf_dir):
    """A control for the map: k-means groups of the same view with the same classes."""
    return shown(pathway.KMeansPathway(k=6).fit(_event_processing(spark, sf_dir), View(("numberOfClients", "costPerHour"))))


@query()
def som_chunked_merge(spark, sf_dir):
    """Maps of the weeks of each topology as one set of groups."""
    rows = View(("costPerHour",)).vectors(wl.composed(spark, sf_dir, True).levels[TOPOLOGY])
    return _digest(som.SomPathway().chunked(rows, F.date_trunc("week", "window_start"), 0.05))


@query()
def som_predict_topology(spark, sf_dir):
    """Group, class and distance of every snapshot under the learnt map."""
    rows = View(("numberOfClients", "costPerHour")).vectors(_event_processing(spark, sf_dir))
    return shown(som.predict(rows, som.SomPathway().fit(rows)))


@query()
def som_order_sensitivity(spark, sf_dir):
    """The map learns in time order; what the opposite order would give: groups, the largest rate, the mean distance."""
    rows = View(("numberOfClients", "costPerHour")).vectors(_event_processing(spark, sf_dir)).withColumn("backwards", -F.unix_seconds("window_start"))
    parts = []
    for order in ("window_start", "backwards"):
        path = stored(som.SomPathway().fit(rows, order), "pathway")
        far = som.predict(rows, path).agg(F.avg("distance").alias("mean_distance"))  # one row, as the next
        sizes = path.agg(F.count("*").alias("groups"), F.max("encounter_rate").alias("top_rate"), F.count_if(F.col("class") == "DOMINANT").alias("dominant"))
        parts.append(sizes.join(F.broadcast(far)).withColumn("learnt_in", F.lit(order)))
    return shown(parts[0].unionByName(parts[1]))


@query()
def som_histogram_agreement(spark, sf_dir):
    """How the map's classes of snapshots compare with those of the exact histogram."""
    view = View(("numberOfClients", "costPerHour"))
    exact = pathway.HistogramPathway({"numberOfClients": 5.0, "costPerHour": 0.48})
    wide = _event_processing(spark, sf_dir)
    rows = view.vectors(wide)
    by_map = som.predict(rows, som.SomPathway().fit(rows)).select("window_start", "element_id", F.col("class").alias("map_class"))
    bins = ["element_id", "bin_numberOfClients", "bin_costPerHour"]
    by_bin = exact.bins(wide, view).join(broadcast_checked(exact.fit(wide, view).select(*bins, F.col("class").alias("histogram_class"))), bins)
    both = by_map.join(by_bin.select("window_start", "element_id", "histogram_class"), ["window_start", "element_id"])
    return both.groupBy("element_id", "map_class", "histogram_class").agg(F.count("*").alias("n"))


# --- load, baselines, further mappings -----------------------------------------------------------------------


@query(LOADED + " SELECT window_start, count(*) requests, CAST(sum(1 + k % 10) AS BIGINT) operations FROM ev GROUP BY 1")
def gaussian_load(spark, sf_dir):
    return shown(wl.readings(spark, sf_dir, load=True).groupBy("window_start").agg(F.count("*").alias("requests"), F.sum(1 + F.col("k") % 10).cast("long").alias("operations")))


@query(LOADED + " SELECT window_start, numberOfClients clients, CAST(4.8 AS DOUBLE) static_cost, round(costPerHour,6) elastic_cost, round(4.8/numberOfClients,6) static_cost_client, round(costPerHour/numberOfClients,6) elastic_cost_client, numberOfClients > 8 overload FROM service WHERE numberOfClients IS NOT NULL")
def static_vs_elastic(spark, sf_dir):
    return shown(wl.static_vs_elastic(spark, sf_dir))


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE level='VM'")
def baseline_vm_only(spark, sf_dir):
    return shown(baselines.vm_only(wl.gated(spark, sf_dir)))


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE level='SERVICE'")
def baseline_service_only(spark, sf_dir):
    return shown(baselines.service_only(wl.gated(spark, sf_dir)))


@query(SPACE + f" SELECT element_id, level, metric, {BOUNDS} FROM space WHERE metric IN ('numberOfVMs','cpuUsage','activeConnections','operations')")
def baseline_resource_only(spark, sf_dir):
    return shown(baselines.resource_only(wl.gated(spark, sf_dir)))


CONTROL_VIEW = LOADED + CONTROLS


@query(CONTROL_VIEW)
def baseline_views_compared(spark, sf_dir):
    """How many metrics each view can bound, and how many bounds bind."""
    g = wl.gated(spark, sf_dir, wl.LOAD_LIMIT, load=True)
    learnt = space.MinMaxSpace().fit(g)
    kind = F.when(F.col("level") == VM, "machines").when(F.col("level") == SERVICE, "service").otherwise("layers")
    return learnt.groupBy(kind.alias("view")).agg(F.count("*").alias("metrics"), F.count_if("lower_binds").alias("lower_bind"), F.count_if("upper_binds").alias("upper_bind"))


@query("WITH t AS (SELECT lang element_id, doc_id // 50 tick, avg(quality::DOUBLE) q FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1,2) SELECT element_id, count(*) FILTER (WHERE q >= 0.9) n_in, count(*) FILTER (WHERE q < 0.9) n_out, count(*) FILTER (WHERE q IS NULL) n_unknown FROM t GROUP BY 1")
def quality_requirement_missing(spark, sf_dir):
    from .functions.expressions import inside_expr

    ok = inside_expr(F.col("quality"), F.lit(0.9), F.lit(None).cast("double"))
    rows = tables.quality_ticks(spark, sf_dir).withColumn("ok", ok)
    return rows.groupBy("element_id").agg(F.count_if("ok").alias("n_in"), F.count_if(~F.col("ok")).alias("n_out"), F.count_if(F.col("ok").isNull()).alias("n_unknown"))


@query(LEVELS + ", s AS (SELECT window_start, cpuUsage FROM unit WHERE element_id='data_node' AND extract(hour FROM window_start) % 6 = 0) SELECT u.window_start, (SELECT round(arg_max(cpuUsage, s.window_start),6) FROM s WHERE s.window_start <= u.window_start AND epoch(u.window_start)-epoch(s.window_start) <= 43200) slow_cpu FROM unit u WHERE element_id='data_controller'")
def asof_last_value(spark, sf_dir):
    unit = wl.pilot(spark, sf_dir).levels[UNIT]
    left = unit.where("element_id = 'data_controller'").select(F.lit("pilot").alias("k"), "window_start")
    right = unit.where("element_id = 'data_node' AND hour(window_start) % 6 = 0").select(F.lit("pilot").alias("k"), "window_start", F.col("cpuUsage").alias("slow_cpu"))
    return shown(joins.as_of_join(left, right, "k", "window_start", "slow_cpu", 43200).drop("k"))


@query(SUPPLY + ", v AS (SELECT window_start, costPerClient <= 0.006 ok FROM s WHERE level='SERVICE') SELECT element_id, level, round(min(clients) FILTER (WHERE ok),6) clients_lower, round(max(clients) FILTER (WHERE ok),6) clients_upper, min(clients) seen_lower, max(clients) seen_upper FROM s JOIN v USING (window_start) WHERE level IN ('SERVICE_TOPOLOGY','SERVICE_UNIT','SERVICE') GROUP BY 1,2")
def supply_space_region(spark, sf_dir):
    rows = wl.supply_space(spark, sf_dir, 0.006).where((F.col("level") != VM) & (F.col("metric") == "clients"))
    return shown(rows.select("element_id", "level", F.col("lower").alias("clients_lower"), F.col("upper").alias("clients_upper"), "seen_lower", "seen_upper"))


@query(SPACE + " SELECT g.window_start, g.element_id, g.metric, round(g.\"value\",6) \"value\", verdict, round(s.lower,6) \"lower\", round(s.upper,6) \"upper\", (s.lower IS NULL OR g.\"value\" >= s.lower) AND (s.upper IS NULL OR g.\"value\" <= s.upper) inside FROM gated g JOIN space s ON g.element_id=s.element_id AND g.level=s.level AND g.metric=s.metric WHERE g.level='SERVICE_TOPOLOGY'")
def space_series_topology(spark, sf_dir):
    """All values of the topologies with the bounds learnt for them, over all time."""
    g = wl.gated(spark, sf_dir).where(F.col("level") == TOPOLOGY)
    rows = space.series(g, space.MinMaxSpace().fit(g))
    return shown(rows.select("window_start", "element_id", "metric", "value", "verdict", "lower", "upper", "inside"))


@query("SELECT i step, CAST(round(50.0::DOUBLE + 300.0::DOUBLE * exp(-(i - 360.0::DOUBLE) * (i - 360.0::DOUBLE) / 28800.0::DOUBLE)) AS DOUBLE) clients FROM range(720) t(i)")
def synthetic_load_curve(spark, sf_dir):
    return shown(tables.synthetic_load(spark).select("step", "clients"))


# --- joins, sets, windows, scalars ---------------------------------------------------------------------------


SEEN = FLEET + ", seen AS (SELECT element_id, 'VM' level FROM vm UNION SELECT parent_id, 'SERVICE_UNIT' FROM vm UNION SELECT topology, 'SERVICE_TOPOLOGY' FROM vm UNION SELECT 'pilot', 'SERVICE' FROM vm)"


@query(SEEN + " SELECT element_id, level FROM seen WHERE element_id IN ('pilot', 'event_worker')")
def elements_with_requirement(spark, sf_dir):
    return wl.seen_elements(spark, sf_dir).join(space.requirements(spark, *TWO), "element_id", "left_semi").select("element_id", "level")


@query(SEEN + " SELECT t element_id FROM (VALUES ('cache'), ('event_worker')) v(t) WHERE t NOT IN (SELECT element_id FROM seen)")
def rule_targets_missing(spark, sf_dir):
    named = spark.createDataFrame([("cache",), ("event_worker",)], "element_id string")
    return named.join(wl.seen_elements(spark, sf_dir), "element_id", "left_anti")


@query(LONG + ", m AS (SELECT DISTINCT level, metric FROM long), u AS (SELECT metric FROM m WHERE level='SERVICE_UNIT'), t AS (SELECT metric FROM m WHERE level='SERVICE_TOPOLOGY') SELECT 'kept' change, metric FROM (SELECT metric FROM u INTERSECT SELECT metric FROM t) UNION ALL SELECT 'dropped', metric FROM (SELECT metric FROM u EXCEPT SELECT metric FROM t) UNION ALL SELECT 'all', metric FROM (SELECT metric FROM u UNION SELECT metric FROM t)")
def metric_set_change(spark, sf_dir):
    names = wl.pilot(spark, sf_dir).long.select("level", "metric").distinct()
    u, t = (names.where(F.col("level") == x).select("metric") for x in (UNIT, TOPOLOGY))
    say = lambda df, word: df.select(F.lit(word).alias("change"), "metric")
    return say(u.intersect(t), "kept").unionByName(say(u.exceptAll(t), "dropped")).unionByName(say(u.union(t).distinct(), "all"))


@query(LONG + ", n AS (SELECT window_start, element_id, sum(\"value\") FILTER (WHERE metric='costPerHour') c, count(*) FILTER (WHERE metric IN ('numberOfVMs','cpuUsage','activeConnections','operations')) r, count(*) FILTER (WHERE metric IN ('numberOfClients','throughput','responseTime','writeLatency')) q FROM long GROUP BY 1,2) SELECT window_start, element_id, round(c,6) cost_per_hour, r n_resource, q n_quality FROM n")
def snapshot_maps_nested(spark, sf_dir):
    rows = snapshot.nested(wl.pilot(spark, sf_dir).long)
    return shown(rows.select("window_start", "element_id", F.try_element_at("cost", F.lit("costPerHour")).alias("cost_per_hour"), F.size("resource").cast("long").alias("n_resource"), F.size("quality").cast("long").alias("n_quality")))


@query(LEVELS + " SELECT window_start, element_id, round(avg(cpuUsage) OVER (PARTITION BY element_id ORDER BY window_start ROWS 5 PRECEDING),6) moving FROM unit")
def window_moving_average(spark, sf_dir):
    w = Window.partitionBy("element_id").orderBy("window_start").rowsBetween(-5, 0)
    return shown(wl.pilot(spark, sf_dir).levels[UNIT].select("window_start", "element_id", F.avg("cpuUsage").over(w).alias("moving")))


@query(LEVELS + " SELECT window_start, element_id, rank() OVER x rnk, dense_rank() OVER x dense FROM unit WINDOW x AS (PARTITION BY window_start ORDER BY numberOfVMs DESC)")
def window_ranking(spark, sf_dir):
    w = Window.partitionBy("window_start").orderBy(F.desc("numberOfVMs"))
    return shown(wl.pilot(spark, sf_dir).levels[UNIT].select("window_start", "element_id", F.rank().over(w).alias("rnk"), F.dense_rank().over(w).alias("dense")))


@query("SELECT date_trunc('hour', ts) window_start, count(DISTINCT user_id) clients FROM events GROUP BY 1")
def clients_distinct_exact(spark, sf_dir):
    return shown(wl.readings(spark, sf_dir).groupBy("window_start").agg(F.count_distinct("user_id").alias("clients")))


@query("SELECT date_trunc('hour', ts) window_start, count(DISTINCT user_id) clients, TRUE near FROM events GROUP BY 1")
def clients_hll(spark, sf_dir):
    """Sketches per machine, united per window: distinct counts that merge over levels, within 5 % or one of the exact ones."""
    rows = wl.readings(spark, sf_dir)
    united = rows.groupBy("window_start", "element_id").agg(F.hll_sketch_agg("user_id").alias("s")).groupBy("window_start").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("sketched"))
    exact = rows.groupBy("window_start").agg(F.count_distinct("user_id").alias("clients"))
    near = F.abs(F.col("sketched") - F.col("clients")) <= F.greatest(F.lit(1.0), 0.05 * F.col("clients"))
    return shown(united.join(exact, "window_start").select("window_start", "clients", near.alias("near")))


@query("SELECT event_type, count(*) n, min(CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT)) lo, max(CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT)) hi FROM events GROUP BY 1")
def props_json_fields(spark, sf_dir):
    k = F.try_variant_get(F.parse_json("props"), "$.k", "bigint")
    return tables.load_table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.min(k).alias("lo"), F.max(k).alias("hi"))


@query("SELECT role element_id, count(*) n, round(avg(len),6) mean_length, max(step) longest FROM (SELECT role, length(text) len, count(*) OVER (PARTITION BY role, conv_id) step FROM conversations) GROUP BY 1")
def conversation_sequences(spark, sf_dir):
    rows = tables.conversation_lengths(spark, sf_dir).withColumn("step", F.count("*").over(Window.partitionBy("element_id", "conv_id")))
    return shown(rows.groupBy("element_id").agg(F.count("*").alias("n"), F.avg("length").alias("mean_length"), F.max("step").alias("longest")))


PERIODS = [("event_worker", "2024-01-01", "2024-01-10", 0.12), ("event_worker", "2024-01-10", None, 0.10), ("data_node", "2024-01-05", "2024-01-20", 0.15), ("data_node", "2024-01-15", None, 0.05)]
PERIOD_SQL = "(VALUES " + ",".join(f"('{e}', TIMESTAMP '{a}', {f'TIMESTAMP {b!r}' if b else 'CAST(NULL AS TIMESTAMP)'}, {p}::DOUBLE)" for e, a, b, p in PERIODS) + ") p(element_id, valid_from, valid_to, price)"


@query(LEVELS + f" SELECT u.element_id, valid_from, count(*) windows, round(sum(numberOfVMs*price),6) cost FROM unit u JOIN {PERIOD_SQL} ON u.element_id=p.element_id AND window_start >= valid_from AND (valid_to IS NULL OR window_start < valid_to) GROUP BY 1,2")
def interval_join_prices(spark, sf_dir):
    """Prices that hold for a while (periods may overlap), joined with the windows inside."""
    periods = spark.createDataFrame(PERIODS, "element_id string, f string, t string, price double").select("element_id", F.col("f").cast("timestamp").alias("valid_from"), F.col("t").cast("timestamp").alias("valid_to"), "price")
    unit = wl.pilot(spark, sf_dir).levels[UNIT].select("element_id", "window_start", "numberOfVMs")
    rows = joins.interval_join(unit, periods, "element_id", "window_start", "valid_from", "valid_to")
    return shown(rows.groupBy("element_id", "valid_from").agg(F.count("*").alias("windows"), F.sum(F.col("numberOfVMs") * F.col("price")).alias("cost")))


@query(LEVELS + " SELECT element_id, window_start, cpuUsage FROM (SELECT element_id, window_start, round(cpuUsage,6) cpuUsage, row_number() OVER (PARTITION BY element_id ORDER BY window_start DESC) r FROM unit) WHERE r <= 3")
def lateral_latest_readings(spark, sf_dir):
    """The last three windows of every unit, by a lateral join."""
    unit = wl.pilot(spark, sf_dir).levels[UNIT]
    names = tables.fleet_structure(spark).where(F.col("level") == UNIT).select(F.col("element_id").alias("unit_id"))
    last = unit.where(F.col("element_id") == F.col("unit_id").outer()).select("element_id", "window_start", "cpuUsage").orderBy(F.desc("window_start")).limit(3)
    return shown(names.lateralJoin(last).drop("unit_id"))


# --- streams -------------------------------------------------------------------------------------------------


@query(FLEET + " SELECT window_start, element_id, TRUE clients_near, throughput, operations, round(sv,6) sum_value, round(cpuUsage,6) cpuUsage FROM vm")
def stream_snapshot_parity(spark, sf_dir):
    """Machine snapshots from a stream of files, open windows too; equal to those of the batch, clients to the last one."""
    stream = pipelines.stream_client_rows(pipelines.stream_events(spark, f"{sf_dir}/events.parquet"))
    rows = pipelines.totals_of(pipelines.latest(pipelines.run_to_table(stream, "clients"), ["window_start", "element_id", "user_id"]))
    exact = wl.readings(spark, sf_dir).groupBy("window_start", "element_id").agg(F.count_distinct("user_id").alias("clients"))
    near = F.col("activeConnections") == F.col("clients")
    return shown(rows.join(exact, ["window_start", "element_id"], "left").withColumn("clients_near", F.coalesce(near, F.lit(False))).drop("activeConnections", "clients"))


def _live(spark, sf_dir, limit: float) -> pipelines.LiveSpace:
    """The space learnt from raw events as they come: windows close, are composed, gated and merged batch by batch."""
    base = scratch(spark, "live")
    live = pipelines.LiveSpace(spark, base, tables.fleet_structure(spark), wl.pilot_rules(), wl.wish(spark, limit))
    pipelines.run_space(pipelines.stream_client_rows(pipelines.stream_events(spark, f"{sf_dir}/events.parquet")), live, f"{base}/checkpoint")
    return live


@query(CLOSED + " SELECT window_start, element_id, activeConnections, throughput, operations, round(responseTime,6) responseTime, round(cpuUsage,6) cpuUsage FROM vm")
def stream_closed_windows(spark, sf_dir):
    """Machine windows that the watermark has closed, with exact counts of clients."""
    clients = pipelines.stream_client_rows(pipelines.stream_events(spark, f"{sf_dir}/events.parquet"))
    rows = pipelines.machines_of(pipelines.run_to_table(clients, "clients", "append"))
    return shown(rows.drop("writeLatency"))


@query(CLOSED_SPACE[0.75] + f" SELECT element_id, level, metric, {BOUNDS} FROM space")
def stream_space_parity(spark, sf_dir):
    """The space of all levels from raw events, equal to that of the batch over the windows that are closed."""
    return shown(_live(spark, sf_dir, 0.75).current())


@query(CLOSED_SPACE[0.75] + " SELECT window_start, 'pilot.costPerClientHour' req_id, 'upper' side, round(any_value(costPerClientHour),6) \"value\", count(*) metrics FROM gated JOIN service USING (window_start) WHERE verdict='out' GROUP BY 1")
def stream_rejected_snapshots(spark, sf_dir):
    """The windows that break a requirement, as the live space has stored them."""
    rows = _live(spark, sf_dir, 0.75).failing().withColumn("f", F.explode("failed"))
    return shown(rows.select("window_start", "f.req_id", "f.side", "f.value", "metrics"))


@query(CLOSED_SPACE[0.55] + f" SELECT element_id, level, metric, {BOUNDS} FROM space")
def stream_space_requirement_change(spark, sf_dir):
    """A requirement changes after the fact: the space is computed anew from the kept windows."""
    live = _live(spark, sf_dir, 0.75)
    live.change(reqs=wl.wish(spark, 0.55))
    return shown(live.current())


@query(LEVELS + " SELECT element_id, count(*) n, count(*) hits FROM topology WHERE costPerHour IS NOT NULL GROUP BY 1")
def stream_som_state(spark, sf_dir):
    """A map as state of a stream; its hits after the last micro-batch."""
    rows = View(("costPerHour",)).vectors(wl.pilot(spark, sf_dir).levels[TOPOLOGY])
    closed = stored(rows, "vectors", files=1)
    stream = spark.readStream.schema(closed.schema).parquet(closed.inputFiles()[0].rpartition("/")[0])
    last = pipelines.latest(pipelines.run_to_table(pipelines.stream_som(stream), "som"), ["element_id"])
    return last.select("element_id", "n", F.aggregate("hits", F.lit(0).cast("long"), lambda s, x: s + x).alias("hits"))


def _closed(df: DataFrame, name: str, files: int = 1) -> DataFrame:
    """A written table as a stream of its files."""
    table = stored(df, name, files=files)
    return df.sparkSession.readStream.schema(table.schema).parquet(table.inputFiles()[0].rpartition("/")[0])


@query(GATED + """, ok AS (SELECT window_start t, lag(window_start) OVER (ORDER BY window_start) p FROM verdict WHERE verdict='in'), r AS (SELECT t, sum(CASE WHEN p IS NULL OR epoch(t)-epoch(p) > 5400 THEN 1 ELSE 0 END) OVER (ORDER BY t) run FROM ok), runs AS (SELECT min(t) run_start, max(t) + INTERVAL 90 MINUTES run_end, count(*) AS "length" FROM r GROUP BY run)
SELECT 'pilot' element_id, run_start, run_end, "length" FROM runs WHERE run_end <= (SELECT max(t) - INTERVAL 2 HOURS FROM ok)""")
def stream_elastic_sessions(spark, sf_dir):
    """Runs of compliance as session windows of a stream: those that the watermark has closed."""
    judged = wl.verdicts(spark, sf_dir).select(F.lit("pilot").alias("element_id"), "window_start", "verdict")
    rows = pipelines.run_to_table(pipelines.sessions(_closed(judged, "verdicts")), "sessions", "append")
    return shown(rows.drop("__batch"))


@query(GATED + """, b AS (SELECT g.window_start - to_hours(CAST(h AS BIGINT)) view_start, element_id, level, metric, CASE WHEN verdict='in' THEN "value" END v FROM gated g, range(6) t(h) WHERE level='SERVICE') SELECT view_start, element_id, level, metric, round(min(v),6) "lower", round(max(v),6) "upper", count(v) n_in FROM b GROUP BY 1,2,3,4""")
def stream_sliding_bounds(spark, sf_dir):
    """Bounds inside six hours that slide by one, over a stream of closed snapshots."""
    g = wl.gated(spark, sf_dir).where(F.col("level") == SERVICE)
    rows = pipelines.run_to_table(pipelines.sliding_bounds(_closed(g, "gated")), "sliding")
    return shown(pipelines.latest(rows, ["view_start", "element_id", "level", "metric"]))


@query("SELECT a.event_id one_event_id, b.event_id other_event_id, 'load_balancer' unit_id FROM events a JOIN events b ON a.user_id=b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTES WHERE a.event_type='click' AND b.event_type='purchase'")
def stream_join_collectors(spark, sf_dir):
    """Two streams of readings within a band of time, and the structure as the static side."""
    def one(kind: str) -> DataFrame:
        return pipelines.stream_events(spark, f"{sf_dir}/events.parquet").where(F.col("event_type") == kind).select("event_id", "user_id", "event_type", "ts")

    near = pipelines.collectors_in_band(one("click"), one("purchase"), "user_id", 60)
    units = spark.createDataFrame([("click", "load_balancer")], "one_event_type string, unit_id string")
    return pipelines.run_to_table(near.join(F.broadcast(units), "one_event_type"), "band", "append").select("one_event_id", "other_event_id", "unit_id")


@query(FLEET + " SELECT window_start, element_id, throughput FROM vm WHERE window_start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_exactly_once(spark, sf_dir):
    """Readings that arrive twice count once; windows that the watermark has closed."""
    events = pipelines.stream_events(spark, f"{sf_dir}/events.parquet")
    again = pipelines.stream_events(spark, f"{sf_dir}/events.parquet")
    rows = pipelines.run_to_table(pipelines.stream_machine_snapshots(events.unionByName(again), exact_once_ids=True), "once", "append")
    return shown(rows.select("window_start", "element_id", "throughput"))
