"""Requirements and elasticity spaces."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.expressions import broadcast_checked, excess_expr, inside_expr
from ..model import REQUIREMENT
from ..storage import stored
from .structure import VALID, has_validity, holds_at

EM = ["element_id", "level", "metric"]


def requirement(element: str, metric: str, lower: float | None = None, upper: float | None = None, lower_incl: bool = True, upper_incl: bool = True) -> tuple:
    return (f"{element}.{metric}", element, metric, lower, upper, lower_incl, upper_incl)


def requirements(spark: SparkSession, *rows: tuple) -> DataFrame:
    return spark.createDataFrame(list(rows), REQUIREMENT)


def evaluate(long: DataFrame, reqs: DataFrame) -> DataFrame:
    """Each requirement in each window: value and ok (null where the metric is missing).

    Values meet their requirements by element and metric; a window then lists the requirements it has values for and
    is given the missing ones from one array of all, so nothing is paired but requirements and windows, once each.
    """
    asked = reqs.select("req_id", "element_id", "metric", "lower", "upper", "lower_incl", "upper_incl")
    hit = long.select("window_start", "element_id", "metric", "value").join(broadcast_checked(asked), ["element_id", "metric"])
    cell = F.struct("req_id", "element_id", "metric", "lower", "upper", "lower_incl", "upper_incl", "value")
    found = long.select("window_start").distinct().join(hit.groupBy("window_start").agg(F.collect_list(cell).alias("found")), "window_start", "left")
    every = asked.agg(F.collect_list(F.struct("*")).alias("every"))  # one row, the requirements of one service
    kind = dict(found.dtypes)["found"]
    known = F.coalesce("found", F.array().cast(kind))
    ids = F.transform(known, lambda x: x["req_id"])
    missing = F.transform(F.filter("every", lambda r: ~F.array_contains(ids, r["req_id"])), lambda r: F.struct(*[r[c].alias(c) for c in asked.columns], F.lit(None).cast("double").alias("value")))
    rows = found.join(F.broadcast(every)).select("window_start", F.inline(F.concat(known, missing)))
    ok = inside_expr(F.col("value"), F.col("lower"), F.col("upper"), F.col("lower_incl"), F.col("upper_incl"))
    return rows.select("window_start", "req_id", "element_id", "metric", "value", "lower", "upper", ok.alias("ok"))


def fulfils(evaluated: DataFrame, by: list[str] | None = None, unknown_as: str = "unknown") -> DataFrame:
    """Per window (and further keys): verdict in, out or unknown."""
    bad, missing = F.count_if(~F.col("ok")) > 0, F.count_if(F.col("ok").isNull()) > 0
    return evaluated.groupBy("window_start", *(by or [])).agg(F.when(bad, "out").when(missing, unknown_as).otherwise("in").alias("verdict"))


def gate(long: DataFrame, reqs: DataFrame, closure: DataFrame | None = None, scope: str = "service", unknown_as: str = "unknown") -> DataFrame:
    """``long`` with a verdict: by all requirements (service), by the element's own, or by its own and those above."""
    judged = evaluate(long, reqs)
    if scope == "service":
        return long.join(fulfils(judged, unknown_as=unknown_as), "window_start")
    if scope == "element":
        verdicts = fulfils(judged, ["element_id"], unknown_as)
    else:
        dated = has_validity(closure)
        below = closure.select(F.col("ancestor_id").alias("element_id"), "descendant_id", *(VALID if dated else ()))
        under = judged.join(broadcast_checked(below), "element_id")
        reach = (under.where(holds_at()) if dated else under).select("window_start", F.col("descendant_id").alias("element_id"), "ok").unionByName(judged.select("window_start", "element_id", "ok"))
        verdicts = fulfils(reach, ["element_id"], unknown_as)
    return long.join(verdicts, ["window_start", "element_id"], "left").withColumn("verdict", F.coalesce("verdict", F.lit("in")))


class SpaceFunction:
    """Learns bounds from gated snapshots (``fit``) and unites two learnt spaces (``merge``)."""

    def fit(self, gated: DataFrame) -> DataFrame:
        raise NotImplementedError


@dataclass
class MinMaxSpace(SpaceFunction):
    """Smallest and largest value of each element's metrics while the requirements held."""

    by: tuple[str, ...] = tuple(EM)

    def fit(self, gated: DataFrame) -> DataFrame:
        inside = F.when(F.col("verdict") == "in", F.col("value"))
        n = lambda v: F.count_if(F.col("verdict") == v)
        return sides(gated.groupBy(*self.by).agg(F.min(inside).alias("lower"), F.max(inside).alias("upper"), F.min("value").alias("seen_lower"), F.max("value").alias("seen_upper"), n("in").alias("n_in"), n("out").alias("n_out"), n("unknown").alias("n_unknown")))

    def merge(self, one: DataFrame, other: DataFrame) -> DataFrame:
        both = one.unionByName(other)
        low, high, total = (lambda *c: [F.min(x).alias(x) for x in c]), (lambda *c: [F.max(x).alias(x) for x in c]), (lambda *c: [F.sum(x).alias(x) for x in c])
        return sides(both.groupBy(*self.by).agg(*low("lower"), *high("upper"), *low("seen_lower"), *high("seen_upper"), *total("n_in", "n_out", "n_unknown")))


def sides(space: DataFrame) -> DataFrame:
    """A side binds if values lie beyond it outside the space."""
    return space.withColumn("lower_binds", F.col("seen_lower") < F.col("lower")).withColumn("upper_binds", F.col("seen_upper") > F.col("upper"))


@dataclass
class QuantileSpace(SpaceFunction):
    low: float = 0.01
    high: float = 0.99
    exact: bool = False

    def fit(self, gated: DataFrame) -> DataFrame:
        q = F.percentile if self.exact else F.percentile_approx
        return gated.where("verdict = 'in'").groupBy(*EM).agg(q("value", self.low).alias("lower"), q("value", self.high).alias("upper"), F.count("*").alias("n_in"))


@dataclass
class SigmaSpace(SpaceFunction):
    k: float = 2.0

    def fit(self, gated: DataFrame) -> DataFrame:
        m, s = F.avg("value"), F.coalesce(F.stddev_samp("value"), F.lit(0.0))
        return gated.where("verdict = 'in'").groupBy(*EM).agg((m - self.k * s).alias("lower"), (m + self.k * s).alias("upper"), F.count("*").alias("n_in"))


REGISTRY: dict[str, list[SpaceFunction]] = {}


def space_function(level: str) -> Callable[[type[SpaceFunction]], type[SpaceFunction]]:
    """Register a space function for the elements of a level."""

    def add(kind: type[SpaceFunction]) -> type[SpaceFunction]:
        REGISTRY.setdefault(level, []).append(kind())
        return kind

    return add


def fit_registered(gated: DataFrame, registry: dict[str, list[SpaceFunction]] | None = None) -> DataFrame:
    """Each level by its registered functions; min and max where none is registered."""
    registry = REGISTRY if registry is None else registry
    common = [*EM, "lower", "upper", "n_in"]
    parts = [f.fit(gated.where(F.col("level") == level)).select(*common) for level, fs in registry.items() for f in fs]
    rest = MinMaxSpace().fit(gated.where(~F.col("level").isin(*registry)) if registry else gated).select(*common)
    return reduce(DataFrame.unionByName, parts, rest)


def detect(verdicts: DataFrame, min_len: int = 1, gap_windows: float = 1.0, width_seconds: int = 3600) -> DataFrame:
    """Runs of windows that comply: run_start, run_end, length.  A window that does not comply ends a run; a
    window that is missing ends it only if ``gap_windows`` is exceeded."""
    w = Window.orderBy("window_start") if "service_id" not in verdicts.columns else Window.partitionBy("service_id").orderBy("window_start")
    keys = ["service_id"] if "service_id" in verdicts.columns else []
    late = F.unix_seconds("window_start") - F.unix_seconds(F.lag("window_start").over(w)) > gap_windows * width_seconds
    ok = F.col("verdict") == "in"
    start = F.when(ok & (F.coalesce(F.lag(~ok).over(w), F.lit(True)) | late), 1).otherwise(0)
    runs = verdicts.withColumn("start", start).withColumn("run", F.sum("start").over(w)).where(ok)
    return runs.groupBy(*keys, "run").agg(F.min("window_start").alias("run_start"), F.max("window_start").alias("run_end"), F.count("*").alias("length")).where(F.col("length") >= min_len)


def detect_reconfiguration(counts: DataFrame, lookback: int = 3) -> DataFrame:
    """Windows of each element with action (scale_out, scale_in, steady) and elastic: a change within ``lookback`` windows."""
    w = Window.partitionBy("element_id").orderBy("window_start")
    before = F.lag("value").over(w)
    action = F.when(F.col("value") > before, "scale_out").when(F.col("value") < before, "scale_in").otherwise("steady")
    moved = counts.withColumn("previous", before).withColumn("action", action)
    recent = F.max(F.when(F.col("action") != "steady", 1).otherwise(0)).over(w.rowsBetween(-(lookback - 1), 0)) == 1
    return moved.withColumn("elastic", recent)


def extract(long: DataFrame, runs: DataFrame, width_seconds: int = 3600) -> DataFrame:
    """The rows of ``long`` inside the runs: an equi-join on the runs' windows, laid out by the width of a window."""
    step = F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(float(width_seconds)))
    hours = runs.select(F.explode(F.sequence("run_start", "run_end", step)).alias("window_start"))
    return long.join(hours, "window_start", "left_semi")


def boundary_gap(space: DataFrame, reqs: DataFrame) -> DataFrame:
    asked = reqs.select("element_id", "metric", F.col("lower").alias("asked_lower"), F.col("upper").alias("asked_upper"))
    return space.join(broadcast_checked(asked), ["element_id", "metric"]).withColumn("slack_upper", F.col("asked_upper") - F.col("upper")).withColumn("slack_lower", F.col("lower") - F.col("asked_lower"))


def series(long: DataFrame, space: DataFrame) -> DataFrame:
    """Values with the bounds of their element and metric, and whether they lie inside."""
    # Written once: the check of the size and the join both read it.
    bounds = stored(space.select("element_id", "metric", "lower", "upper"), "bounds")
    return long.join(broadcast_checked(bounds), ["element_id", "metric"]).withColumn("inside", inside_expr(F.col("value"), F.col("lower"), F.col("upper")))


def violation_sources(gated: DataFrame, space: DataFrame) -> DataFrame:
    """In windows that break the requirements: values out of their space, ranked by relative excess in window and level."""
    out = series(gated.where("verdict = 'out'"), space).withColumn("excess", excess_expr(F.col("value"), F.col("lower"), F.col("upper"))).where("excess > 0")
    w = Window.partitionBy("window_start", "level").orderBy(F.desc(F.round("excess", 9)), "element_id", "metric")
    return out.withColumn("rank", F.row_number().over(w)).select("window_start", "level", "element_id", "metric", "value", "excess", "rank")


def inside(long: DataFrame, space: DataFrame) -> DataFrame:
    """Whether all metrics of an element lie in its space, window by window."""
    return series(long, space).groupBy("window_start", "element_id").agg(F.every("inside").alias("inside"))


def only(rows: DataFrame, pairs: set[tuple[str, str]]) -> DataFrame:
    """The rows of some (level, metric) pairs, such as those that drive a requirement (``rules.relevant``)."""
    by_level: dict[str, list[str]] = {}
    for level, metric in sorted(pairs):
        by_level.setdefault(level, []).append(metric)
    return rows.where(reduce(lambda a, b: a | b, [(F.col("level") == lv) & F.col("metric").isin(*ms) for lv, ms in by_level.items()]))


def derived_requirements(space: DataFrame) -> DataFrame:
    """Bounds that bind, as requirements for every element."""
    return space.where("lower_binds OR upper_binds").select(F.concat_ws(".", "element_id", "metric").alias("req_id"), "element_id", "metric", F.when(F.col("lower_binds"), F.col("lower")).alias("lower"), F.when(F.col("upper_binds"), F.col("upper")).alias("upper"), F.lit(True).alias("lower_incl"), F.lit(True).alias("upper_incl"))


def refine(reqs: DataFrame, space: DataFrame, keep: str = "all") -> DataFrame:
    """The requirements with those learnt from the space."""
    learnt = derived_requirements(space).join(reqs.select("req_id"), "req_id", "left_anti")
    return reqs.unionByName(learnt.where("lower IS NOT NULL") if keep == "lower" else learnt)


def recompute(long: DataFrame, reqs: DataFrame, function: SpaceFunction | None = None, **scope) -> DataFrame:
    """The space anew from stored snapshots, after requirements or structure have changed."""
    return (function or MinMaxSpace()).fit(gate(long, reqs, **scope))


def rejected(gated: DataFrame, judged: DataFrame) -> DataFrame:
    """Windows that break requirements, with those broken."""
    side = F.when(F.col("value") > F.col("upper"), "upper").otherwise("lower")
    return judged.where(~F.col("ok")).groupBy("window_start").agg(F.sort_array(F.collect_list(F.struct("req_id", "metric", "value", side.alias("side")))).alias("failed")).join(gated.where("verdict = 'out'").groupBy("window_start").agg(F.count("*").alias("metrics")), "window_start")


def history(gated: DataFrame) -> DataFrame:
    """The bounds learnt up to each window."""
    w = Window.partitionBy(*EM).orderBy("window_start").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    value = F.when(F.col("verdict") == "in", F.col("value"))
    return gated.select("window_start", *EM, F.min(value).over(w).alias("lower"), F.max(value).over(w).alias("upper"))


def space_tree(space: DataFrame, elements: DataFrame) -> DataFrame:
    """Each element's bounds beside its parent's for the same metric."""
    parents = broadcast_checked(elements.select("element_id", "parent_id"))
    above = space.select(F.col("element_id").alias("parent_id"), "metric", F.col("lower").alias("parent_lower"), F.col("upper").alias("parent_upper"))
    return space.join(parents, "element_id").join(above, ["parent_id", "metric"], "left").select("element_id", "parent_id", "metric", "lower", "upper", "parent_lower", "parent_upper")


def compliance(verdicts: DataFrame) -> DataFrame:
    judged = F.col("verdict") != "unknown"
    return verdicts.agg(F.count_if(judged).alias("judged"), F.count_if(F.col("verdict") == "in").alias("inside"), F.avg(F.when(judged, (F.col("verdict") == "in").cast("double"))).alias("share"))


def sustainable(verdicts: DataFrame, need: float = 1.0) -> DataFrame:
    return compliance(verdicts).withColumn("sustainable", F.col("share") >= need)
