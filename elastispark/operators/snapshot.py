"""Multi-level snapshots: binning of measurements and bottom-up composition.

A level is one wide table: window_start, element_id and a column for each metric.  All leaf aggregates that a
target level takes from one source level become conditional aggregates of a single groupBy, so the number of
shuffles is that of (source, target) pairs of levels, however many rules there are.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import BROADCAST_ROWS, broadcast_checked
from ..model import CLUSTER, LEVELS, RANK, SERVICE, TOPOLOGY, UNIT, VM
from ..plans.rules import Arith, Const, Fold, Metric, Node, Rule, RuleError, fold_constants, leaves
from ..storage import stored
from . import structure

KEYS = ["window_start", "element_id"]
#: Unit and dimension of the raw metrics.
RAW = {
    "activeConnections": Metric("activeConnections", "count", "resource"),
    "throughput": Metric("throughput", "operations/h", "quality"),
    "operations": Metric("operations", "count", "resource"),
    "responseTime": Metric("responseTime", "ms", "quality"),
    "writeLatency": Metric("writeLatency", "ms", "quality"),
    "cpuUsage": Metric("cpuUsage", "%", "resource"),
}


def initial_snapshot(readings: DataFrame, metrics: dict[str, Column]) -> DataFrame:
    """Machine level: readings binned to (window, element); ``metrics`` are aggregates."""
    return readings.groupBy(*KEYS).agg(*[m.alias(k) for k, m in metrics.items()])


def bin_measurements(long: DataFrame, window: str = "1 hour", agg: str = "avg") -> DataFrame:
    """The same from long measurements (element_id, ts, metric, value), one value for each metric; stays long."""
    value = {"avg": F.avg("value"), "sum": F.sum("value"), "max": F.max("value"), "min": F.min("value"), "last": F.max_by("value", "ts")}[agg]
    return long.groupBy(F.window("ts", window).alias("w"), "element_id", "metric").agg(value.alias("value")).select(F.col("w.start").alias("window_start"), "element_id", "metric", "value")


def widen(long: DataFrame, metrics: list[str]) -> DataFrame:
    """One column for each of the declared metrics; the values are never scanned for them."""
    return long.groupBy(*KEYS).agg(*[F.max(F.when(F.col("metric") == m, F.col("value"))).alias(m) for m in metrics])


def _aggregate(leaf: Fold, column: str) -> Column:
    value = F.col(f"`{column}`")
    if leaf.source_id is not None:
        value = F.when(F.col("descendant_id") == leaf.source_id, value)
    if leaf.kind == "KEEP":
        return F.when(F.count(value) <= 1, F.max(value)).otherwise(F.raise_error(F.lit(f"KEEP {leaf.ref.name}: more than one value")).cast("double"))
    return {"SUM": F.sum, "AVG": F.avg, "MAX": F.max, "MIN": F.min}[leaf.kind](value)


def _column(node: Node, names: dict[Fold, str]) -> Column:
    if isinstance(node, Const):
        return F.lit(node.value)
    if isinstance(node, Fold):
        return F.col(f"`{names[node]}`")
    args = [_column(o, names) for o in node.operands]
    step = {"ADD": lambda a, b: a + b, "SUB": lambda a, b: a - b, "MUL": lambda a, b: a * b, "DIV": lambda a, b: F.try_divide(a, b)}[node.kind]
    return reduce(step, args)


def metric_columns(rules: list[Rule], raw: list[str] = ()) -> dict[str, dict[Metric, str]]:
    """The column of each metric at each level: its name, or name, unit and dimension where two metrics share a name."""
    out: dict[str, dict[Metric, str]] = {VM: {RAW.get(c) or Metric(c): c for c in raw}}
    for r in rules:
        own = out.setdefault(r.target, {})
        if r.result not in own:
            taken = any(m.name == r.result.name and (m.unit, m.dim) != (r.result.unit, r.result.dim) and None not in (m.unit, r.result.unit) for m in own)
            own[r.result] = f"{r.result.name}|{r.result.unit}|{r.result.dim}" if taken else r.result.name
    return out


def _found(ref: Metric, known: dict[Metric, str]) -> str:
    """The column of the one metric that a reference matches by name and, where it gives them, unit and dimension."""
    found = {c for m, c in known.items() if ref.matches(m)}
    if len(found) > 1:
        raise RuleError(f"ambiguous metric {ref.name}: {', '.join(sorted(found))}")
    if not found and (ref.unit or ref.dim) and any(m.name == ref.name and m.unit for m in known):
        raise RuleError(f"no metric {ref.name} in {ref.unit} {ref.dim}")
    return found.pop() if found else ref.name


def compose_level(level: str, rules: list[Rule], levels: dict[str, DataFrame], closure: DataFrame, known: dict[str, dict[Metric, str]] | None = None, small: bool | None = None) -> DataFrame | None:
    """The wide table of ``level``: leaves from the levels below, then the rules' scalar parts in their order.

    ``small``: whether the closure is known to be small enough for a broadcast; where it is not known, its rows are counted.
    """
    known = metric_columns(rules) if known is None else known
    at = lambda leaf: _found(leaf.ref, known.get(leaf.source_level or level, {}))
    rules = [Rule(r.target, r.result, fold_constants(r.op), r.target_ids, r.version) for r in rules if r.target == level]
    own = levels.get(level)
    if not rules:
        return own
    every = list(dict.fromkeys(x for r in rules for x in leaves(r.op)))
    names = {x: (at(x) if (x.source_level or level) == level else f"__{i}") for i, x in enumerate(every)}
    out = own
    for source in [s for s in LEVELS if s != level and any(x.source_level == s for x in every)]:
        taken = [x for x in every if x.source_level == source]
        pairs = closure.where((F.col("ancestor_level") == level) & (F.col("descendant_level") == source)).drop("ancestor_level", "descendant_level", "hops")
        columns = sorted({at(x) for x in taken})
        rows = levels[source].select("window_start", F.col("element_id").alias("descendant_id"), *[f"`{c}`" for c in columns])
        side = broadcast_checked(pairs) if small is None else F.broadcast(pairs) if small else pairs
        joined = rows.join(side, "descendant_id")
        # A pair counts only while it holds: its intervals do not overlap, so a row meets an ancestor once.
        joined = joined.where(structure.holds_at()) if structure.has_validity(pairs) else joined
        part = joined.groupBy("window_start", F.col("ancestor_id").alias("element_id")).agg(*[_aggregate(x, at(x)).alias(names[x]) for x in taken])
        out = part if out is None else out.join(part, KEYS, "full")
    if out is None:
        raise ValueError(f"nothing to compose {level} from")
    for r in rules:
        value = _column(r.op, names).cast("double")
        if r.target_ids:
            value = F.when(F.col("element_id").isin(*r.target_ids), value)
        name = known[level][r.result]
        value = F.coalesce(value, F.col(f"`{name}`")) if name in out.columns and r.target_ids else value
        out = out.withColumn(name, value)
    return out.drop(*[n for n in names.values() if n.startswith("__")])


def compose(machines: DataFrame, elements: DataFrame, rules: list[Rule], order: tuple[str, ...] = (VM, UNIT, CLUSTER, TOPOLOGY, SERVICE), keep: Callable[[DataFrame, str], DataFrame] | None = None) -> dict[str, DataFrame]:
    """The wide table of each level, composed bottom-up.  ``keep`` may write a level out before others read it."""
    logical = structure.closure(elements)
    # Written once: every pair of levels reads it, and so does the check of its size.
    pairs = stored(logical.unionByName(structure.closure(elements, via="cluster")) if CLUSTER in order else logical, "closure")
    small = pairs.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    levels = {VM: machines}
    known = metric_columns(rules, [c for c in machines.columns if c not in KEYS])
    for level in order:
        made = compose_level(level, rules, levels, pairs, known, small)
        if made is not None:
            levels[level] = keep(made, level) if keep else made
    return levels


def to_long(levels: dict[str, DataFrame], rules: list[Rule]) -> DataFrame:
    """window_start, element_id, level, metric, unit, dim, value, derived; missing values have no row."""
    meta = {(level, c): m for level, own in metric_columns(rules).items() for m, c in own.items()}
    parts = []
    for level, wide in levels.items():
        metrics = [c for c in wide.columns if c not in KEYS]
        info = {m: meta.get((level, m)) or RAW.get(m) or Metric(m) for m in metrics}
        cells = [F.struct(F.lit(info[m].name).alias("metric"), F.lit(info[m].unit).cast("string").alias("unit"), F.lit(info[m].dim).cast("string").alias("dim"), F.col(f"`{m}`").cast("double").alias("value"), F.lit((level, m) in meta).alias("derived")) for m in metrics]
        parts.append(wide.select(*KEYS, F.lit(level).alias("level"), F.explode(F.array(*cells)).alias("c")).where("c.value IS NOT NULL").select(*KEYS, "level", "c.metric", "c.unit", "c.dim", "c.value", "c.derived"))
    return reduce(DataFrame.unionByName, parts)


def nested(long: DataFrame) -> DataFrame:
    """One row for each element and window with maps cost, quality, resource."""
    of = lambda d: F.map_from_entries(F.sort_array(F.collect_list(F.when(F.col("dim") == d, F.struct("metric", "value"))))).alias(d)
    return long.groupBy(*KEYS, "level").agg(of("cost"), of("quality"), of("resource"))


def _node(fmt: str, children: Column) -> Column:
    """The text of an element with its metrics and the texts of its children inside."""
    if fmt == "json":
        own = F.to_json(F.struct("element_id", "level", "cost", "quality", "resource"))
        return F.concat(F.regexp_replace(own, r"\}$", ""), F.lit(',"children":['), F.array_join(children, ","), F.lit("]}"))
    text = lambda c: F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit('"'), F.lit("&quot;"))
    cells = lambda dim: F.transform(F.map_entries(F.coalesce(dim, F.create_map().cast("map<string,double>"))), lambda e: F.concat(F.lit('<metric name="'), text(e["key"]), F.lit(f'" dim="{dim}">'), e["value"].cast("string"), F.lit("</metric>")))
    metrics = F.array_join(F.concat(*[cells(d) for d in ("cost", "quality", "resource")]), "")
    return F.concat(F.lit('<element id="'), text(F.col("element_id")), F.lit('" level="'), F.col("level"), F.lit('">'), metrics, F.array_join(children, ""), F.lit("</element>"))


def snapshot_tree(long: DataFrame, elements: DataFrame, fmt: str = "json", down_to: str = VM) -> DataFrame:
    """window_start, element_id and one text (json or xml) for each root: elements nested in their parents.

    Levels are nested bottom-up, one equi-join each.  A row holds what stands below it, so a fleet too large for one
    text is asked for down to a level above its machines.  With validity, a parent counts only while it holds.
    """
    dated = structure.has_validity(elements)
    links = stored(elements.select("element_id", "level", "parent_id", *(structure.VALID if dated else ())).distinct(), "links")
    own, below = nested(long), None
    texts = "array<string>"
    for level in [lv for lv in LEVELS if RANK[lv] >= RANK[down_to]]:
        rows = own.where(F.col("level") == level)
        if below is not None:
            kids = below.where("parent_id IS NOT NULL").groupBy("window_start", F.col("parent_id").alias("element_id")).agg(F.sort_array(F.collect_list(F.struct("element_id", "text")))["text"].alias("kids"))
            # Children are taken in at the level of their parent; parents without metrics of their own still hold them.
            at_level = links.where(F.col("level") == level).select("element_id").distinct()
            rows = rows.join(kids.join(at_level, "element_id", "left_semi"), KEYS, "full").withColumn("level", F.lit(level))
        else:
            rows = rows.withColumn("kids", F.lit(None).cast(texts))
        named = rows.select(*KEYS, "level", _node(fmt, F.coalesce("kids", F.array().cast(texts))).alias("text"))
        up = links.where(F.col("level") == level).drop("level")
        if dated:
            held = named.join(up, "element_id").where(structure.holds_at()).select(*KEYS, "parent_id")
            made = named.join(held, KEYS, "left")
        else:
            made = named.join(broadcast_checked(up), "element_id", "left")
        made = stored(made.select("window_start", "element_id", "level", "parent_id", "text"), "tree")
        below = made if below is None else below.unionByName(made)
    roots = links.where("parent_id IS NULL").select("element_id").distinct()
    return below.join(roots, "element_id", "left_semi").select("window_start", "element_id", F.col("text").alias("snapshot"))


def attach_prices(machines: DataFrame, prices: DataFrame) -> DataFrame:
    """price column from a table (element_id, price); machines without a price have none."""
    return machines.join(broadcast_checked(prices.select("element_id", "price")), "element_id", "left")


__all__ = ["Arith", "bin_measurements", "compose", "compose_level", "initial_snapshot", "nested", "snapshot_tree", "to_long", "widen"]
