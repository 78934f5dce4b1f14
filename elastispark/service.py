"""A facade over structure, rules, requirements, snapshots, spaces and pathways."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Protocol

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from .functions.expressions import broadcast_checked
from .model import LEVELS
from .operators import snapshot, space, structure
from .operators.pathway import PathwayFunction, View, evaluate_pathways
from .operators.som import SomPathway
from .plans.rules import Rule, RuleError, check_rules, rules_to_json
from .storage import stored
from .streaming.pipelines import LiveSpace


class Collector(Protocol):
    """Delivers readings of one level or one element."""

    def read(self, spark: SparkSession) -> DataFrame: ...


class Shard(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _ShardReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.shards = int(options.get("rows", "1000")), int(options.get("shards", "4"))

    def partitions(self) -> list[Shard]:
        step = -(-self.rows // self.shards)
        return [Shard(i, min(self.rows, i + step)) for i in range(0, self.rows, step)]

    def read(self, shard: Shard) -> Iterator[tuple]:
        for i in range(shard.first, shard.last):
            yield (f"vm-{i % 8}", i // 8, float(i % 100))


class _TickReader(SimpleDataSourceStreamReader):
    """Ticks that the collector has reached so far; a batch that is asked for again gives the same rows."""

    def __init__(self, options: dict):
        self.ticks, self.step = int(options.get("ticks", "100")), int(options.get("step", "10"))

    def initialOffset(self) -> dict:
        return {"tick": 0}

    def _rows(self, first: int, last: int) -> Iterator[tuple]:
        return iter([(f"vm-{i}", t, float((8 * t + i) % 100)) for t in range(first, last) for i in range(8)])

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        last = min(self.ticks, start["tick"] + self.step)
        return self._rows(start["tick"], last), {"tick": last}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return self._rows(start["tick"], end["tick"])


class CollectorDataSource(DataSource):
    """A collector as a data source, one partition for each of its shards, or as a stream of ticks: element_id, tick,
    cpuUsage (generated)."""

    @classmethod
    def name(cls) -> str:
        return "collector"

    def schema(self) -> str:
        return "element_id string, tick long, cpuUsage double"

    def reader(self, schema) -> DataSourceReader:
        return _ShardReader(self.options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _TickReader(self.options)


class ControllerSink:
    """Hands the bounds that bind, as requirements, to a controller: ``deliver(number, rows)`` once a micro-batch of
    learnt spaces.  For ``foreachBatch``; a replayed batch is delivered again under its own number."""

    def __init__(self, deliver: Callable[[int, DataFrame], None]):
        self.deliver = deliver

    def __call__(self, batch: DataFrame, number: int) -> None:
        self.deliver(number, space.derived_requirements(batch))


class Engine:
    """One service: put structure, rules and requirements; ask for snapshots, spaces and pathways."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.elements: DataFrame | None = None
        self._structure: DataFrame | None = None
        self._changes: DataFrame | None = None
        self.rules: list[Rule] = []
        self.reqs: DataFrame | None = None
        self.machines: DataFrame | None = None
        self._long: DataFrame | None = None
        self._levels: dict[str, DataFrame] = {}
        self.pathways: dict[str, list[tuple[str, PathwayFunction, View]]] = {}

    def _changed(self) -> None:
        self._long, self._levels = None, {}

    def put_structure(self, source, fmt: str = "xml") -> None:
        elements = structure.read_structure(self.spark, source, fmt)
        problems = structure.check_structure(elements).limit(20).collect()
        if problems:
            raise ValueError("; ".join(f"{r[0]}: {r[1]}" for r in problems))
        self.elements, self._structure, self._changes = elements, elements, None
        self._changed()

    def scale(self, changes: DataFrame) -> None:
        """Machines that come and go (element_id, at, action); calls add up.  The past is composed anew."""
        log = changes if self._changes is None else self._changes.unionByName(changes, allowMissingColumns=True)
        self._changes = stored(log, "changes")
        self.elements = structure.apply_scaling(self._structure, self._changes)
        self._changed()

    def detect(self, reported: DataFrame, hosted: str = "hosted_units", gap_seconds: int = 3600) -> None:
        """Take which machine hosts which unit, and when, from a metric instead of the given structure."""
        self.elements = stored(structure.hosted(self._structure, structure.detect_structure(reported, hosted, gap_seconds)), "hosted")
        self._changed()

    def put_readings(self, machines: DataFrame) -> None:
        """The machine level: window_start, element_id and a column for each metric."""
        self.machines = machines
        self._changed()

    def put_rules(self, rules: list[Rule]) -> None:
        raw = {LEVELS[0]: [snapshot.RAW.get(c) or snapshot.Metric(c) for c in self.machines.columns if c not in snapshot.KEYS]} if self.machines is not None else {}
        if raw and (problems := check_rules(rules, raw)):
            raise RuleError("; ".join(problems))
        self.rules = list(rules)
        self._changed()

    def rules_json(self) -> str:
        return rules_to_json(self.rules)

    def put_requirements(self, *rows: tuple) -> None:
        self.reqs = space.requirements(self.spark, *rows)

    def long(self) -> DataFrame:
        if self._long is None:
            self._levels = snapshot.compose(self.machines, self.elements, self.rules, keep=lambda df, level: stored(df, level.lower()))
            self._long = stored(snapshot.to_long(self._levels, self.rules), "snapshot")
        return self._long

    def metrics(self) -> DataFrame:
        return self.long().select("level", "metric", "unit", "dim").distinct()

    def _tree(self, at: str, fmt: str, down_to: str) -> str | None:
        rows = snapshot.snapshot_tree(self.long().where(F.col("window_start") == F.lit(at).cast("timestamp")), self.elements, fmt, down_to)
        row = rows.first()
        return row["snapshot"] if row else None

    def snapshot_json(self, at: str, down_to: str = LEVELS[0]) -> str | None:
        """The service at one window as one nested text, down to a level."""
        return self._tree(at, "json", down_to)

    def snapshot_xml(self, at: str, down_to: str = LEVELS[0]) -> str | None:
        return self._tree(at, "xml", down_to)

    def gated(self, scope: str = "service") -> DataFrame:
        return space.gate(self.long(), self.reqs, structure.closure(self.elements), scope)

    def space(self, scope: str = "service") -> DataFrame:
        return space.fit_registered(self.gated(scope)) if space.REGISTRY else space.MinMaxSpace().fit(self.gated(scope))

    def space_json(self, element: str) -> list[str]:
        return [r[0] for r in self.space().where(F.col("element_id") == element).orderBy("metric").select(F.to_json(F.struct("*"))).collect()]

    def pathway(self, level: str, metrics: tuple[str, ...], som: SomPathway | None = None) -> DataFrame:
        self.long()
        return (som or SomPathway()).fit(View(metrics).vectors(self._levels[level]))

    def functions(self) -> dict[str, list[str]]:
        """The functions registered for each level: those of spaces, and those of pathways."""
        return {level: [type(f).__name__ for f in fs] + [name for name, _, _ in self.pathways.get(level, [])] for level in LEVELS if (fs := space.REGISTRY.get(level, [])) or level in self.pathways}

    def put_pathway(self, level: str, name: str, function: PathwayFunction, view: View) -> None:
        self.pathways.setdefault(level, []).append((name, function, view))

    def all_pathways(self) -> DataFrame:
        """Every registered pathway function over all elements of its level."""
        self.long()
        return evaluate_pathways(self._levels, self.pathways)

    def pathway_json(self, element: str, level: str, metrics: tuple[str, ...]) -> list[str]:
        rows = self.pathway(level, metrics).where(F.col("element_id") == element).orderBy(F.desc("hits"), "group_id")
        return [r[0] for r in rows.select(F.to_json(F.struct("*"))).collect()]

    def derived_requirements(self) -> DataFrame:
        return space.derived_requirements(self.space())

    def live(self, base: str, scope: str = "service") -> LiveSpace:
        """This service's space over closed windows as they come, kept in the folder ``base``: it outlives changes."""
        return LiveSpace(self.spark, base, self.elements, self.rules, self.reqs, scope)

    def drill_down(self) -> DataFrame:
        """Violations with the parents of the elements that break out."""
        out = space.violation_sources(self.gated(), self.space())
        if structure.has_validity(self.elements):
            held = out.select("window_start", "element_id").distinct().join(self.elements.select("element_id", "parent_id", *structure.VALID), "element_id").where(structure.holds_at())
            return out.join(held.drop(*structure.VALID), ["window_start", "element_id"], "left")
        return out.join(broadcast_checked(self.elements.select("element_id", "parent_id")), "element_id", "left")
