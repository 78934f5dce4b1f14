"""Pathways that need no map: histograms, relations between metrics, transitions."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import constant, correlation, encounter_table


@dataclass(frozen=True)
class View:
    """A choice of metrics, scaled as asked: none, minmax or zscore, by the statistics of each element."""

    metrics: tuple[str, ...]
    scale: str = "none"
    missing: str = "drop"

    def vectors(self, wide: DataFrame, keys: tuple[str, ...] = ("window_start", "element_id")) -> DataFrame:
        cols: list[Column] = [F.col(m).cast("double") for m in self.metrics]
        src = wide
        if self.scale != "none":
            a, b = (F.min, F.max) if self.scale == "minmax" else (F.avg, F.stddev_pop)
            stats = wide.groupBy("element_id").agg(*[f(m).alias(f"__{n}{i}") for i, m in enumerate(self.metrics) for n, f in (("a", a), ("b", b))])
            src = wide.join(stats, "element_id")
            width = lambda i: F.col(f"__b{i}") - F.col(f"__a{i}") if self.scale == "minmax" else F.col(f"__b{i}")
            cols = [F.coalesce(F.try_divide(F.col(m) - F.col(f"__a{i}"), width(i)), F.col(m) * 0.0) for i, m in enumerate(self.metrics)]
        rows = src.select(*keys, F.array(*[F.coalesce(c, F.lit(float("nan"))) for c in cols]).alias("vector"))
        whole = ~F.exists("vector", lambda x: F.isnan(x))
        return rows.where(whole) if self.missing == "drop" else rows


class PathwayFunction:
    """Makes a table that characterises how the metrics of a view move together."""

    def fit(self, wide: DataFrame, view: View) -> DataFrame:
        raise NotImplementedError


@dataclass
class HistogramPathway(PathwayFunction):
    """Counts of binned metric tuples with encounter classes."""

    widths: dict[str, float] = field(default_factory=dict)
    cuts: tuple[float, ...] = (1.0,)

    def bins(self, wide: DataFrame, view: View) -> DataFrame:
        rows = wide.dropna(subset=list(view.metrics))
        return rows.withColumns({f"bin_{m}": F.floor(F.col(m) / self.widths.get(m, 1.0)).cast("bigint") for m in view.metrics})

    def fit(self, wide: DataFrame, view: View) -> DataFrame:
        counted = self.bins(wide, view).groupBy("element_id", *[f"bin_{m}" for m in view.metrics]).agg(F.count("*").alias("hits"))
        return encounter_table(counted, "hits", ["element_id"], self.cuts)


@dataclass
class LinearPathway(PathwayFunction):
    """Correlation and line for each pair of metrics of each element.

    Where a metric never changes the correlation is NaN; where it is ``x`` there is no line: the slope is NaN,
    intercept and r2 are null.  Where only ``y`` never changes the line is level: slope 0, intercept ``y``, r2 1.
    """

    def fit(self, wide: DataFrame, view: View) -> DataFrame:
        parts = []
        for x, y in combinations(view.metrics, 2):
            a, b = F.when(F.col(y).isNotNull(), F.col(x)), F.when(F.col(x).isNotNull(), F.col(y))
            level = lambda value, fitted, a=a, b=b: F.when(~constant(a) & constant(b), value).when(~constant(a), fitted)
            slope = F.when(constant(a) | (F.stddev_pop(a) == 0), F.lit(float("nan"))).otherwise(level(F.lit(0.0), F.regr_slope(b, a)))
            line = slope.alias("slope"), level(F.min(b).cast("double"), F.regr_intercept(b, a)).alias("intercept"), level(F.lit(1.0), F.regr_r2(b, a)).alias("r2")
            parts.append(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y"), F.count(a).alias("n"), correlation(a, b).alias("corr"), *line))
        # All pairs are aggregates of one pass.
        return wide.groupBy("element_id").agg(F.array(*parts).alias("pairs")).select("element_id", F.explode("pairs").alias("p")).select("element_id", "p.*")


@dataclass
class KMeansPathway(PathwayFunction):
    """A control for the map: k-means of each element by itself, from ``k`` of its vectors far from each other.

    Elements run in parallel, the vectors of one in one task, as those of an exact map.
    """

    k: int = 8
    rounds: int = 50

    def groups(self, x: np.ndarray) -> np.ndarray:
        """The group of each row of ``x``; rows come in window order, and ties go to the first."""
        at = [0]
        near = ((x - x[0]) ** 2).sum(axis=1)
        while len(at) < min(self.k, len(x)) and near.max() > 0:
            at.append(int(near.argmax()))
            near = np.minimum(near, ((x - x[at[-1]]) ** 2).sum(axis=1))
        centres, label = x[at].copy(), None
        for _ in range(self.rounds):
            now = ((x[:, None, :] - centres[None]) ** 2).sum(axis=2).argmin(axis=1)
            if label is not None and (now == label).all():
                break
            label = now
            for g in np.unique(label):
                centres[g] = x[label == g].mean(axis=0)
        return label

    def fit(self, wide: DataFrame, view: View) -> DataFrame:
        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            label = self.groups(np.array(pdf.sort_values("window_start", kind="stable")["vector"].tolist(), float))
            found, hits = np.unique(label, return_counts=True)
            return pd.DataFrame({"element_id": pdf["element_id"].iloc[0], "group_id": found, "hits": hits})

        counted = view.vectors(wide).groupBy("element_id").applyInPandas(run, "element_id string, group_id int, hits long")
        return encounter_table(counted, "hits", ["element_id"])


def evaluate_pathways(levels: dict[str, DataFrame], functions: dict[str, list[tuple[str, PathwayFunction, View]]]) -> DataFrame:
    """Every (name, function, view) registered for a level, over all its elements: level, function, element_id and
    the row of that function's own table as JSON.  A level that is not composed is passed over."""
    parts = []
    for level, registered in functions.items():
        for name, function, view in registered:
            if level in levels:
                rows = function.fit(levels[level], view)
                parts.append(rows.select(F.lit(level).alias("level"), F.lit(name).alias("function"), "element_id", F.to_json(F.struct("*")).alias("row")))
    if not parts:
        raise ValueError("no pathway function is registered for any composed level")
    return reduce(DataFrame.unionByName, parts)


def lagged(wide: DataFrame, x: str, y: str, k: int) -> DataFrame:
    """Correlation of y with x ``k`` windows earlier."""
    w = Window.partitionBy("element_id").orderBy("window_start")
    rows = wide.withColumn("__x", F.lag(x, k).over(w)).where(F.col("__x").isNotNull() & F.col(y).isNotNull())
    return rows.groupBy("element_id").agg(F.count("*").alias("n"), correlation(F.col("__x"), F.col(y)).alias("corr"))


def transitions(states: DataFrame) -> DataFrame:
    """How often one state (column ``state``) follows another in window order."""
    w = Window.partitionBy("element_id").orderBy("window_start")
    steps = states.withColumn("next_state", F.lead("state").over(w)).where("next_state IS NOT NULL")
    counted = steps.groupBy("element_id", "state", "next_state").agg(F.count("*").alias("n"))
    return counted.withColumn("rate", F.col("n") / F.sum("n").over(Window.partitionBy("element_id", "state")))


def next_state(trans: DataFrame) -> DataFrame:
    """The likeliest next state; ties go to the smaller one."""
    w = Window.partitionBy("element_id", "state").orderBy(F.desc("n"), "next_state")
    return trans.withColumn("r", F.row_number().over(w)).where("r = 1").drop("r")


def foresee(states: DataFrame, trans: DataFrame) -> DataFrame:
    """``states`` with next_state (null at the end) and expected: the likeliest one to follow by ``trans``."""
    w = Window.partitionBy("element_id").orderBy("window_start")
    likely = next_state(trans).select("element_id", "state", F.col("next_state").alias("expected"))
    return states.withColumn("next_state", F.lead("state").over(w)).join(likely, ["element_id", "state"], "left")


def situation_share(pathway: DataFrame, predicate: Column | str, over: str = "groups") -> DataFrame:
    """Share of situations for which the predicate (a column, or SQL text over the columns) holds: rates of groups, or rows."""
    predicate = F.expr(predicate) if isinstance(predicate, str) else predicate
    if over == "groups":
        return pathway.groupBy("element_id").agg(F.sum(F.when(predicate, F.col("encounter_rate")).otherwise(0.0)).alias("share"))
    return pathway.groupBy("element_id").agg(F.avg(predicate.cast("double")).alias("share"), F.count("*").alias("n"))


def dependency_pairs(wide: DataFrame, view: View, dims: dict[str, str]) -> DataFrame:
    """Pairs of metrics of different dimensions, the strongest correlation first, for each element."""
    pairs = LinearPathway().fit(wide, view).where("corr IS NOT NULL")
    kind = F.create_map(*[F.lit(x) for kv in dims.items() for x in kv])
    apart = pairs.withColumn("x_dim", kind[F.col("x")]).withColumn("y_dim", kind[F.col("y")]).where("x_dim <> y_dim")
    w = Window.partitionBy("element_id").orderBy(F.desc(F.round(F.abs("corr"), 9)), "x", "y")
    return apart.withColumn("strength", F.row_number().over(w))
