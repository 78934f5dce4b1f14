"""Self-organising map learnt one snapshot at a time, and its variants."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import encounter_table, nearest
from ..model import CODEBOOK
from .pathway import PathwayFunction, View


def ring_weights(rows: int = 10, cols: int = 10, radius: int = 2, grid: str = "square") -> np.ndarray:
    """pull[c, x]: the share by which cell x moves when cell c wins.

    The winner takes the input.  Ring r moves by 1 / r (the rate of its level) times 1 / r split over its cells.
    grid: square (rings of the Chebyshev distance, bounded), manhattan, or torus (square rings that wrap).
    """
    y, x = np.divmod(np.arange(rows * cols), cols)
    dy, dx = np.abs(y[:, None] - y), np.abs(x[:, None] - x)
    if grid == "torus":
        dy, dx = np.minimum(dy, rows - dy), np.minimum(dx, cols - dx)
    far = dy + dx if grid == "manhattan" else np.maximum(dy, dx)
    pull = (far == 0).astype(float)
    for r in range(1, radius + 1):
        ring = far == r
        pull += ring * (1.0 / r) * (1.0 / r) / np.maximum(ring.sum(axis=1, keepdims=True), 1)
    return pull


def distances(weights: np.ndarray, x: np.ndarray, metric: str = "l2") -> np.ndarray:
    """Distances of one input to all cells; metrics that the input lacks (NaN) do not count."""
    d = np.where(np.isnan(x), 0.0, weights - x)
    if metric == "l1":
        return np.abs(d).sum(axis=1)
    if metric == "cosine":
        v = np.nan_to_num(x)
        norm = np.linalg.norm(weights, axis=1) * np.linalg.norm(v)
        return 1 - np.divide(weights @ v, norm, out=np.zeros(len(weights)), where=norm > 0)
    return np.sqrt((d * d).sum(axis=1))


@dataclass
class SomPathway:
    rows: int = 10
    cols: int = 10
    radius: int = 2
    init: str = "zeros"
    grid: str = "square"
    metric: str = "l2"
    seed: int = 1
    recount: bool = False
    merge_tol: float = 1e-9
    include_empty: bool = False

    def start(self, width: int, spread: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        cells = self.rows * self.cols
        if self.init == "zeros":
            return np.zeros((cells, width)), np.zeros(cells, np.int64)
        scale = np.ones(width) if spread is None or not len(spread) else np.nanmax(np.abs(spread), axis=0)
        return np.random.default_rng(self.seed).random((cells, width)) * scale, np.zeros(cells, np.int64)

    def learn(self, inputs: np.ndarray, state: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Go on from ``state`` with the inputs in order.  Serial by nature: each step moves the map."""
        weights, hits = state or self.start(inputs.shape[1], inputs)
        pull = ring_weights(self.rows, self.cols, self.radius, self.grid)
        for x in inputs:
            win = int(np.argmin(distances(weights, x, self.metric)))
            step = np.where(np.isnan(x), 0.0, x - weights)
            weights += pull[win][:, None] * step
            hits[win] += 1
        if self.recount:
            hits[:] = 0
            for x in inputs:
                hits[int(np.argmin(distances(weights, x, self.metric)))] += 1
        return weights, hits

    def codebook(self, snapshots: DataFrame, order: str = "window_start") -> DataFrame:
        """One map for each element_id from rows (element_id, order, vector); parallel over elements."""
        me = self

        def fit(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values(order, kind="stable")
            weights, hits = me.learn(np.array(pdf["vector"].tolist(), float).reshape(len(pdf), -1))
            cells = np.arange(len(hits))
            return pd.DataFrame({"element_id": pdf["element_id"].iloc[0], "cell": cells, "row": cells // me.cols, "col": cells % me.cols, "weights": list(weights), "hits": hits})

        return snapshots.select("element_id", order, "vector").where("vector IS NOT NULL").groupBy("element_id").applyInPandas(fit, CODEBOOK)

    def pathway(self, codebook: DataFrame) -> DataFrame:
        """Groups of equal value, their hits, encounter rate and class."""
        me = self

        def merge(pdf: pd.DataFrame) -> pd.DataFrame:
            return merge_groups(pdf, me.merge_tol, me.include_empty)

        groups = codebook.groupBy("element_id").applyInPandas(merge, "element_id string, group_id int, centroid array<double>, members array<int>, hits bigint")
        return encounter_table(groups, "hits", ["element_id"])

    def chunked(self, snapshots: DataFrame, part: Column, tol: float, order: str = "window_start") -> DataFrame:
        """One map for each chunk of an element's time line, side by side, then one set of groups: for elements whose
        snapshots are too many for one task.  Approximate: each chunk starts from an empty map."""
        cut = snapshots.withColumn("element_id", F.to_json(F.struct(F.col("element_id").alias("e"), part.cast("string").alias("p"))))
        books = self.codebook(cut, order).withColumn("part", F.get_json_object("element_id", "$.p")).withColumn("element_id", F.get_json_object("element_id", "$.e"))
        return encounter_table(merge_maps(books, tol), "hits", ["element_id"])

    def fit(self, snapshots: DataFrame, order: str = "window_start") -> DataFrame:
        return self.pathway(self.codebook(snapshots, order))


@dataclass
class MapPathway(PathwayFunction):
    """The map as a pathway function, to be registered for the levels of a service like any other."""

    som: SomPathway

    def fit(self, wide: DataFrame, view: View) -> DataFrame:
        return self.som.fit(view.vectors(wide))


def merge_groups(pdf: pd.DataFrame, tol: float = 1e-9, include_empty: bool = False) -> pd.DataFrame:
    pdf = pdf.sort_values("cell")
    weights, hits, cells = np.array(pdf["weights"].tolist(), float), pdf["hits"].to_numpy(), pdf["cell"].to_numpy()
    group = np.full(len(cells), -1)
    for i in range(len(cells)):
        if group[i] < 0:
            same = (group < 0) & (np.abs(weights - weights[i]) <= tol).all(axis=1)
            group[same] = i
    rows = []
    for g in np.unique(group):
        at = group == g
        if hits[at].sum() or include_empty:
            rows.append((pdf["element_id"].iloc[0], int(cells[g]), weights[g].tolist(), [int(c) for c in cells[at]], int(hits[at].sum())))
    return pd.DataFrame(rows, columns=["element_id", "group_id", "centroid", "members", "hits"])


def predict(df: DataFrame, pathway: DataFrame) -> DataFrame:
    """The nearest group of each vector, its class, rate and distance.

    An element's groups (as many as its map has cells at most) travel in one array, so every row stays one row.
    """
    books = pathway.groupBy("element_id").agg(F.collect_list(F.struct("group_id", "class", "encounter_rate", "centroid")).alias("__book"))
    far = lambda c: F.sqrt(F.aggregate(F.zip_with("vector", c, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))
    ranked = F.transform("__book", lambda g: F.struct(far(g["centroid"]).alias("distance"), g["group_id"].alias("group_id"), g["class"].alias("class"), g["encounter_rate"].alias("encounter_rate")))
    keys = [c for c in df.columns if c != "vector"]
    return df.join(books, "element_id").withColumn("__g", F.array_min(ranked)).select(*keys, "__g.group_id", "__g.class", "__g.encounter_rate", "__g.distance")


def assign(df: DataFrame, codebook: list[list[float]], metric: str = "l2") -> DataFrame:
    """Nearest code vector by built-in functions only; the codebook is small and a literal."""
    best = nearest(F.col("vector"), codebook, metric)
    return df.withColumn("__b", best).withColumn("cell", F.col("__b.cell")).withColumn("distance", F.col("__b.distance")).drop("__b")


@dataclass
class BatchSomPathway:
    """Whole-data epochs for an element with too many snapshots for one task: partial sums per cell, one small update.

    Rows without a vector do not count, and a task may have none (a file of one row group is read in several tasks).
    """

    rows: int = 10
    cols: int = 10
    epochs: int = 5
    sigma: float = 2.0
    seed: int = 1

    def fit(self, df: DataFrame, width: int) -> np.ndarray:
        cells, df = self.rows * self.cols, df.where("vector IS NOT NULL")
        ends = df.agg(*[F.max(F.abs(F.col("vector")[i])) for i in range(width)]).first()
        weights = np.random.default_rng(self.seed).random((cells, width)) * np.array([e or 0.0 for e in ends])
        y, x = np.divmod(np.arange(cells), self.cols)
        far = (y[:, None] - y) ** 2 + (x[:, None] - x) ** 2
        for epoch in range(self.epochs):
            sigma = max(0.5, self.sigma * (1 - epoch / self.epochs))
            shared = df.sparkSession.sparkContext.broadcast(weights)

            def partial(parts: Iterator[pd.DataFrame], shared=shared, cells=cells, width=width) -> Iterator[pd.DataFrame]:
                w = shared.value
                sums, n = np.zeros((cells, width)), np.zeros(cells)
                for pdf in parts:
                    v = np.array(pdf["vector"].tolist(), float).reshape(len(pdf), -1)
                    for i in range(0, len(v), 4096):
                        b = v[i : i + 4096]
                        win = ((b * b).sum(1)[:, None] - 2 * b @ w.T + (w * w).sum(1)).argmin(axis=1)
                        np.add.at(sums, win, b)
                        np.add.at(n, win, 1)
                at = np.nonzero(n)[0]
                if len(at):  # of no arrays pandas makes a column of numbers
                    yield pd.DataFrame({"cell": at, "n": n[at], "sums": list(sums[at])})

            part = df.select("vector").mapInPandas(partial, "cell long, n double, sums array<double>")
            rows = part.groupBy("cell").agg(F.sum("n").alias("n"), *[F.sum(F.col("sums")[i]).alias(f"s{i}") for i in range(width)]).collect()
            sums, n = np.zeros((cells, width)), np.zeros(cells)
            for r in rows:
                n[r["cell"]] = r["n"]
                sums[r["cell"]] = [r[f"s{i}"] for i in range(width)]
            pull = np.exp(-far / (2 * sigma * sigma))
            mass = pull @ n
            moved = mass > 1e-12
            weights[moved] = (pull @ sums)[moved] / mass[moved, None]
        return weights


def som_quality(df: DataFrame, codebook: list[list[float]], cols: int, label: str | None = None) -> DataFrame:
    """Quantisation error, topographic error (best two cells not adjacent) and purity over all rows with a vector.

    The codebook is broadcast and rows are compared with it in arrays, once for all three: each batch sends one row
    for each cell and label.  Ties go to the lower cell.
    """
    shared = df.sparkSession.sparkContext.broadcast(np.array(codebook, float))

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = shared.value
        for b in batches:
            v = b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
            far = np.empty((len(v), len(weights)))
            for c, w in enumerate(weights):
                d = v - w
                far[:, c] = np.sqrt((d * d).sum(axis=1))
            at = np.arange(len(v))
            best = far.argmin(axis=1)
            near = far[at, best].copy()
            far[at, best] = np.inf
            other = far.argmin(axis=1) if len(weights) > 1 else best
            apart = (np.abs(best // cols - other // cols) > 1) | (np.abs(best % cols - other % cols) > 1)
            rows = pa.table({"cell": best, "label": b.column(1), "n": np.ones(len(v), np.int64), "far": near, "apart": apart.astype(np.int64)})
            yield from rows.group_by(["cell", "label"]).aggregate([("n", "sum"), ("far", "sum"), ("apart", "sum")]).select(["cell", "label", "n_sum", "far_sum", "apart_sum"]).rename_columns(["cell", "label", "n", "far", "apart"]).to_batches()

    rows = df.where("vector IS NOT NULL").select(F.col("vector").cast("array<double>").alias("vector"), (F.lit(0) if label is None else F.col(label)).alias("label"))
    parts = rows.mapInArrow(partial, f"cell long, label {rows.schema['label'].dataType.simpleString()}, n long, far double, apart long")
    counted = parts.groupBy("cell", "label").agg(*[F.sum(c).alias(c) for c in ("n", "far", "apart")])
    cells = counted.groupBy("cell").agg(F.max("n").alias("best"), *[F.sum(c).alias(c) for c in ("n", "far", "apart")])
    share = lambda c: F.try_divide(F.sum(c), F.sum("n"))
    return cells.agg(share("far").alias("quantisation_error"), share("apart").alias("topographic_error"), *([] if label is None else [share("best").alias("purity")]))


def merge_maps(codebooks: DataFrame, tol: float) -> DataFrame:
    """Maps of chunks of one element (chunk in ``part``) as one weighted set of groups."""
    return codebooks.where("hits > 0").groupBy("element_id").applyInPandas(lambda pdf: merge_groups(pdf.sort_values(["part", "cell"]).assign(cell=np.arange(len(pdf))), tol), "element_id string, group_id int, centroid array<double>, members array<int>, hits bigint")
