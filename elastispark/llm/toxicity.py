"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Words, word pairs and pairs with one word between are hashed into 2 ** 22 cells; a text has each cell or not.
FTRL gives each coordinate a learning rate of its own and L1 sets most weights to zero, so the model is a short
list that is broadcast (2 ** 22 weights at most, a few thousand in practice).

Training reads at most ``max_rows`` labelled rows whose cells take ``max_bytes`` at most, chosen by a hash of the id (the
one bounded sample here), and none whose ``crc32(doc_id) % 5`` is 0: those are held out.  All rows are scored over their whole texts.

Defined results: a null or empty text gets the score of the bias; very long texts are scored whole; a score of just 0.5
is predicted 1; a document labelled twice is toxic if any label says so, and one that stands in the table twice trains
twice; ``doc_id`` is an integer or a text of one (others become null); a null id is never held out and never trains;
without both labels among the training rows all scores are 0.01; repeated rows each return a row; an empty table
gives an empty result; language, source and other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, text_or_empty
from .features import Hasher, grams

BITS = 22
BIAS = 1 << BITS
UNTRAINED = -4.59511985013459


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 0, F.lit(False))


class Ftrl:
    """FTRL-proximal over sets of cells."""

    def __init__(self, alpha: float = 2.0, beta: float = 1.0, l1: float = 4.0, l2: float = 0.0):
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2
        self.z, self.n = np.zeros(BIAS + 1), np.zeros(BIAS + 1)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        l1 = np.where(at == BIAS, 0.0, self.l1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, label: int) -> None:
        w = self.weights(at)
        g = 1 / (1 + np.exp(-np.clip(w.sum(), -30, 30))) - label
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g


def train(docs: DataFrame, labels: DataFrame, max_rows: int = 16384, epochs: int = 8, least: int = 3, max_bytes: int = 256_000_000) -> dict[int, float]:
    """Weights that are not zero, by cell.  Cells in fewer than ``least`` training texts stay out."""

    def featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for b in batches:
            cells = [np.unique(grams(hasher(t), BITS, True)).astype(np.int32).tobytes() for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(cells, pa.binary())], ["doc_id", "toxic", "cells"])

    def learn(table: pa.Table) -> pa.Table:
        table = table.sort_by([("doc_id", "ascending"), ("cells", "ascending")])
        label, model, order = table.column("toxic").to_pylist(), Ftrl(), np.random.default_rng(5)
        texts = np.zeros(BIAS, np.int32)
        for c in table.column("cells"):
            texts[np.frombuffer(c.as_buffer(), np.int32)] += 1
        rows = []
        for c in table.column("cells"):
            at = np.frombuffer(c.as_buffer(), np.int32)
            rows.append(np.append(at[texts[at] >= least], np.int32(BIAS)))
        for _ in range(epochs if len(set(label)) > 1 else 0):
            for i in order.permutation(len(rows)).tolist():
                model.learn(rows[i], label[i])
        w = model.weights(np.arange(BIAS + 1))
        at = np.append(np.nonzero(w[:BIAS])[0], BIAS)
        if len(set(label)) < 2:
            w[BIAS] = UNTRAINED
        return pa.table({"cell": at, "weight": w[at]})

    chosen = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic")).where(~held_out(F.col("doc_id")))
    chosen = F.broadcast(chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows))  # max_rows rows at most
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().cast("binary").alias("text")).join(chosen, "doc_id").select("doc_id", "toxic", "text").mapInArrow(featurise, "doc_id long, toxic int, cells binary")
    rows = materialise(rows, "features")
    sizes = rows.groupBy("doc_id").agg(F.sum(F.octet_length("cells")).alias("bytes"))  # max_rows rows at most
    total = F.sum("bytes").over(Window.orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.join(F.broadcast(sizes.withColumn("total", total).where(F.col("total") <= max_bytes).select("doc_id")), "doc_id", "left_semi")
    found = rows.groupBy(F.lit(0).alias("all")).applyInArrow(learn, "cell long, weight double").collect()
    return {r["cell"]: r["weight"] for r in found} or {BIAS: UNTRAINED}


def score(docs: DataFrame, weights: dict[int, float]) -> DataFrame:
    """doc_id, held_out, score, predicted: one row for each row of ``docs``."""
    shared = docs.sparkSession.sparkContext.broadcast(weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, w = Hasher(), np.zeros(BIAS + 1)
        for k, v in shared.value.items():
            w[k] = v
        for b in batches:
            out = []
            for text in b.column(2).to_pylist():
                cells = grams(hasher(text), BITS, True)
                cells = np.unique(cells[w[cells] != 0])
                out.append(float(1 / (1 + np.exp(-np.clip(w[BIAS] + w[cells].sum(), -30, 30)))))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.float64()), pa.array([int(x >= 0.5) for x in out], pa.int32())], ["doc_id", "held_out", "score", "predicted"])

    narrow = docs.select(F.col("doc_id").cast("long"), held_out(F.col("doc_id")).alias("held_out"), text_or_empty().cast("binary").alias("text"))
    return narrow.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def toxicity(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    return score(docs, train(docs, labels, **options))
