"""Importance resampling: log ratio of two hashed n-gram models, sampled by Gumbel top-k.

The raw model counts hashed words (as written, between white space) and word pairs of all texts, the target model
those of texts labelled good (at most ``max_target`` of them, by a hash of the id: the one bounded sample here).  The
number of hash cells grows with the words of the corpus, up to 2 ** ``MAX_BITS`` cells, a model that is broadcast.  A
text's weight is the ratio of both models' probabilities of its n-grams.  Gumbel noise, fixed by id and text, is added to the log
weight, and the ``share`` of texts with the largest sums is a sample without replacement by weight.  The default
share is the share of good texts among the labelled ones.

The cut is found exactly, by narrowing a histogram of the sums; the driver sees bins, never the texts' keys
beyond one bin of bounded size.

Defined results: a null or empty text has log ratio 0; very long texts count whole; ``doc_id`` is an integer or a text
of one (others become null and are never a target); a document labelled twice is a target if any label says so; rows tied at the cut are all kept; repeated rows get the
same result; without labels the ratio is 0 and all rows are kept; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, row_uid, text_or_empty
from .features import Hasher, grams

MIN_BITS, MAX_BITS = 14, 20
#: Words of the corpus for each hash cell.
WORDS_A_CELL = 16


def cell_bits(docs: DataFrame) -> int:
    """The width of the hash for a corpus of this many words."""
    words = docs.agg(F.sum(F.regexp_count(text_or_empty(), F.lit(r"[\x20\x09-\x0D]+")).cast("long") + 1)).first()[0] or 0
    return min(MAX_BITS, max(MIN_BITS, (words // WORDS_A_CELL).bit_length()))


def _target_ids(labels: DataFrame, most: int) -> DataFrame:
    good = labels.where("quality = 1 AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    return good.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).withColumn("target", F.lit(1))


def model(docs: DataFrame, labels: DataFrame, max_target: int = 20_000, smooth: float = 1.0, bits: int | None = None) -> np.ndarray:
    """Log ratio of target to raw probability for each hash cell."""
    bits = cell_bits(docs) if bits is None else bits

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, counts = Hasher(bytes.split), np.zeros((2, 1 << bits), np.int64)
        for b in batches:
            for text, target in zip(b.column(0), b.column(1).to_pylist(), strict=True):
                cells, n = np.unique(grams(hasher(text.as_py()), bits, False), return_counts=True)
                counts[0][cells] += n
                if target:
                    counts[1][cells] += n
        cell = np.nonzero(counts[0])[0]
        yield pa.RecordBatch.from_arrays([pa.array(cell.astype(np.int32)), pa.array(counts[0][cell]), pa.array(counts[1][cell])], ["cell", "raw", "target"])

    ids = F.broadcast(_target_ids(labels, max_target))  # max_target rows at most
    marked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().cast("binary").alias("text")).join(ids, "doc_id", "left").select("text", "target")
    sums = marked.mapInArrow(run, "cell int, raw long, target long").groupBy("cell").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toArrow()
    counts = np.zeros((2, 1 << bits))
    at = sums.column("cell").to_numpy()
    counts[0, at], counts[1, at] = sums.column("raw").to_numpy(), sums.column("target").to_numpy()
    if not counts[1].sum():
        return np.zeros(1 << bits)
    counts += smooth
    p = counts / counts.sum(axis=1, keepdims=True)
    return np.log(p[1]) - np.log(p[0])


def score(docs: DataFrame, ratio: np.ndarray) -> DataFrame:
    """doc_id, uid, n_features, log_ratio of each row."""
    bits = len(ratio).bit_length() - 1
    shared = docs.sparkSession.sparkContext.broadcast(ratio)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, w = Hasher(bytes.split), shared.value
        for b in batches:
            cells = [grams(hasher(t.as_py()), bits, False) for t in b.column(2)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(c) for c in cells], pa.int64()), pa.array([float(w[c].sum()) for c in cells], pa.float64())], ["doc_id", "uid", "n_features", "log_ratio"])

    narrow = docs.select(F.col("doc_id").cast("long"), row_uid("doc_id", "text").alias("uid"), text_or_empty().cast("binary").alias("text"))
    return narrow.mapInArrow(run, "doc_id long, uid binary, n_features long, log_ratio double")


def kth_largest(rows: DataFrame, column: str, k: int, enough: int = 10_000, bins: int = 1024) -> float | None:
    """The exact k-th largest value; None where k is 0."""
    low, high = rows.agg(F.min(column), F.max(column)).first()
    if low is None or k <= 0:
        return None
    while True:
        inside = rows.where(F.col(column).between(low, high))
        width = (high - low) / bins
        if not width or low + width == low or inside.count() <= enough:
            values = sorted((r[0] for r in inside.groupBy(column).count().orderBy(F.desc(column)).limit(enough).collect()), reverse=True) if low < high else [low]
            counts = {r[0]: r[1] for r in inside.groupBy(column).count().where(F.col(column).isin(values)).collect()}
            for v in values:
                k -= counts[v]
                if k <= 0:
                    return v
            return values[-1]
        cell = F.least(F.lit(bins - 1), F.floor((F.col(column) - F.lit(low)) / F.lit(width)))
        found = sorted(((r["b"], r["n"], r["lo"], r["hi"]) for r in inside.groupBy(cell.alias("b")).agg(F.count("*").alias("n"), F.min(column).alias("lo"), F.max(column).alias("hi")).collect()), reverse=True)
        for _, n, lo, hi in found:
            if k <= n:
                low, high = lo, hi
                break
            k -= n


def resample(docs: DataFrame, labels: DataFrame, share: float | None = None, seed: int = 11, **options) -> DataFrame:
    """doc_id, n_features, log_ratio, key, kept: one row for each row of ``docs``."""
    if share is None:
        share = labels.where("quality IS NOT NULL").agg(F.avg(F.col("quality").cast("double"))).first()[0]
        share = 1.0 if share is None else share
    bits = F.shiftrightunsigned(F.xxhash64("uid", F.lit(seed)), 12)
    noise = -F.ln(-F.ln((bits + F.lit(0.5)) / F.lit(float(2**52))))
    rows = materialise(score(docs, model(docs, labels, **options)).withColumn("key", F.col("log_ratio") + noise), "ratios")
    cut = kth_largest(rows, "key", round(share * rows.count()))
    return rows.select("doc_id", "n_features", "log_ratio", "key", (F.col("key") >= F.lit(cut) if cut is not None else F.lit(False)).alias("kept"))
