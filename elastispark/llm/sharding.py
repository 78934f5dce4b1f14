"""Rendezvous hashing of stable record keys over weighted shards (DataFrame functions only).

A row goes to the shard with the highest ``weight / -ln(u)``, ``u`` a uniform hash of key and shard.  The key
is ``doc_id`` (null: the empty key), so nothing but the id, the weights and the shard count decides, and a new
shard takes rows from the others only into itself.

Slots number the rows of a shard without gaps.  A shard is cut into ``cells`` by a hash of id and text, rows
are numbered inside their cell, and the counts of the cells before are added; no task sorts a whole shard.

Defined results: a null text has no bytes and the CRC of the empty text; very long texts are sized whole; ties of
scores go to the smaller shard, ties of slots by CRC, size and id; repeated rows each get a slot; an
empty table gives an empty result; input columns that clash with a new column are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, text_or_empty

LAW = "key"


def _uniform(digests: str, j: int) -> Column:
    """52 bits of the j-th half digest, as an integer."""
    half = F.substring(F.col(digests)[j // 2], 1 + 16 * (j % 2), 13)
    return F.conv(half, 16, 10).cast("long")


def _best(digests: str, first: int, weights: list[float]) -> Column:
    entries = []
    for j, w in enumerate(weights, first):
        u = (_uniform(digests, j) + F.lit(0.5)) / F.lit(float(2**52))
        entries.append(F.struct((F.lit(-float(w)) / F.ln(u)).alias("score"), F.lit(-j).alias("shard")))
    return F.array_max(F.array(*entries))


def assign(docs: DataFrame, shards: int = 40, weights: list[float] | None = None, grown_weight: float = 1.0, cells: int = 64, write: bool = False) -> DataFrame:
    """``docs`` with size, text_crc32, law, shard, slot, grown_shard (the shard if there were one more)."""
    weights = [1.0] * shards if weights is None else list(weights)
    if len(weights) != shards or not shards or min(weights) <= 0:
        raise ValueError("one positive weight for each shard is needed")
    new = ["size", "text_crc32", "law", "shard", "slot", "grown_shard"]
    rest = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in new]
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    digests = F.array(*[F.md5(F.concat(key, F.lit(f":{i}"))) for i in range(math.ceil((shards + 2) / 2))])
    body = text_or_empty() if "text" in docs.columns else None
    size, crc = ((F.octet_length(body) + 16).cast("long"), F.crc32(body)) if body is not None else (F.col("__size"), F.col("__crc"))
    hashed = docs.select(*rest, size.alias("size"), crc.alias("text_crc32"), digests.alias("__d"))
    scored = hashed.select(*rest, "size", "text_crc32", _best("__d", 0, weights).alias("__best"), _best("__d", shards, [grown_weight]).alias("__grown"), _uniform("__d", shards + 1).alias("__order"))
    placed = scored.select(
        *rest, "size", "text_crc32", F.lit(LAW).alias("law"),
        (-F.col("__best.shard")).alias("shard"),
        F.when(F.col("__grown.score") > F.col("__best.score"), shards).otherwise(-F.col("__best.shard")).alias("grown_shard"),
        "__order", F.pmod(F.col("__order") + F.col("text_crc32"), F.lit(cells)).cast("int").alias("__cell"),
    )
    # Counting and numbering both read the placed rows; narrow ones are written, so that they are hashed once.
    placed = materialise(placed, "placed") if write else placed
    # The cells are a fixed number for each shard, whatever the input: this table is small by construction.
    before = Window.partitionBy("shard").orderBy("__cell").rowsBetween(Window.unboundedPreceding, -1)
    counts = placed.groupBy("shard", "__cell").count()
    offsets = counts.select("shard", "__cell", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("__offset"))
    inside = Window.partitionBy("shard", "__cell").orderBy("__order", "text_crc32", "size", "doc_id")
    numbered = placed.withColumn("__n", F.row_number().over(inside) - 1).join(F.broadcast(offsets), ["shard", "__cell"])
    return numbered.select(*rest, "size", "text_crc32", "law", "shard", (F.col("__n") + F.col("__offset")).cast("long").alias("slot"), F.col("grown_shard").cast("int").alias("grown_shard"))


def assignment(docs: DataFrame, **options) -> DataFrame:
    """Only the ids and the assignment; texts are not shuffled."""
    body = text_or_empty()
    narrow = docs.select("doc_id", (F.octet_length(body) + 16).cast("long").alias("__size"), F.crc32(body).alias("__crc"))
    return assign(narrow, write=True, **options).drop("__size", "__crc")
