"""SimHash near-duplicate groups: pigeonhole shards, a BK-tree in each shard, connected components.

A fingerprint is linked to every other one within ``radius`` differing bits.  64 bits are cut into
``radius + g`` blocks, so two linked fingerprints agree on at least ``g`` whole blocks; each choice of ``g``
blocks with some of their bits is a shard, and linked fingerprints meet in one.  Of each block only as many bits
name a shard as leave about ``SHARD`` fingerprints in it, so there are few shards and the search inside is that of
a BK-tree: children keyed by their integer Hamming distance to the parent, followed along the edges within the radius.

A tree over all fingerprints has no size bound and is never broadcast.  A shard is cut into trees of at most
``tree_size`` fingerprints; each tree goes, with one block of queries of the same shard, to a task of its own.
Shards give a spanning forest of their links, never all pairs.

Defined results: a null text counts as empty; texts without a word have fingerprint zero and link like any
other; very long texts count whole; a bit that is set in just half of the shingles is 0; equal fingerprints are one
key; ``doc_id`` is an integer or a text of one (others become null); repeated rows each return a row; a row with a null id takes part in its group but never names it
(``component_id`` is null where a whole group has no id); an empty table gives an empty result; further
columns are left out of the query and kept by ``keep_one``.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import keep, materialise, row_uid, text_or_empty

SEED = 42
SALTS = 32
#: Fingerprints that an even shard holds.
SHARD = 1024


def fingerprint(text: bytes, shingle: int = 4) -> int:
    """Unsigned SimHash of the word shingles of ``text``, repeats included."""
    words = text.lower().split()
    if not words:
        return 0
    joined, digest = b" ".join(words), xxhash.xxh64_digest
    if len(words) <= shingle:
        bits = digest(joined, SEED)
        return int.from_bytes(bits, "big")
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate([[0], ends[:-1]])[: len(words) - shingle + 1].tolist()
    stops = (ends[shingle - 1 :] - 1).tolist()
    digests = b"".join([digest(joined[s:e], SEED) for s, e in zip(starts, stops, strict=True)])
    rows = np.frombuffer(digests, np.uint8).reshape(-1, 8)
    ones = np.zeros(64, np.int64)
    for i in range(0, len(rows), 4096):
        ones += np.unpackbits(rows[i : i + 4096], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(rows)).tobytes(), "big")


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """doc_id, uid, fp (signed): one row for each row of ``docs``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [fingerprint(t, shingle) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array(np.array(fps, np.uint64).astype(np.int64), pa.int64())],
                ["doc_id", "uid", "fp"],
            )

    narrow = docs.select(F.col("doc_id").cast("long"), row_uid("doc_id", "text").alias("uid"), text_or_empty().cast("binary").alias("text"))
    return narrow.mapInArrow(run, "doc_id long, uid binary, fp long")


class Forest:
    """Disjoint sets; the smaller set is always the one relabelled."""

    def __init__(self, n: int):
        self.label = np.arange(n)
        self.members: dict[int, list[int]] = {}

    def join(self, a: int, b: int) -> None:
        x, y = int(self.label[a]), int(self.label[b])
        if x == y:
            return
        mx, my = self.members.pop(x, None) or [x], self.members.pop(y, None) or [y]
        if len(mx) < len(my):
            x, mx, my = y, my, mx
        self.label[my] = x
        mx.extend(my)
        self.members[x] = mx

    def join_pairs(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            apart = self.label[a] != self.label[b]
            a, b = a[apart], b[apart]
            for i, j in zip(a[:256].tolist(), b[:256].tolist(), strict=True):
                self.join(i, j)
            a, b = a[256:], b[256:]


class BKTree:
    """BK-tree over distinct 64-bit keys; small subtrees stay flat arrays."""

    def __init__(self, keys: np.ndarray, at: np.ndarray, leaf: int = 16):
        self.keys, self.nodes, self.compared = keys, 0, 0
        self.root: tuple = ()
        todo: list[tuple[dict | None, int, np.ndarray]] = [(None, 0, at)]
        while todo:
            parent, edge, part = todo.pop()
            if len(part) <= leaf:
                node: tuple = (None, part)
            else:
                children: dict[int, tuple] = {}
                self.nodes += 1
                node = (int(part[0]), children)
                rest = part[1:]
                far = np.bitwise_count(keys[rest] ^ keys[part[0]])
                for d in np.unique(far).tolist():
                    todo.append((children, d, rest[far == d]))
            if parent is None:
                self.root = node
            else:
                parent[edge] = node

    def search(self, queries: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (query, key of the tree within ``radius``), in parts; queries are places in ``keys`` like the tree's own."""
        keys, todo = self.keys, [(self.root, queries)]
        while todo:
            (pivot, below), asked = todo.pop()
            self.compared += len(asked) * (len(below) if pivot is None else 1)
            if pivot is None:
                step = max(1, 2_000_000 // max(1, len(below)))
                for i in range(0, len(asked), step):
                    part = asked[i : i + step]
                    q, t = np.nonzero(np.bitwise_count(keys[part][:, None] ^ keys[below][None, :]) <= radius)
                    yield part[q], below[t]
                continue
            far = np.bitwise_count(keys[asked] ^ keys[pivot]).astype(np.int64)
            near = asked[far <= radius]
            yield near, np.full(len(near), pivot)
            for edge, child in below.items():
                if (follow := np.abs(far - edge) <= radius).any():
                    todo.append((child, asked[follow]))

    def link(self, queries: np.ndarray, radius: int, forest: Forest) -> None:
        """Join each query with every key of the tree within ``radius``."""
        for q, t in self.search(queries, radius):
            forest.join_pairs(q, t)


def link_shard(keys: np.ndarray, side: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Star edges (key, smallest key of its set).  side 0: in tree and queries, 1: tree only, 2: queries only."""
    forest, at = Forest(len(keys)), np.arange(len(keys))
    BKTree(keys, at[side != 2]).link(at[side != 1], radius, forest)
    sets = [np.array(m) for m in forest.members.values()]
    if not sets:
        return keys[:0], keys[:0]
    signed = keys.view(np.int64)
    lows = [m[np.argmin(signed[m])] for m in sets]
    a = np.concatenate([m[m != low] for m, low in zip(sets, lows, strict=True)])
    b = np.concatenate([np.full(len(m) - 1, low) for m, low in zip(sets, lows, strict=True)])
    return keys[a], keys[b]


def _blocks(n: int, radius: int) -> tuple[int, int, int]:
    """Blocks, how many of them name a shard and how many bits of each, so that even fingerprints make shards of ``SHARD``."""
    need = max(0, (max(1, n) // SHARD).bit_length())
    for g in range(1, 6):
        if need <= g * (64 // (radius + g)):
            return radius + g, g, -(-need // g)
    return radius + 6, 6, 64 // (radius + 6)


def _shard_columns(blocks: int, g: int, bits: int) -> list[Column]:
    if not bits:  # one shard holds all
        return [F.struct(F.lit(0).cast("short").alias("table"), F.lit(0).cast("long").alias("bits"))]
    starts = [64 * i // blocks for i in range(blocks)]
    shards = []
    for k, chosen in enumerate(combinations(range(blocks), g)):
        mask = sum(((1 << bits) - 1) << starts[i] for i in chosen)
        mask -= (mask >> 63) << 64
        shards.append(F.struct(F.lit(k).cast("short").alias("table"), F.col("fp").bitwiseAND(F.lit(mask).cast("long")).alias("bits")))
    return shards


def links(fps: DataFrame, n: int, radius: int = 4, tree_size: int = 4096) -> DataFrame:
    """Edges a, b that span the components of the fingerprints in column ``fp`` (distinct, ``n`` of them)."""
    keyed = fps.select("fp", F.explode(F.array(*_shard_columns(*_blocks(n, radius)))).alias("s")).select("fp", "s.table", "s.bits")
    hot = keyed.groupBy("table", "bits").count().where(F.col("count") > tree_size).select("table", "bits", F.ceil(F.col("count") / tree_size).cast("int").alias("trees"))
    block = F.pmod(F.xxhash64("fp"), F.col("trees")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("trees") - 1)).alias("other")
    placed = (
        keyed.join(hot, ["table", "bits"], "left")
        .withColumn("trees", F.coalesce("trees", F.lit(1)))
        .withColumn("own", block)
        .select("table", "bits", "fp", "own", other)
        .select("table", "bits", "fp", F.least("own", "other").alias("tree"), F.greatest("own", "other").alias("query"), F.when(F.col("own") == F.col("other"), 0).when(F.col("own") < F.col("other"), 1).otherwise(2).cast("byte").alias("side"))
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def solve(batch: pa.Table, last: bool) -> tuple[pa.RecordBatch, pa.Table]:
            cols = [batch.column(c).combine_chunks().to_numpy(zero_copy_only=False) for c in ("table", "bits", "tree", "query")]
            new = np.ones(batch.num_rows, bool)
            if batch.num_rows:
                new[1:] = np.any([c[1:] != c[:-1] for c in cols], axis=0)
            at = np.append(np.nonzero(new)[0], batch.num_rows)
            done = len(at) - 1 if last else len(at) - 2
            keys = batch.column("fp").combine_chunks().to_numpy(zero_copy_only=False).view(np.uint64)
            side = batch.column("side").combine_chunks().to_numpy(zero_copy_only=False)
            sizes, found = np.diff(at), []
            for i in np.nonzero(sizes[: max(done, 0)] > 1)[0].tolist():
                a, b = link_shard(keys[at[i] : at[i + 1]], side[at[i] : at[i + 1]], radius)
                if len(a):
                    found.append((a, b))
            a, b = ([np.concatenate(x).view(np.int64) for x in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 2)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"]), batch.slice(int(at[max(done, 0)]))

        for b in batches:
            out, rest = solve(pa.Table.from_batches([*held, b]), False)
            held = rest.to_batches()
            yield out
        if held:
            yield solve(pa.Table.from_batches(held), True)[0]

    return placed.repartition("table", "bits", "tree", "query").sortWithinPartitions("table", "bits", "tree", "query").mapInArrow(run, "a long, b long").where("a <> b").distinct()


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """node, root for every node of an edge; root is the smallest node reachable.

    Alternating large-star and small-star contraction.  Hubs are pre-aggregated before each shuffle, and each
    round is written to the shared folder, so no round depends on the state of an executor.
    """
    now = materialise(edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi > lo"), "edges")
    state = now.agg(F.count("*"), F.bit_xor(F.xxhash64("hi", "lo"))).first()
    for _ in range(rounds):
        if not state[0]:
            break
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").select(F.when(F.col("lo") == F.col("m"), F.col("hi")).otherwise(F.col("lo")).alias("hi"), F.col("m").alias("lo"))
        now = materialise(small.distinct(), "edges")
        after = now.agg(F.count("*"), F.bit_xor(F.xxhash64("hi", "lo"))).first()
        if after == state:
            break
        state = after
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(now.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())


def near_duplicates(docs: DataFrame, shingle: int = 4, radius: int = 4, tree_size: int = 4096) -> tuple[DataFrame, DataFrame]:
    """(doc_id, uid, fp of each row; fp, component_id, keeper of each fingerprint)."""
    rows = materialise(fingerprints(docs, shingle), "fingerprints")
    reps = rows.groupBy("fp").agg(F.min("doc_id").alias("low"), F.min(F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", "uid")).alias("first"))
    n = reps.count()
    roots = connected_components(links(reps.select("fp"), n, radius, tree_size))
    placed = reps.join(roots.withColumnRenamed("node", "fp"), "fp", "left")
    alone = placed.where("root IS NULL").select("fp", F.col("low").alias("component_id"), F.col("first.uid").alias("keeper"))
    # A large component meets its one row of results in ``SALTS`` parts.
    linked = placed.where("root IS NOT NULL").withColumn("salt", F.pmod(F.xxhash64("fp"), F.lit(SALTS)))
    ends = linked.groupBy("root").agg(F.min("low").alias("component_id"), F.min("first").alias("first")).select("root", "component_id", F.col("first.uid").alias("keeper"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))).alias("salt"))
    return rows, alone.unionByName(linked.select("fp", "root", "salt").join(ends.hint("merge"), ["root", "salt"]).select("fp", "component_id", "keeper"))


def components(docs: DataFrame, **options) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: one row for each row of ``docs``."""
    rows, groups = near_duplicates(docs, **options)
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return rows.join(groups, "fp").select("doc_id", hexed.alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row left of each group: the one with the smallest id; of equal rows any one."""
    rows, groups = near_duplicates(docs, **options)
    return keep(docs, rows.select("uid"), groups.select(F.col("keeper").alias("uid")).distinct())
