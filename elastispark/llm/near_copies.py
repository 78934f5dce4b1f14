"""Near copies by word shingles: SimHash in shards of rare shingles, exact verification, connected components.

A text is the set of its distinct ``shingle``-word shingles in lower case (a shorter text is one shingle, a text
without words the empty one).  Two texts are linked if their sets' Jaccard similarity is ``least`` per cent or
more; of each component of links the row with the smallest id stays.

At this similarity the 64-bit fingerprints of two texts lie about ten bits apart, often more than fifteen: too far
for shards by blocks of bits.  A shard is therefore a rare shingle.  Every set is put in one order, shingles that
are frequent in a sample last; two sets that reach the similarity share a shingle among the first
n - ceil(least * n) + 1 of each, so they meet in a shard and no pair is missed whatever the sample.  In a shard of
up to ``SMALL`` sets, a leaf of a BK-tree, all pairs are candidates.  In a larger one the key nearest to the majority of
each bit leads, which in a group of edited copies is the text that they were made of: whatever a BK-tree over the shard's
fingerprints finds within ``RADIUS`` bits of it is linked to it and left out, then the next one leads, so a group of
copies gives one link for each member, not the square.  Then the larger shards are met once more, for the pairs that
are still in different components, without regard to fingerprints: the exact check of what the trees do not reach.
Links count only after both whole sets were compared.  Most candidates merely share a passage and fall before that to
a bound without error: two parity signatures (bit h mod ``PARITY`` of each shingle's hash, by exclusive or) differ in
no more bits than the sets differ in shingles.  So the result is exact.

Shards of more than ``BLOCK`` sets are cut into blocks there, and each pair of blocks goes to a task of its own; in
the first pass they are led block by block.

Defined results: a null text counts as empty, texts without a word are equal to each other; very long texts count
whole; ties are broken by the smallest id; repeated rows leave one; a row with a null id takes part and stays only
where no row of its group has an id; an empty table gives an empty result; further columns are kept as they are.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import few, keep, materialise, row_uid, text_or_empty
from .simhash import BKTree, connected_components

SAMPLE, FREQUENT, MAX_FREQUENT = 16, 4, 1 << 17
SMALL, RADIUS, BLOCK, SALT, PARITY = 16, 22, 1 << 17, 512, 1024
#: Leaders of a shard that are looked for in the middle of the keys; the others come in order.
MEDIANS = 8
#: Leaders that are searched around at once, fewer where they take each other or would find more keys than this.
LEADERS, FOUND = 256, 500_000
_MIX = np.uint64(0x9E3779B97F4A7C15)


class Shingler:
    """Sorted distinct 64-bit hashes of a text's shingles; word hashes are remembered."""

    def __init__(self, shingle: int, full: int = 200_000):
        self.shingle, self.full = shingle, full
        self.known: dict[bytes, int] = {}

    def __call__(self, text: bytes) -> np.ndarray:
        words, known = text.lower().split(), self.known
        if len(known) > self.full:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh64_intdigest(w)
        hashes = np.array([known[w] for w in words], np.uint64)
        width = min(self.shingle, len(words))
        x = np.full(len(words) - width + 1, width, np.uint64)
        for k in range(width):
            x = (x ^ hashes[k : len(hashes) - width + 1 + k]) * _MIX
            x ^= x >> np.uint64(29)
        return np.unique(x).view(np.int64)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long"), row_uid("doc_id", "text").alias("uid"), text_or_empty().cast("binary").alias("text"))


def frequent(docs: DataFrame, shingle: int) -> np.ndarray:
    """At most ``MAX_FREQUENT`` shingles that are frequent in a sample of the texts, rarest first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = Shingler(shingle)
        for b in batches:
            found = [sets(t) for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found) if found else np.zeros(0, np.int64))], ["token"])

    # Equal texts are in the sample together or not at all, and copies are no reason to put a shingle last.
    sample = _texts(docs).where(F.pmod(F.xxhash64("text"), F.lit(SAMPLE)) == 0).select("text")
    counts = sample.mapInArrow(run, "token long").groupBy("token").count().where(F.col("count") >= FREQUENT)
    top = counts.orderBy(F.col("count").desc(), "token").limit(MAX_FREQUENT).collect()
    return np.array([r[0] for r in reversed(top)], np.int64)


def _simhash(s: np.ndarray) -> int:
    bits = np.unpackbits(s.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * bits > len(s)).view(np.int64)[0])


def _parity(s: np.ndarray) -> bytes:
    return np.packbits(np.bincount(s & (PARITY - 1), minlength=PARITY).astype(np.uint8) & 1).tobytes()


def prefixes(docs: DataFrame, shingle: int, least: int, last: np.ndarray) -> DataFrame:
    """doc_id, uid, sid (identity of the set), n (its size), fp, parity, prefix: one row for each row of ``docs``."""
    order = np.argsort(last, kind="stable")
    ordered = last[order]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = Shingler(shingle)
        for b in batches:
            sids, sizes, fps, odd, parts = [], [], [], [], []
            for t in b.column(2):
                s = sets(t.as_py())
                keep = len(s) - -(-len(s) * least // 100) + 1
                sids.append(xxhash.xxh64_intdigest(s.tobytes()))
                sizes.append(len(s))
                fps.append(_simhash(s))
                odd.append(_parity(s))
                if len(ordered):
                    at = np.minimum(np.searchsorted(ordered, s), len(ordered) - 1)
                    hot = ordered[at] == s
                    s = np.concatenate([s[~hot], last[np.sort(order[at[hot]])]])
                parts.append(s[:keep].copy())
            ends = np.cumsum([0, *map(len, parts)])
            tokens = np.concatenate(parts) if parts else np.zeros(0, np.int64)
            prefix = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(tokens, pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.array(sids, np.uint64).view(np.int64)), pa.array(sizes, pa.int32()), pa.array(fps, pa.int64()), pa.array(odd, pa.binary()), prefix], ["doc_id", "uid", "sid", "n", "fp", "parity", "prefix"])

    return _texts(docs).mapInArrow(run, "doc_id long, uid binary, sid long, n int, fp long, parity binary, prefix array<long>")


Group = dict[str, np.ndarray]
Pairs = Iterator[tuple[np.ndarray, np.ndarray]]


def _led(g: Group) -> Pairs:
    """All pairs of a small shard; in a larger one each leader with the keys that a BK-tree finds around it and none has taken yet."""
    fp = g["fp"].view(np.uint64)
    if len(fp) <= SMALL:  # no more than a leaf
        for i in range(len(fp) - 1):
            yield np.full(len(fp) - 1 - i, i), np.arange(i + 1, len(fp))
        return
    # Sets of one fingerprint are one key; ``rows`` has them together.
    keys, key, sizes = np.unique(fp, return_inverse=True, return_counts=True)
    rows, starts = np.argsort(key, kind="stable"), np.cumsum(sizes) - sizes
    free, tree, size, turn, step = np.full(len(fp), True), None, 0, 0, 1
    while len(rest := np.nonzero(free)[0]) > 1:
        if turn < MEDIANS:
            bits = np.unpackbits(fp[rest].view(np.uint8).reshape(-1, 8), axis=1)
            middle = np.packbits(2 * bits.sum(axis=0, dtype=np.int64) > len(rest)).view(np.uint64)
            leads = rest[[int(np.bitwise_count(fp[rest] ^ middle).argmin())]]
        else:
            leads = rest[:step]
        held = np.unique(key[rest])
        if tree is None or 2 * len(held) < size:
            tree, size = BKTree(keys, held), len(held)
        found = list(tree.search(np.unique(key[leads]), RADIUS))
        asked, near = (np.concatenate(x) for x in zip(*found, strict=True))
        by_lead = np.argsort(asked, kind="stable")
        asked, near = asked[by_lead], near[by_lead]
        led = 0
        for first in leads.tolist():
            if free[first]:
                free[first], led = False, led + 1
                around = near[np.searchsorted(asked, key[first]) : np.searchsorted(asked, key[first], "right")]
                n = sizes[around]
                mine = rows[np.repeat(starts[around] - np.cumsum(n) + n, n) + np.arange(n.sum())]
                mine = mine[free[mine]]
                free[mine] = False
                yield np.full(len(mine), first), mine
        turn, step = turn + 1, int(min(LEADERS, 2 * led, max(1, FOUND * len(leads) // max(1, len(near)))))


def _apart(g: Group, least: int) -> Pairs:
    """All pairs of different components in a block (side 0) or between two (sides 1 and 2)."""
    n, side = g["n"], g["side"]
    _, root, counts = np.unique(g["root"], return_inverse=True, return_counts=True)
    main = int(np.argmax(counts))
    for h in np.nonzero(root != main)[0].tolist():
        j = np.arange(np.searchsorted(n, -(-n[h] * least // 100)), np.searchsorted(n, n[h] * 100 // least, "right"))
        j = j[(root[j] != root[h]) & ((root[j] == main) | (j > h)) & ((side[h] == 0) | (side[j] != side[h]))]
        yield np.full(len(j), h), j


def _alike(one: np.ndarray, other: np.ndarray, n: np.ndarray, least: int) -> np.ndarray:
    """Whether sets of ``n`` shingles together can reach the similarity by the parity of both."""
    return np.bitwise_count(one ^ other).sum(axis=1, dtype=np.int64) * (100 + least) <= n * (100 - least)


def _bits(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint64).reshape(-1, PARITY // 64)


def _candidates(g: Group, pairs: Pairs, least: int) -> np.ndarray:
    """Rows (a, b), a < b, of the pairs that can reach the similarity if this shard's shingle is the first they share."""
    n, pos, sid = g["n"], g["pos"], g["sid"]
    found, held = [np.zeros((0, 2), np.int64)], 0
    for i, j in pairs:
        shared = np.minimum(n[i] - pos[i], n[j] - pos[j])
        ok = (100 + least) * shared >= least * (n[i] + n[j])
        if "parity" in g:
            i, j = i[ok], j[ok]
            ok = _alike(g["parity"][i], g["parity"][j], n[i] + n[j], least)
        if ok.any():
            x, y = sid[i[ok]], sid[j[ok]]
            found.append(np.stack([np.minimum(x, y), np.maximum(x, y)], axis=1))
            held += len(x)
            if held > 500_000:
                found = [np.unique(np.concatenate(found), axis=0)]
                held = len(found[0]) // 2
    return np.concatenate(found)


def _by_group(keys: list[str], solve: Callable[[Group], list[tuple[int, np.ndarray]]], most: int) -> Callable:
    """Rows (kind, a, b) that ``solve`` makes of each group of sorted rows; a group over ``most`` rows comes in parts."""

    def rows(table: pa.Table, done: int, starts: np.ndarray) -> pa.RecordBatch:
        cols = {c: table.column(c).to_numpy()[:done].astype(np.int64, copy=False) for c in table.column_names if c != "parity"}
        if "parity" in table.column_names:
            cols["parity"] = _bits(table.column("parity").slice(0, done))
        kinds, found = [], [np.zeros((0, 2), np.int64)]
        for s, e in zip(starts.tolist(), [*starts[1:].tolist(), done], strict=True):
            if e - s > 1:
                for kind, ab in solve({c: v[s:e] for c, v in cols.items()}):
                    kinds.append(np.full(len(ab), kind, np.int8))
                    found.append(ab)
        ab = np.concatenate(found)
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(kinds) if kinds else np.zeros(0, np.int8)), pa.array(ab[:, 0].copy()), pa.array(ab[:, 1].copy())], ["kind", "a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in chain(batches, [None]):
            held += [] if b is None else [b]
            table = pa.Table.from_batches(held) if held else None
            if table is None or not table.num_rows:
                continue
            new = np.any([np.diff(table.column(k).to_numpy()) != 0 for k in keys], axis=0)
            starts = np.concatenate([[0], np.nonzero(new)[0] + 1])
            done = table.num_rows if b is None or table.num_rows - starts[-1] >= most else int(starts[-1])
            if done:
                yield rows(table, done, starts[starts < done])
                held = table.slice(done).to_batches()

    return run


def first_pass(tokens: DataFrame, least: int) -> DataFrame:
    """kind 0: distinct pairs a < b of sets; kind 1: shards of more than ``SMALL`` sets, with their size."""

    def solve(g: Group) -> list[tuple[int, np.ndarray]]:
        # A repeated row stands in the shard more than once.
        once = np.concatenate([[True], np.diff(g["sid"]) != 0])
        g = {c: v[once] for c, v in g.items()}
        size = len(g["sid"])
        large = np.array([[g["token"][0], size]] if size > SMALL else np.zeros((0, 2)), np.int64).reshape(-1, 2)
        return [(0, _candidates(g, _led(g), least)), (1, large)]

    rows = tokens.repartition("token").sortWithinPartitions("token", "sid").mapInArrow(_by_group(["token"], solve, BLOCK), "kind byte, a long, b long")
    return rows.groupBy("kind", "a", F.when(F.col("kind") == 0, F.col("b")).alias("key")).agg(F.sum(F.when(F.col("kind") == 1, F.col("b"))).alias("size")).select("kind", "a", F.coalesce("key", "size").alias("b"))


def second_pass(tokens: DataFrame, large: DataFrame, least: int) -> DataFrame:
    """a, b: distinct pairs of different components in the shards ``large`` (token, size).  ``tokens`` with root."""

    def solve(g: Group) -> list[tuple[int, np.ndarray]]:
        by_size = np.argsort(g["n"], kind="stable")
        g = {c: v[by_size] for c, v in g.items()}
        return [(0, _candidates(g, _apart(g, least), least))]

    blocks = F.ceil(F.col("size") / F.lit(BLOCK)).cast("int")
    own = tokens.join(large.select("token", blocks.alias("blocks")), "token").withColumn("own", F.pmod(F.xxhash64("sid"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    side = F.when(F.col("own") == F.col("other"), 0).when(F.col("own") < F.col("other"), 1).otherwise(2)
    keys = ["token", "low", "high"]
    placed = own.select("token", F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"), "sid", "n", "pos", "root", "parity", side.alias("side"))
    return placed.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(_by_group(keys, solve, 4 * BLOCK), "kind byte, a long, b long").select("a", "b").distinct()


def sieved(pairs: DataFrame, sets: DataFrame, least: int) -> DataFrame:
    """The pairs that can reach the similarity by the parity of their sets.  ``sets``: sid, n, parity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = b.column(2).to_numpy().astype(np.int64) + b.column(3).to_numpy()
            yield b.select(["a", "b"]).filter(pa.array(_alike(_bits(b.column(4)), _bits(b.column(5)), n, least)))

    of = lambda k, t: sets.select(F.col("sid").alias(k), F.col("n").alias(f"n{t}"), F.col("parity").alias(f"p{t}"))
    both = pairs.join(of("a", 0), "a").join(of("b", 1), "b").select("a", "b", "n0", "n1", "p0", "p1")
    return both.mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, shingle: int, least: int) -> DataFrame:
    """The written ``pairs`` whose whole sets reach the similarity.  ``texts``: sid, text.

    The partners of each set come to it, in salted parts of about ``SALT``; each partner's text is sent once a pair.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, a, mine = Shingler(shingle), None, np.zeros(0, np.int64)
        for b in batches:
            found = []
            for hub, sid, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                s = sets(text.as_py())
                if sid == hub:
                    a, mine = hub, s
                    continue
                assert hub == a
                shared = len(mine) + len(s) - len(np.union1d(mine, s))
                if shared * (100 + least) >= (len(mine) + len(s)) * least:
                    found.append((hub, sid))
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([y for _, y in found], pa.int64())], ["a", "b"])

    parts = pairs.groupBy("a").agg(F.ceil(F.count("*") / F.lit(SALT)).alias("parts"))
    asked = pairs.join(parts, "a").select(F.col("a").alias("hub"), F.pmod(F.xxhash64("b"), F.col("parts")).alias("salt"), F.col("b").alias("sid"), F.lit(1).alias("role"))
    hubs = asked.select("hub", "salt", F.col("hub").alias("sid"), F.lit(0).alias("role")).distinct()
    sent = asked.unionByName(hubs).join(texts, "sid").repartition("hub", "salt").sortWithinPartitions("hub", "salt", "role")
    return sent.select("hub", "sid", "text").mapInArrow(run, "a long, b long")


def _asked_texts(asked: DataFrame, firsts: DataFrame, docs: DataFrame) -> DataFrame:
    """sid, text of the written table of sets ``asked``, written once: the only texts that are dealt out."""
    wanted = materialise(firsts.join(asked, "sid").select("sid", "uid"), "wanted")
    return materialise(_texts(docs).join(few(wanted), "uid").select("sid", "text").groupBy("sid").agg(F.first("text").alias("text")), "texts")


def groups(docs: DataFrame, shingle: int = 5, least: int = 80) -> tuple[DataFrame, DataFrame]:
    """(doc_id, uid, sid of each row; sid, root, first row of each set; sets of one root are one group)."""
    rows = materialise(prefixes(docs, shingle, least, frequent(docs, shingle)), "prefixes")
    reps = materialise(rows.groupBy("sid").agg(F.min(F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", "uid")).alias("first"), F.count("*").alias("copies")), "sets")
    firsts = reps.select("sid", F.col("first.uid").alias("uid"))
    # Equal sets are folded: all rows but the first of each stay out.
    more = reps.where("copies > 1").select("sid", F.col("first.uid").alias("keep"))
    extra = materialise(rows.select("uid", "sid").join(more, "sid").where("uid <> keep").select("uid").distinct(), "extra")
    once = rows.join(few(extra), "uid", "left_anti")
    tokens = once.select("sid", "n", "fp", "parity", F.posexplode("prefix").alias("pos", "token"))
    found = materialise(first_pass(tokens.drop("parity"), least), "pairs")
    large = found.where("kind = 1").select(F.col("a").alias("token"), F.col("b").alias("size"))
    sets = once.select("sid", "n", "parity").dropDuplicates(["sid"])
    pairs = materialise(sieved(found.where("kind = 0").select("a", "b"), sets, least), "sieved")
    met = tokens.drop("fp").join(few(large.select("token")), "token", "left_semi") if (any_large := not large.isEmpty()) else None
    texts = _asked_texts(materialise(pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct(), "asked"), firsts, docs)
    edges = materialise(verified(pairs, texts, shingle, least), "links")
    roots = connected_components(edges)
    if any_large:
        known = met.join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
        left = materialise(second_pass(known, large, least), "pairs")
        if not left.isEmpty():
            texts = _asked_texts(materialise(left.select(F.explode(F.array("a", "b")).alias("sid")).distinct(), "asked"), firsts, docs)
            edges = edges.unionByName(materialise(verified(left, texts, shingle, least), "links"))
            roots = connected_components(edges)
    placed = reps.join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
    return rows.select("doc_id", "uid", "sid"), placed


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row left of each group: the one with the smallest id; of equal rows any one."""
    rows, placed = groups(docs, **options)
    return keep(docs, rows.select("uid"), placed.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.uid").alias("uid")))
