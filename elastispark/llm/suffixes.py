"""Removal of repeated strings by a sparse suffix array.

Every byte inside a string of ``length`` bytes that also starts in a document with a smaller id is removed.

Sorting all suffixes would move each byte many times.  Only suffixes at anchors are sorted: the anchor of a
string is the place of the smallest hash among its ``GRAM``-byte substrings, so equal strings have their anchor
at the same offset, and about one suffix in seventeen is an anchor.

1. Documents are packed into chunks, kept as a table bucketed by chunk: no later step shuffles a text.
2. Each chunk sends the distinct hashes of its anchors; those that no other chunk has, and that stand once in
   their own, cannot belong to a repeated string and are dropped.
3. For the others, each chunk sends the distinct contexts (the bytes that a string with this anchor can cover)
   with the smallest id that holds them.  Sampled splitters range-partition them by their eight leading bytes; a
   leading word that fills more than one range is split by the eight bytes after it.  Equal strings agree in all
   ``GRAM`` bytes of their anchor, so none is cut by a boundary and neighbours across one have nothing in common that counts.
4. Each range sorts the suffixes to the right of the anchors and the reversed prefixes to the left by multikey
   refinement (eight bytes a symbol, only ties go on), compares neighbours for common lengths, and reads off
   for each offset which strings are equal and the smallest id among them.
5. A bit for each offset goes back to the chunk, which marks and cuts its documents.

Copies cost one context for each chunk, however many they are.

Defined results: a null text is empty; very long texts are read whole; ties between rows of one id cut neither;
``doc_id`` is an integer or a text of one (others become null); a text shorter than ``length`` keeps all its bytes; rows with the same
id never cut each other; a row with a null id neither cuts nor is cut; repeated rows each return a row; an
empty table gives an empty result; columns but doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, scratch_dir, text_or_empty

GRAM = 16
PLACE = np.uint64((1 << 20) - 1)
PIECE = 1 << 19
NONE = np.iinfo(np.int64).max


def _mix(x: np.ndarray) -> np.ndarray:
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    return x


def _octets(b: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on, as one number."""
    x = b.astype(np.uint64)
    for step in (1, 2, 4):
        x = x[:-step] | (x[step:] << np.uint64(8 * step))
    return x


def _least(x: np.ndarray, width: int) -> np.ndarray:
    """The smallest of each ``width`` neighbours."""
    step = 1
    while step * 2 <= width:
        x = np.minimum(x[:-step], x[step:])
        step *= 2
    return np.minimum(x[: len(x) - (width - step)], x[width - step :]) if step < width else x


def anchors(data: np.ndarray, ends: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the anchors of all strings of ``length`` bytes that lie in one document, and their hashes."""
    inside = np.ones(len(data), bool)
    start = 0
    for end in ends.tolist():
        inside[max(start, end - length + 1) : end] = False
        start = end
    places, hashes = [], []
    for first in range(0, max(0, len(data) - length + 1), PIECE):
        part = data[first : first + PIECE + length - 1]
        x = _octets(part)
        h = _mix(_mix(x[:-8]) ^ x[8:])
        low = _least((h & ~PLACE) | np.arange(len(h), dtype=np.uint64), length - GRAM + 1)
        at = (low[inside[first : first + len(low)]] & PLACE).astype(np.int64)
        if len(at):
            at = at[np.append(True, at[1:] != at[:-1])]
            places.append(at + first)
            hashes.append(h[at])
    if not places:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at, h = np.concatenate(places), np.concatenate(hashes)
    new = np.append(True, at[1:] != at[:-1])
    return at[new], h[new]


class Chunk:
    """Documents laid end to end, their anchors, and what of them is worth comparing."""

    def __init__(self, ids: list[int | None], sizes: list[int], packed: bytes, length: int):
        raw = pa.Codec("zstd").decompress(packed, sum(sizes)) if sum(sizes) else b""
        self.data = np.frombuffer(raw, np.uint8)
        self.ids = np.array([NONE if i is None else i for i in ids], np.int64)
        self.ends = np.cumsum(np.array(sizes, np.int64))
        self.begins = self.ends - np.array(sizes, np.int64)
        self.length = length
        at, h = anchors(self.data, self.ends, length)
        doc = np.searchsorted(self.ends, at, side="right")
        known = self.ids[doc] != NONE
        self.at, self.doc = at[known], doc[known]
        self.hashes, self.which, self.counts = np.unique(h[known], return_inverse=True, return_counts=True)

    def places(self, splitters: np.ndarray, shares: np.ndarray) -> np.ndarray:
        """The range of each context.  A leading word that is several splitters at once has as many ranges of its own."""
        first = self.leading(self.first_at)
        where = np.searchsorted(splitters, first, side="right")
        hot = np.zeros(len(where), bool)
        if len(splitters):
            hot = (where > 0) & (splitters[np.maximum(where - 1, 0)] == first) & (shares[np.maximum(where - 1, 0)] > 1)
        at = where[hot] - 1
        begins = len(splitters) + 1 + np.cumsum(shares) - shares
        second = _mix(self.leading(self.first_at[hot] + 8))
        where[hot] = begins[at] + (second % shares[at].astype(np.uint64)).astype(np.int64)
        return where

    def leading(self, at: np.ndarray) -> np.ndarray:
        """The first eight bytes of suffixes, as numbers that sort like the bytes."""
        return np.ascontiguousarray(self.data[at[:, None] + np.arange(8)]).view(">u8")[:, 0].astype(np.uint64)

    def first_place(self) -> np.ndarray:
        first = np.zeros(len(self.hashes), np.int64)
        first[self.which[::-1]] = self.at[::-1]
        return first

    def contexts(self, repeated: np.ndarray) -> None:
        """Distinct contexts (rows of bytes, with the free bytes left and right), the smallest id of each."""
        keep = (repeated | (self.counts > 1))[self.which]
        self.at, self.doc = self.at[keep], self.doc[keep]
        left, right = self.length - GRAM, self.length
        la = np.minimum(left, self.at - self.begins[self.doc])
        ra = np.minimum(right, self.ends[self.doc] - self.at)
        self.la, self.ra = la, ra
        width = -(-(left + right + 2) // 8) * 8
        rows = np.zeros((len(self.at), width), np.uint8)
        offsets = np.arange(-left, right)
        for i in range(0, len(self.at), 65536):
            s = slice(i, i + 65536)
            free = (offsets >= -la[s, None]) & (offsets < ra[s, None])
            rows[s, : left + right] = np.where(free, self.data[np.clip(self.at[s, None] + offsets, 0, max(0, len(self.data) - 1))], 0)
        rows[:, left + right], rows[:, left + right + 1] = la, ra
        mixed = np.zeros(len(rows), np.uint64)
        for word in rows.view(np.uint64).T:
            mixed = _mix(mixed ^ word)
        _, first, same = np.unique(mixed, return_index=True, return_inverse=True)
        if len(rows) and not (rows == rows[first][same]).all():
            _, first, same = np.unique(rows.view(f"V{width}")[:, 0], return_index=True, return_inverse=True)
        self.rows, self.same = rows[first], same
        self.owner = np.full(len(first), NONE, np.int64)
        np.minimum.at(self.owner, same, self.ids[self.doc])
        self.first_at = self.at[first]

    def cut(self, bits: np.ndarray) -> Iterator[tuple[int, int, int, int, str]]:
        """(id, bytes, removed bytes, removed runs, digest of what is left) of each document."""
        n, left = self.length, self.length - GRAM
        starts = np.zeros(len(self.data) + 1, np.int32)
        later = self.ids[self.doc] > self.owner[self.same]
        for j in range(left + 1):
            free = (self.la >= j) & (self.ra >= n - j)
            hit = free & (later | ((bits[self.same] >> np.uint64(j)) & np.uint64(1)).astype(bool))
            starts[self.at[hit] - j] = 1
        runs = np.cumsum(starts[:-1], dtype=np.int64)
        gone = runs.copy()
        gone[n:] -= runs[:-n]
        gone = gone > 0
        for i, (b, e) in enumerate(zip(self.begins.tolist(), self.ends.tolist(), strict=True)):
            g = gone[b:e]
            removed = int(g.sum())
            spans = int(g[0]) + int((g[1:] & ~g[:-1]).sum()) if removed else 0
            kept = self.data[b:e][~g] if removed else self.data[b:e]
            yield int(self.ids[i]), e - b, removed, spans, hashlib.sha256(kept.tobytes()).hexdigest()


def multikey_sort(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the byte rows, and how many leading bytes each shares with the row before it."""
    m, width = rows.shape
    words = np.zeros((m, -(-width // 8) * 8), np.uint8)
    words[:, :width] = rows
    words = words.view(">u8").astype(np.uint64)
    order, group, open_ = np.arange(m), np.zeros(m, np.int64), np.arange(m)
    for q in range(words.shape[1]):
        part = order[open_]
        part = part[np.lexsort((words[part, q], group[open_]))] if q else part[np.argsort(words[part, 0], kind="stable")]
        order[open_] = part
        new = np.append(True, (words[part[1:], q] != words[part[:-1], q]) | (group[open_][1:] != group[open_][:-1])) if len(part) else np.zeros(0, bool)
        group[open_] = open_[np.maximum.accumulate(np.where(new, np.arange(len(part)), 0))] if len(part) else group[open_]
        tied = ~new
        tied[:-1] |= ~new[1:]
        open_ = open_[tied]
        if not len(open_):
            break
    common = np.zeros(m, np.int64)
    for i in range(1, m, 65536):
        a, b = rows[order[i - 1 : i + 65535][: m - i]], rows[order[i : i + 65536]]
        apart = a != b
        common[i : i + 65536] = np.where(apart.any(axis=1), apart.argmax(axis=1), width)
    return order, common


def smaller_owner(rows: np.ndarray, owner: np.ndarray, length: int) -> np.ndarray:
    """For each context a bit for each offset: the string there also stands in a document with a smaller id."""
    left, m = length - GRAM, len(rows)
    bits = np.zeros(m, np.uint64)
    if not m:
        return bits
    r_order, r_common = multikey_sort(rows[:, left : left + length])
    l_order, l_common = multikey_sort(np.ascontiguousarray(rows[:, left - 1 :: -1][:, :left]))
    r_rank, l_rank = np.empty(m, np.int64), np.empty(m, np.int64)
    r_rank[r_order], l_rank[l_order] = np.arange(m), np.arange(m)
    la, ra = rows[:, left + length].astype(np.int64), rows[:, left + length + 1].astype(np.int64)
    classes = lambda common, n: np.cumsum(common < n) if n else np.zeros(m, np.int64)
    whole = (classes(l_common, left)[l_rank] * (m + 1) + classes(r_common, length)[r_rank]) * 1
    sizes = la * 256 + ra
    _, sizes = np.unique(sizes, return_inverse=True)
    _, whole = np.unique(whole, return_inverse=True)
    _, pick, inverse = np.unique(whole * (int(sizes.max()) + 1) + sizes, return_index=True, return_inverse=True)
    low = np.full(len(pick), NONE, np.int64)
    np.minimum.at(low, inverse, owner)
    la, ra, r_at, l_at = la[pick], ra[pick], r_rank[pick], l_rank[pick]
    for j in range(left + 1):
        free = np.nonzero((la >= j) & (ra >= length - j))[0]
        if not len(free):
            continue
        key = classes(l_common, j)[l_at[free]] * (m + 1) + classes(r_common, length - j)[r_at[free]]
        by_key = np.argsort(key)
        key = key[by_key]
        first = np.nonzero(np.append(True, key[1:] != key[:-1]))[0]
        least = np.full(len(pick), NONE, np.int64)
        least[free[by_key]] = np.repeat(np.minimum.reduceat(low[free[by_key]], first), np.diff(np.append(first, len(key))))
        bits |= (least[inverse] < owner).astype(np.uint64) << np.uint64(j)
    return bits


def _pack(docs: DataFrame, chunk_bytes: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, nth, ids, texts, size = TaskContext.get().partitionId(), 0, [], [], 0

        def row() -> pa.RecordBatch:
            raw = b"".join(texts)
            packed = pa.Codec("zstd").compress(raw, asbytes=True) if raw else b""
            return pa.RecordBatch.from_pydict({"chunk": [(part << 32) + nth], "ids": [ids], "sizes": [[len(t) for t in texts]], "packed": [packed], "bytes": [size]}, schema=schema)

        schema = pa.schema([("chunk", pa.int64()), ("ids", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int32())), ("packed", pa.binary()), ("bytes", pa.int64())])
        for b in batches:
            for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids.append(i)
                texts.append(t)
                size += len(t)
                if size >= chunk_bytes:
                    yield row()
                    nth, ids, texts, size = nth + 1, [], [], 0
        if ids:
            yield row()

    narrow = docs.select(F.col("doc_id").cast("long"), text_or_empty().cast("binary").alias("text"))
    return narrow.mapInArrow(run, "chunk long, ids array<long>, sizes array<int>, packed binary, bytes long")


def _chunks(batch: pa.RecordBatch, length: int) -> Iterator[tuple[int, Chunk]]:
    for i in range(batch.num_rows):
        chunk, ids, sizes, packed = (batch.column(c)[i].as_py() for c in ("chunk", "ids", "sizes", "packed"))
        yield chunk, Chunk(ids, sizes, packed, length)


def _parts(hashes: np.ndarray, buckets: int) -> list[np.ndarray]:
    """Places of the hashes of each bucket, in order."""
    bucket = (hashes >> np.uint64(48)).astype(np.int64) % buckets
    order = np.argsort(bucket, kind="stable")
    return np.split(order, np.searchsorted(bucket[order], np.arange(1, buckets)))


def _repeated(hashes: np.ndarray, buckets: int, flags: list[dict]) -> np.ndarray:
    out, parts = np.zeros(len(hashes), bool), _parts(hashes, buckets)
    for f in flags:
        at = parts[f["bucket"]]
        out[at] = np.unpackbits(np.frombuffer(f["bits"], np.uint8), count=len(at)).astype(bool)
    return out


def remove_repeats(docs: DataFrame, length: int = 50, chunk_bytes: int = 4 << 20, bucket_anchors: int = 1 << 20, range_bytes: int = 8 << 20) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256: one row for each row of ``docs``."""
    if not GRAM + 8 <= length <= 64 + GRAM - 1:
        raise ValueError("length is out of range")
    spark = docs.sparkSession
    name = f"repeats_{uuid.uuid4().hex}"
    lanes = int(spark.conf.get("spark.sql.shuffle.partitions"))
    _pack(docs, chunk_bytes).repartition(lanes, "chunk").write.option("compression", "none").option("path", f"{scratch_dir(spark)}/elastispark/{name}").bucketBy(lanes, "chunk").saveAsTable(name)
    table = spark.table(name)
    total = table.agg(F.sum("bytes")).first()[0] or 0
    buckets = min(1 << 16, max(lanes, total // (17 * bucket_anchors)))
    ranges = max(lanes, total // range_bytes)

    def send_hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for chunk, c in _chunks(b, length):
                first, rows = c.first_place(), []
                for k, at in enumerate(_parts(c.hashes, buckets)):
                    if len(at):
                        six = np.ascontiguousarray(c.hashes[at].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6])
                        rows.append((k, six.tobytes(), c.leading(first[at[::256]]).tobytes()))
                ks, six, lead = zip(*rows, strict=True) if rows else ((), (), ())
                yield pa.RecordBatch.from_arrays([pa.array([chunk] * len(ks), pa.int64()), pa.array(ks, pa.int32()), pa.array(six, pa.binary()), pa.array(lead, pa.binary())], ["chunk", "bucket", "hashes", "lead"])

    def find_repeated(t: pa.Table) -> pa.Table:
        blobs = t.column("hashes").to_pylist()
        six = np.frombuffer(b"".join(blobs), np.uint8).reshape(-1, 6)
        eight = np.zeros((len(six), 8), np.uint8)
        eight[:, :6] = six
        h = eight.view("<u8")[:, 0]
        order = np.argsort(h)
        again = h[order[1:]] == h[order[:-1]]
        flag = np.zeros(len(h), bool)
        flag[order[1:]] |= again
        flag[order[:-1]] |= again
        parts = np.split(flag, np.cumsum([len(b) // 6 for b in blobs])[:-1])
        leads = [np.frombuffer(x, np.uint64)[f[::256]].tobytes() for x, f in zip(t.column("lead").to_pylist(), parts, strict=True)]
        return pa.table({"chunk": t.column("chunk"), "bucket": t.column("bucket"), "bits": pa.array([np.packbits(f).tobytes() for f in parts], pa.binary()), "lead": pa.array(leads, pa.binary())})

    sent = table.select("chunk", "ids", "sizes", "packed").mapInArrow(send_hashes, "chunk long, bucket int, hashes binary, lead binary")
    flags = materialise(sent.repartition(lanes, "bucket").groupBy("bucket").applyInArrow(find_repeated, "chunk long, bucket int, bits binary, lead binary"), "flags")
    # At most 65,536 samples of eight bytes reach the driver.
    sample = flags.where(F.octet_length("lead") > 0).select(F.xxhash64("chunk", "bucket").alias("o"), F.substring("lead", 1, 64).alias("lead")).orderBy("o").limit(8192).collect()
    lead = np.sort(np.concatenate([np.zeros(0, np.uint64)] + [np.frombuffer(bytes(r["lead"]), np.uint64) for r in sample]))
    splitters, shares = np.unique(lead[np.arange(1, ranges) * len(lead) // ranges] if len(lead) else lead, return_counts=True)
    every = len(splitters) + 1 + int(shares.sum())

    gathered = flags.select("chunk", F.struct("bucket", "bits").alias("f")).repartition(lanes, "chunk").groupBy("chunk").agg(F.collect_list("f").alias("flags"))
    marked = table.select("chunk", "ids", "sizes", "packed").join(gathered.hint("shuffle_hash"), "chunk", "left")

    def prepared(b: pa.RecordBatch) -> Iterator[tuple[int, Chunk, np.ndarray, list[np.ndarray]]]:
        for (chunk, c), f in zip(_chunks(b, length), b.column("flags"), strict=True):
            c.contexts(_repeated(c.hashes, buckets, f.as_py() or []))
            where = c.places(splitters, shares)
            order = np.argsort(where, kind="stable")
            yield chunk, c, order, np.split(order, np.searchsorted(where[order], np.arange(1, every)))

    def send_contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd")
        for b in batches:
            for chunk, c, _, parts in prepared(b):
                rows = [(k, len(at), codec.compress(c.rows[at].tobytes(), asbytes=True), codec.compress(c.owner[at].tobytes(), asbytes=True)) for k, at in enumerate(parts) if len(at)]
                ks, n, text, owner = zip(*rows, strict=True) if rows else ((), (), (), ())
                yield pa.RecordBatch.from_arrays([pa.array([chunk] * len(ks), pa.int64()), pa.array(ks, pa.int32()), pa.array(n, pa.int32()), pa.array(text, pa.binary()), pa.array(owner, pa.binary())], ["chunk", "range", "n", "contexts", "owners"])

    left = length - GRAM
    width = -(-(left + length + 2) // 8) * 8

    def compare(t: pa.Table) -> pa.Table:
        codec, sizes = pa.Codec("zstd"), t.column("n").to_pylist()
        text = b"".join(codec.decompress(x, n * width, asbytes=True) for x, n in zip(t.column("contexts").to_pylist(), sizes, strict=True))
        owner = b"".join(codec.decompress(x, n * 8, asbytes=True) for x, n in zip(t.column("owners").to_pylist(), sizes, strict=True))
        bits = smaller_owner(np.frombuffer(text, np.uint8).reshape(-1, width), np.frombuffer(owner, np.int64), length)
        back = [codec.compress(x.tobytes(), asbytes=True) for x in np.split(bits, np.cumsum(sizes)[:-1])]
        return pa.table({"chunk": t.column("chunk"), "range": t.column("range"), "bits": pa.array(back, pa.binary())})

    contexts = marked.mapInArrow(send_contexts, "chunk long, range int, n int, contexts binary, owners binary")
    compared = contexts.repartition(ranges, "range").groupBy("range").applyInArrow(compare, "chunk long, range int, bits binary")
    answers = compared.select("chunk", F.struct("range", "bits").alias("a")).repartition(lanes, "chunk").groupBy("chunk").agg(F.collect_list("a").alias("answers"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd")
        for b in batches:
            for i, (_, c, _, parts) in enumerate(prepared(b)):
                bits = np.zeros(len(c.rows), np.uint64)
                for a in b.column("answers")[i].as_py() or []:
                    at = parts[a["range"]]
                    bits[at] = np.frombuffer(codec.decompress(a["bits"], len(at) * 8), np.uint64)
                rows = list(c.cut(bits))
                cols = list(zip(*rows, strict=True)) or [()] * 5
                ids = pa.array([None if x == NONE else x for x in cols[0]], pa.int64())
                yield pa.RecordBatch.from_arrays([ids, *[pa.array(x, pa.int64()) for x in cols[1:4]], pa.array(cols[4], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    both = marked.join(answers.hint("shuffle_hash"), "chunk", "left")
    out = materialise(both.mapInArrow(cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"), "kept")
    spark.sql(f"DROP TABLE {name}")
    return out
