"""Benchmark decontamination by a prefix-filtered containment join.

A window is ``size`` consecutive words of an item (a shorter item is one window).  A window can only occur in
a text that holds all its words, so its prefix of length one, the word rarest in the corpus, must be there:
only the places of such words are candidates.  A candidate's place must leave room for the window's words
before and after it (positional and length bounds); then the window is compared word by word.

Items are read in blocks of about ``block_bytes`` text, whatever the size of the benchmark; only one block's
windows are broadcast at a time, as flat arrays.  Every block meets all documents.

Defined results: a null text has no words and no hits; very long texts are matched whole; of equally rare words the
first in byte order is the prefix; ``doc_id`` is an integer or a text of one (others become null); an item without words has no window; an item whose id
is null marks words but is not listed; items with equal ids count once; repeated rows each return a row; an
empty benchmark hits nothing; input columns that clash are not read.
"""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, row_uid, text_or_empty, without

_SPACE = bytes(c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else c + 32 if 0x41 <= c <= 0x5A else 0x20 for c in range(256))

def words_of(text: bytes) -> list[bytes]:
    return text.translate(_SPACE).split()


class Index:
    """The distinct windows of a block of items under their prefix, the word of each that is rarest in the corpus.

    Flat arrays: about 25 bytes a window, besides the vocabulary.  A window is a place and a length in the items' words.
    """

    def __init__(self, items: list[tuple[str | None, bytes]], size: int):
        split = [words_of(t) for _, t in items]
        self.vocabulary: dict[bytes, int] = {}
        known = self.vocabulary
        self.flat = np.array([known.setdefault(w, len(known)) for words in split for w in words], np.int32)
        self.flat = np.append(self.flat, np.full(size, -1, np.int32))
        lengths = np.array([len(w) for w in split], np.int64)
        begins = np.cumsum(lengths) - lengths
        many = np.where(lengths > 0, np.maximum(1, lengths - size + 1), 0)
        item = np.repeat(np.arange(len(items)), many)
        start = begins[item] + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
        length = np.minimum(size, lengths[item])
        rows = self._rows(start, length, size)
        _, first, same = np.unique(rows, axis=0, return_index=True, return_inverse=True) if len(rows) else (None, np.zeros(0, np.int64), np.zeros(0, np.int64))
        self.size, self.start, self.length = size, start[first].astype(np.int64), length[first].astype(np.int16)
        pairs = np.unique(np.stack([same.ravel(), item], axis=1), axis=0) if len(rows) else np.zeros((0, 2), np.int64)
        self.holders = pairs[:, 1].astype(np.int32)
        self.held = np.searchsorted(pairs[:, 0], np.arange(len(first) + 1))
        self.names = [name for name, _ in items]

    def _rows(self, start: np.ndarray, length: np.ndarray, size: int) -> np.ndarray:
        """The words of windows, -1 beyond their length."""
        at = np.arange(size)
        return np.where(at < length[:, None], self.flat[start[:, None] + at], -1)

    def by_rarest(self, seen_in: dict[bytes, int]) -> Index:
        """Windows sorted by their prefix word; its place in each."""
        words = list(self.vocabulary)
        rank = np.empty(len(words) + 1, np.int64)
        rank[sorted(range(len(words)), key=lambda i: (seen_in.get(words[i], 0), words[i]))] = np.arange(len(words))
        rank[-1] = len(words) + 1  # beyond the length of a window
        rows = self._rows(self.start, self.length, self.size)
        at = rank[rows].argmin(axis=1) if len(rows) else np.zeros(0, np.int64)
        prefix = rows[np.arange(len(rows)), at]
        order = np.argsort(prefix, kind="stable")
        self.at, self.order = at.astype(np.int16)[order], order.astype(np.int32)
        self.under = np.searchsorted(prefix[order], np.arange(len(words) + 1)).astype(np.int64)
        self.rare = frozenset(words[i] for i in np.unique(prefix).tolist())
        return self

    def spans(self, words: list[bytes]) -> tuple[list[list[int]], set[str]]:
        """Merged spans of hit words, and the items with an occurring window."""
        if self.rare.isdisjoint(words):
            return [], set()
        place = np.array([i for i, w in enumerate(words) if w in self.rare])
        ids = np.array([self.vocabulary.get(w, -2) for w in words], np.int32)
        low, many = self.under[ids[place]], self.under[ids[place] + 1] - self.under[ids[place]]
        found, items = [], set()
        # Places and windows under their word, a bounded number at a time.
        for part in np.split(np.arange(len(place)), np.nonzero(np.diff(np.cumsum(many) // 100_000))[0] + 1):
            k = np.repeat(low[part], many[part]) + np.arange(many[part].sum()) - np.repeat(np.cumsum(many[part]) - many[part], many[part])
            window = self.order[k]
            first, length = np.repeat(place[part], many[part]) - self.at[k], self.length[window].astype(np.int64)
            fits = (first >= 0) & (first + length <= len(words))
            first, window, length = first[fits], window[fits], length[fits]
            for step in range(self.size):
                inside = step < length
                same = ~inside | (ids[np.minimum(first + step, len(ids) - 1)] == self.flat[self.start[window] + step])
                first, window, length = first[same], window[same], length[same]
            found += [[a, b] for a, b in zip(first.tolist(), (first + length).tolist(), strict=True)]
            for w in np.unique(window).tolist():
                items.update(self.names[i] for i in self.holders[self.held[w] : self.held[w + 1]].tolist())
        return merge(found), items - {None}


def merge(spans: list[list[int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def document_counts(docs: DataFrame, vocabulary: frozenset[bytes]) -> dict[bytes, int]:
    """In how many texts each word of the vocabulary stands.  The result is as large as the vocabulary at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[bytes] = Counter()
        for b in batches:
            for text in b.column(0):
                counts.update(vocabulary.intersection(words_of(text.as_py())))
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], ["word", "n"])

    rows = docs.select(text_or_empty().cast("binary").alias("text")).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {bytes(r["word"]): r["n"] for r in rows}


def _match(docs: DataFrame, items: list[tuple[str | None, bytes]], size: int) -> DataFrame:
    """doc_id, uid, n_words, spans, items of each row, against one block of items."""
    index = Index(items, size)
    index = index.by_rarest(document_counts(docs, frozenset(index.vocabulary)))
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value
        for b in batches:
            n, spans, found = [], [], []
            for text in b.column(2):
                words = words_of(text.as_py())
                at, ids = index.spans(words)
                n.append(len(words))
                spans.append([x for pair in at for x in pair])
                found.append(sorted(ids))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n, pa.int64()), pa.array(spans, pa.list_(pa.int64())), pa.array(found, pa.list_(pa.string()))], ["doc_id", "uid", "n_words", "spans", "items"])

    narrow = docs.select(F.col("doc_id").cast("long"), row_uid("doc_id", "text").alias("uid"), text_or_empty().cast("binary").alias("text"))
    return narrow.mapInArrow(run, "doc_id long, uid binary, n_words long, spans array<long>, items array<string>")


def _digest(matched: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hit, n, sha = [], [], []
            for parts, found in zip(b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True):
                spans = merge([[x[i], x[i + 1]] for x in parts for i in range(0, len(x), 2)])
                ids = sorted({i for x in found for i in x})
                hit.append(sum(e - s for s, e in spans))
                n.append(len(ids))
                sha.append(hashlib.sha256(",".join(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(hit, pa.int64()), pa.array(n, pa.int64()), pa.array(sha), pa.array([h > 0 for h in hit])], ["doc_id", "uid", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])

    return matched.mapInArrow(run, "doc_id long, uid binary, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")


def matches(docs: DataFrame, benchmark: DataFrame, size: int = 10, block_bytes: int = 4_000_000) -> DataFrame:
    """doc_id, uid, n_words, n_hit, n_items, items_sha256, contaminated: one row for each row of ``docs``."""
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), text_or_empty().cast("binary").alias("text"))
    total = items.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    blocks = max(1, math.ceil(total / block_bytes))
    part = F.pmod(F.xxhash64("item", "text"), F.lit(blocks))
    read = lambda k: [(r["item"], bytes(r["text"])) for r in items.where(part == k).distinct().collect()]
    one = ["doc_id", "uid", "n_words"]
    if blocks == 1:
        return _digest(_match(docs, read(0), size).select(*one, F.array("spans").alias("spans"), F.array("items").alias("items")))
    # Rows equal in id and text share a uid; each block's table holds the rows with hits once.
    hits = None
    for k in range(blocks):
        found = materialise(_match(docs, read(k), size).where(F.size("spans") > 0).select("uid", "spans", "items").dropDuplicates(["uid"]), "hits")
        hits = found if hits is None else hits.unionByName(found)
    every = materialise(_match(docs, [], size).select(*one), "rows")
    merged = hits.groupBy("uid").agg(F.collect_list("spans").alias("spans"), F.collect_list("items").alias("items"))
    none = lambda c, kind: F.coalesce(F.col(c), F.array().cast(f"array<array<{kind}>>")).alias(c)
    return _digest(every.join(merged, "uid", "left").select(*one, none("spans", "bigint"), none("items", "string")))


def clean(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """``docs`` without the contaminated rows; texts are not dealt out for it."""
    bad = matches(docs, benchmark, **options).where("contaminated").select("uid").distinct()
    return without(docs, materialise(bad, "contaminated"))
