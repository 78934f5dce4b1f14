"""Hashed word features, shared by the two text models."""

from __future__ import annotations

from zlib import crc32

import numpy as np

from .decontaminate import words_of


class Hasher:
    """Word hashes, remembered for the words met so far (the memory is emptied when it is full)."""

    def __init__(self, split=words_of, full: int = 200_000):
        self.known: dict[bytes, int] = {}
        self.split, self.full = split, full

    def __call__(self, text: bytes) -> np.ndarray:
        words, known = self.split(text), self.known
        if len(known) > self.full:
            known.clear()
        for w in set(words).difference(known):
            known[w] = crc32(w)
        return np.array([known[w] for w in words], np.uint64)


def fold(salt: int, bits: int, *parts: np.ndarray) -> np.ndarray:
    """Mix equally long hash arrays into indices of ``bits`` bits."""
    x = np.full(len(parts[0]), salt, np.uint64)
    for p in parts:
        x = (x ^ p) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(29)
    return ((x * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - bits)).astype(np.int64)


def grams(hashes: np.ndarray, bits: int, skip: bool) -> np.ndarray:
    """Indices of words, word pairs and, if asked for, pairs with one word between."""
    out = [fold(1, bits, hashes), fold(2, bits, hashes[:-1], hashes[1:])]
    if skip:
        out.append(fold(3, bits, hashes[:-2], hashes[2:]))
    return np.concatenate(out)
