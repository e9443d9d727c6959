"""Hashed words and word shingles of many texts at once (numpy, inside Arrow batches)."""

from __future__ import annotations

from functools import partial

import numpy as np
import xxhash

_M1, _M2, _G = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
SHINGLE = 5


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit (the finaliser of a well-known generator)."""
    x = x + _G
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def word_hashes(texts: list[str | None], seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hashes of all texts' words, number of words of each text). Words: runs of anything but ASCII white space."""
    cut = [t.encode("utf-8", "surrogatepass").split() if t else [] for t in texts]  # bytes are split at just these six characters
    n = np.fromiter(map(len, cut), np.int64, len(cut))
    flat = (w for words in cut for w in words)
    hashed = map(partial(xxhash.xxh3_64_intdigest, seed=seed), flat) if seed else map(xxhash.xxh3_64_intdigest, flat)
    return np.fromiter(hashed, np.uint64, int(n.sum())), n


def shingles(h: np.ndarray, n: np.ndarray, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(text number, hash) of each run of size words; a text of fewer words has one shingle, none if it has no words."""
    starts = np.cumsum(n) - n
    count = np.where(n >= size, n - size + 1, np.minimum(n, 1))
    doc = np.repeat(np.arange(len(n)), count)
    at = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(starts, count)
    short = (n < size)[doc]
    x = np.zeros(len(doc), np.uint64)
    pad = np.concatenate([h, np.zeros(size, np.uint64)])
    for k in range(size):
        w = pad[at + k]
        x = mix(x ^ np.where(short & (k >= n[doc]), np.uint64(k + 1), w))
    return doc, x


def multisets(doc: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, hash, count) of each text's distinct hashes, ordered."""
    order = np.lexsort((x, doc))
    doc, x = doc[order], x[order]
    first = np.ones(len(x), bool)
    first[1:] = (doc[1:] != doc[:-1]) | (x[1:] != x[:-1])
    at = np.flatnonzero(first)
    return doc[at], x[at], np.diff(np.append(at, len(x)))
