"""64-bit hashes of words, of runs of words and of shingle sets, in numpy."""

from __future__ import annotations

import numpy as np
import xxhash

#: Words that a worker keeps; then it starts afresh.
CACHE_WORDS = 250_000

_M1, _M2, _ADD = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


class WordHashes(dict):
    """bytes -> 64-bit hash, filled as words come; another seed gives hashes that have nothing to do with those."""

    def __init__(self, seed: int = 0):
        self.seed = seed

    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word, self.seed)
        return h

    def of(self, words: list[bytes]) -> np.ndarray:
        if len(self) > CACHE_WORDS:
            self.clear()
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def mix(x: np.ndarray) -> np.ndarray:
    """A one-to-one scrambling of 64-bit numbers."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def join(a: np.ndarray, b: np.ndarray, salt: int) -> np.ndarray:
    """Hash of the sequence a, b; salt tells lengths apart."""
    return mix(a * _ADD + mix(b + np.uint64(salt)))


def runs(h: np.ndarray, length: int) -> np.ndarray:
    """Hash of each run of `length` words, built by doubling: runs of twice a length come from two that follow each other."""
    if len(h) < length:
        return h[:0]
    size, cur = 1, h
    while 2 * size <= length:
        cur = join(cur[:-size] if size else cur, cur[size:], 2 * size)
        size *= 2
    if size < length:  # two runs that overlap cover the rest
        step = length - size
        cur = join(cur[:-step], cur[step:], length)
    return cur


def shingles(h: np.ndarray, size: int) -> np.ndarray:
    """Sorted different hashes of the runs of `size` words; a shorter sequence is one shingle; no words, no shingles."""
    if not len(h):
        return h
    return np.unique(runs(h, size) if len(h) >= size else join(h[:1] * np.uint64(0) + np.uint64(len(h)), np.array([xxhash.xxh3_64_intdigest(h.tobytes())], np.uint64), size))
