"""Reading texts, word splitting and shingle hashing for the Python workers (numpy, 64-bit)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)
FINAL = np.uint64(0xD6E8FEB86659FD93)


class WordHasher(dict):
    """Word bytes -> 64-bit hash, remembered up to a bound so that a worker's memory stays flat."""

    bound = 300_000

    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h

    def hashes(self, words: list[bytes]) -> np.ndarray:
        if len(self) > self.bound:
            self.clear()
        return np.fromiter(map(self.__getitem__, words), dtype=np.uint64, count=len(words))


def each_text(column: pa.Array, rows: int = 256) -> Iterator[str | None]:
    """All texts of a batch, a few rows in Python at a time: a batch may hold thousands of long ones."""
    for at in range(0, len(column), rows):
        yield from column.slice(at, rows).to_pylist()


def ascii_words(text: str | None) -> list[bytes]:
    """Lower-case A-Z and split at the six ASCII white-space bytes; bytes methods touch nothing else."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * FINAL
    h = (h ^ (h >> np.uint64(29))) * MULTIPLIER
    return h ^ (h >> np.uint64(32))


def windows(hashes: np.ndarray, k: int) -> np.ndarray:
    """One hash per run of k words in order; fewer than k words make one run, none make none."""
    n = len(hashes)
    if n == 0:
        return hashes
    width = min(k, n)
    m = n - width + 1
    s = np.full(m, width, dtype=np.uint64)
    for j in range(width):
        s = (s ^ (s >> np.uint64(29))) * MULTIPLIER + hashes[j : j + m]
    return mix(s)


def shingle_set(hasher: WordHasher, text: str | None, k: int) -> np.ndarray:
    """The sorted distinct k-word shingles of a whole text."""
    return np.unique(windows(hasher.hashes(ascii_words(text)), k))
