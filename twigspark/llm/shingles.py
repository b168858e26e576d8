"""Word shingle sets of whole texts, and their MinHash signatures, as numpy arrays of 64-bit hashes."""

from __future__ import annotations

import hashlib

import numpy as np

SHINGLE = 5
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))
#: Distinct words whose hash is remembered by a worker; beyond it, the memory starts afresh.
REMEMBERED = 1 << 18


class WordHashes(dict):
    """Hash of a word, remembered."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        value = self[word] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        return value


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * _MIX[1]
    x = (x ^ (x >> np.uint64(27))) * _MIX[2]
    return x ^ (x >> np.uint64(31))


def words_of(text: str | None) -> list[bytes]:
    """Words between ASCII white space, A-Z lower-cased (both exactly what the byte methods do)."""
    return [] if text is None else text.encode("utf-8", "surrogatepass").lower().split()


def shingle_set(text: str | None, known: WordHashes, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of all runs of ``size`` words; of the whole sequence if it is shorter; empty without words."""
    words = words_of(text)
    n = len(words)
    if not n:
        return np.empty(0, np.uint64)
    hashed = np.fromiter(map(known.__getitem__, words), np.uint64, n)
    width = min(size, n)
    runs = np.full(n - width + 1, width, np.uint64)
    for k in range(width):
        runs = runs * _MIX[0] + hashed[k : n - width + 1 + k]
        runs ^= runs >> np.uint64(29)
    return np.unique(mix64(runs))


def multipliers(count: int, seed: int = 20240101) -> np.ndarray:
    """Odd factors of the hash functions of a signature."""
    return np.random.default_rng(seed).integers(0, 2**63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def signature(shingles: np.ndarray, factors: np.ndarray) -> np.ndarray:
    """For each factor the smallest of the remixed hashes, cut to 32 bits."""
    least = np.full(len(factors), np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), 2048):
        part = shingles[at : at + 2048]
        np.minimum(least, (part[None, :] * factors[:, None]).min(axis=1), out=least)
    return (least >> np.uint64(32)).astype(np.uint32)
