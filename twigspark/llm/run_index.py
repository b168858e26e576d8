"""A run-length index of a collection of byte strings: Burrows-Wheeler transform kept as runs, with suffix-array samples at the
ends of runs, from which the matching statistics of the whole collection are streamed.

Between two samples everything follows from the sample before it: while the preceding characters agree, a suffix and its
neighbour in suffix order move on together, so the neighbour of position p is that of the sample plus the distance, and the
length of their common prefix shrinks by the distance. The index therefore needs memory for runs, not for characters, once
built. Only the suffix sort itself touches every position.
"""

from __future__ import annotations

import numpy as np

#: Ends every string; never part of UTF-8.
SEPARATOR = 0xFF


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Order of all suffixes, by doubling the compared length from eight bytes on until all differ (past the end counts as
    smallest). A suffix's rank is the place where its group of still equal suffixes begins; only those are sorted again."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(8, np.uint8)]).tobytes()
    first = np.ndarray((n,), ">u8", padded, strides=(1,)).astype(np.uint64)
    rank = np.zeros(n, np.int64)
    open_ = np.argsort(first)
    key = first[open_]
    old = np.zeros(n, np.int64)  # the group, as sorted, that each open suffix comes from
    length = 8
    while True:
        spots = np.arange(len(open_))
        fresh = np.concatenate([[True], (key[1:] != key[:-1]) | (old[1:] != old[:-1])])
        group = np.maximum.accumulate(np.where(np.concatenate([[True], old[1:] != old[:-1]]), spots, 0))
        rank[open_] = old + np.maximum.accumulate(np.where(fresh, spots, 0)) - group
        alone = fresh & np.concatenate([fresh[1:], [True]])
        open_ = open_[~alone]
        if not len(open_) or length >= 2 * n:
            break
        ahead = open_ + length
        follow = np.where(ahead < n, rank[np.minimum(ahead, n - 1)] + 1, 0)
        key = rank[open_] * (n + 1) + follow
        by = np.argsort(key)
        open_, key = open_[by], key[by]
        old = rank[open_]
        length *= 2
    order = np.empty(n, np.int64)
    order[rank] = np.arange(n)
    return order


class RunLengthIndex:
    """Runs of the transform of ``strings``, and samples (position, common prefix with the neighbour) at run heads against the
    suffix before, at run tails against the suffix after. Samples whose common prefix is below ``least`` are kept as 0: they say
    nothing on matches of that length."""

    def __init__(self, strings: list[bytes], least: int = 1):
        sizes = np.array([len(s) for s in strings], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(sizes + 1)])[:-1].astype(np.int64)
        self.sizes, self.least = sizes, least
        joined = bytes([SEPARATOR]).join(strings) + bytes([SEPARATOR])
        text = np.frombuffer(joined, np.uint8)
        self.length = n = len(text)
        order = suffix_array(text)
        before = text[order - 1].astype(np.int16)  # the transform
        before[order == 0] = -1  # nothing precedes the first position: a run of its own
        change = np.flatnonzero(before[1:] != before[:-1]) + 1
        self.run_heads = np.concatenate([[0], change])
        self.run_bytes = before[self.run_heads]
        self._padded = joined + bytes(8)
        self.up = self._samples(order, self.run_heads, -1)
        self.down = self._samples(order, np.concatenate([change - 1, [n - 1]]), 1)

    def _samples(self, order: np.ndarray, spots: np.ndarray, side: int) -> tuple[np.ndarray, np.ndarray]:
        other = spots + side
        real = (other >= 0) & (other < self.length)
        place = order[spots]
        common = np.zeros(len(spots), np.int64)
        common[real] = self._common(place[real], order[other[real]])
        by = np.argsort(place)
        return place[by], common[by]

    def _common(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common prefix of the suffixes at ``a`` and ``b``."""
        n = self.length
        words = np.ndarray((n,), "<u8", self._padded, strides=(1,))
        found = np.zeros(len(a), np.int64)
        alive = np.arange(len(a))
        for at in (0, self.least // 2, self.least - 8) if self.least > 16 else ():
            x, y = a[alive] + at, b[alive] + at
            inside = (x < n) & (y < n)
            alive = alive[inside][words[x[inside]] == words[y[inside]]]
        shift = 0
        while len(alive):
            x, y = a[alive] + shift, b[alive] + shift
            inside = (x < n) & (y < n)
            alive, x, y = alive[inside], x[inside], y[inside]
            differ = words[x] ^ words[y]
            same = differ == 0
            last = alive[~same]
            low = differ[~same]
            low &= ~low + np.uint64(1)
            found[last] = shift + (np.log2(low.astype(np.float64)).astype(np.int64) >> 3)
            found[alive[same]] = shift + 8
            alive = alive[same]
            shift += 8
        found = np.minimum(found, n - np.maximum(a, b))
        return np.where(found >= self.least, found, 0)

    def matching_statistics(self) -> np.ndarray:
        """For every position the length of the longest string that starts there and also starts at another position, cut at
        the end of its own string."""
        spots = np.arange(self.length)
        best = np.zeros(self.length, np.int64)
        for place, common in (self.up, self.down):
            at = np.searchsorted(place, spots, side="right") - 1
            np.maximum(best, common[at] - (spots - place[at]), out=best)
        ends = self.starts + self.sizes
        rest = ends[np.searchsorted(self.starts, spots, side="right") - 1] - spots
        return np.minimum(np.maximum(best, 0), np.maximum(rest, 0))

    def repeated_starts(self, length: int) -> list[np.ndarray]:
        """For each string the offsets at which a string of ``length`` starts that also starts elsewhere in the collection."""
        hit = np.flatnonzero(self.matching_statistics() >= length)
        which = np.searchsorted(self.starts, hit, side="right") - 1
        cut = np.searchsorted(which, np.arange(len(self.starts) + 1))
        return [hit[cut[i] : cut[i + 1]] - self.starts[i] for i in range(len(self.starts))]
