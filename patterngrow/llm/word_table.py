"""A table of words and their token ids that array operations look up."""

from __future__ import annotations

import numpy as np


class WordTable:
    """Ids of words by 64-bit hash: open addressing in arrays."""

    def __init__(self, bits: int = 21):
        self.bits = bits
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(1 << self.bits, dtype=np.uint64)
        self.offset = np.zeros(1 << self.bits, dtype=np.int32)
        self.size = np.zeros(1 << self.bits, dtype=np.int32)
        self.ids = np.zeros(1 << 16, dtype="<u4")
        self.used, self.words = 0, 0

    def full(self, more: int) -> bool:
        return 2 * (self.words + more) > len(self.keys) or self.used > 1 << 22

    def widen(self, words: int) -> None:
        """Room for so many words in an empty table."""
        while 2 * words > 1 << self.bits:
            self.bits += 1
        if len(self.keys) != 1 << self.bits:
            self.clear()

    def slots(self, h: np.ndarray) -> np.ndarray:
        """The slot of each hash, or -1."""
        mask = len(self.keys) - 1
        at = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        found = self.keys[at]
        out = np.where(found == h, at, -1)
        left = np.flatnonzero((found != h) & (found != 0))
        while len(left):
            at[left] = at[left] + 1 & mask
            found = self.keys[at[left]]
            out[left[found == h[left]]] = at[left[found == h[left]]]
            left = left[(found != h[left]) & (found != 0)]
        return out

    def add(self, h: np.ndarray, ids: list[np.ndarray]) -> None:
        """New distinct hashes with their ids."""
        sizes = np.array([len(x) for x in ids], dtype=np.int32)
        total = int(sizes.sum())
        while self.used + total > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(len(self.ids), dtype="<u4")])
        if total:
            self.ids[self.used : self.used + total] = np.concatenate(ids)
        offsets = self.used + np.cumsum(sizes) - sizes
        self.used += total
        self.words += len(h)
        mask = len(self.keys) - 1
        at, left = (h >> np.uint64(64 - self.bits)).astype(np.int64), np.arange(len(h))
        while len(left):
            free = left[self.keys[at[left]] == 0]
            _, first = np.unique(at[free], return_index=True)
            put = free[first]
            self.keys[at[put]], self.offset[at[put]], self.size[at[put]] = h[put], offsets[put], sizes[put]
            left = left[self.keys[at[left]] != h[left]]
            at[left] = at[left] + 1 & mask

    def expand(self, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of the words at the slots in order, number of ids of each)."""
        sizes = self.size[slots].astype(np.int64)
        ends = np.cumsum(sizes)
        inner = np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes, sizes)
        return self.ids[np.repeat(self.offset[slots].astype(np.int64), sizes) + inner], sizes
