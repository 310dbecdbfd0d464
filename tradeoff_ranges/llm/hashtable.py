"""A hash table over arrays: whole batches of 64-bit keys at a time."""

from __future__ import annotations

import numpy as np


class HashTable:
    """Open addressing over arrays: 64-bit keys to row numbers, whole batches at a time."""

    def __init__(self, bits: int = 16):
        self.bits, self.n = bits, 0
        self.keys, self.rows = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Row of each key, -1 if absent."""
        out = np.full(len(h), -1, np.int64)
        slot, left = (h >> np.uint64(64 - self.bits)).astype(np.int64), np.arange(len(h))
        while len(left):
            k = self.keys[slot]
            hit = k == h[left]
            out[left[hit]] = self.rows[slot[hit]]
            go = ~hit & (k != 0)
            left, slot = left[go], (slot[go] + 1) & (len(self.keys) - 1)
        return out

    def add(self, h: np.ndarray, rows: np.ndarray) -> None:
        """Distinct keys that are absent."""
        while (self.n + len(h)) * 2 > len(self.keys):
            old = self.keys != 0
            keys, values = self.keys[old], self.rows[old]
            self.__init__(self.bits + 1)
            self.add(keys, values)
        self.n += len(h)
        slot = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        while len(h):
            free = self.keys[slot] == 0
            _, first = np.unique(slot[free], return_index=True)
            put = np.flatnonzero(free)[first]
            self.keys[slot[put]], self.rows[slot[put]] = h[put], rows[put]
            stay = np.ones(len(h), bool)
            stay[put] = False
            h, rows, slot = h[stay], rows[stay], (slot[stay] + 1) & (len(self.keys) - 1)
