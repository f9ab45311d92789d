"""A static table of 64-bit hashes with vectorised look-up."""

from __future__ import annotations

import numpy as np


class HashTable:
    """``find`` gives the place of each hash in ``keys`` (which must be distinct), or -1."""

    def __init__(self, keys: np.ndarray):
        self.order = np.argsort(keys)
        self.keys = keys[self.order]
        self.bits = max(4, int(2 * len(keys)).bit_length())
        self.start = np.searchsorted(self.keys >> np.uint64(64 - self.bits), np.arange((1 << self.bits) + 1, dtype=np.uint64)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        out = np.full(len(h), -1, np.int64)
        bucket = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        at, end = self.start[bucket], self.start[bucket + 1]
        left = np.flatnonzero(at < end)
        while len(left):
            same = self.keys[at[left]] == h[left]
            out[left[same]] = self.order[at[left[same]]]
            left = left[~same]
            at[left] += 1
            left = left[at[left] < end[left]]
        return out
