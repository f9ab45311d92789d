"""A pair of Bloom filters, for what was seen once and what was seen twice, built in parallel."""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import batch

PROBES = 2
BLOCK_BITS = 1 << 16


def probes(h: np.ndarray, bits: int) -> np.ndarray:
    """PROBES bit positions of every hash, one column each."""
    m = np.uint64(bits - 1)
    return np.stack([h & m, (h >> np.uint64(32)) & m], axis=1).astype(np.int64)


class SeenTwice:
    """once: seen by some document.  twice: seen by another one too (or a false alarm, never a miss)."""

    def __init__(self, bits: int):
        self.bits = bits
        self.once = np.zeros(bits, bool)
        self.twice = np.zeros(bits, bool)

    def add(self, h: np.ndarray) -> None:
        """``h``: hashes with one entry for each document that has the key."""
        keys, n = np.unique(h, return_counts=True)
        at = probes(keys, self.bits)
        known = self.once[at].all(axis=1) | (n > 1)
        self.twice[at[known]] = True
        self.once[at] = True

    def rows(self) -> pa.RecordBatch:
        """Blocks that have bits, as compressed bitmaps: small if sparse."""
        once, twice = np.packbits(self.once).reshape(-1, BLOCK_BITS // 8), np.packbits(self.twice).reshape(-1, BLOCK_BITS // 8)
        some = np.flatnonzero(once.any(axis=1))
        pack = lambda x: [zlib.compress(x[i].tobytes(), 1) for i in some]
        return batch(["block", "once", "twice"], [pa.array(some.astype(np.int32)), pa.array(pack(once), pa.binary()), pa.array(pack(twice), pa.binary())])


def merged(parts: DataFrame) -> DataFrame:
    """``(block, once, twice)`` of all tasks -> ``(block, twice)``: seen once here and once there is seen twice.

    Rows of a block arrive one after the other and fold into one bitmap, so memory is a block.
    """

    def run(batches):
        at, once, twice = None, None, None

        def out():
            return batch(["block", "twice"], [pa.array([at], pa.int32()), pa.array([twice.tobytes()], pa.binary())])

        for part in batches:
            for block, a, b in zip(*(part.column(i).to_pylist() for i in range(3)), strict=True):
                a, b = (np.frombuffer(zlib.decompress(x), np.uint8) for x in (a, b))
                if block != at:
                    if at is not None:
                        yield out()
                    at, once, twice = block, a.copy(), b.copy()
                else:
                    twice |= b | (once & a)
                    once |= a
        if at is not None:
            yield out()

    return parts.repartition("block").sortWithinPartitions("block").mapInArrow(run, "block int, twice binary")


def gather(parts: DataFrame, bits: int) -> bytes:
    """The seen-twice filter as ``bits`` / 8 bytes: the size is a parameter, whatever the input."""
    out = np.zeros((bits // BLOCK_BITS, BLOCK_BITS // 8), np.uint8)
    got = merged(parts).toArrow()
    for block, x in zip(got.column("block").to_pylist(), got.column("twice").to_pylist(), strict=True):
        out[block] = np.frombuffer(x, np.uint8)
    return out.tobytes()


def hit(filter_: np.ndarray, h: np.ndarray, bits: int) -> np.ndarray:
    """Whether each hash may have been seen twice; ``filter_``: bytes of the packed filter."""
    at = probes(h, bits)
    return ((filter_[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1).all(axis=1)
