"""Benchmark decontamination by the q-gram lemma in diagonal bands, verified by banded alignment.

An item of m bytes that occurs in a text with at most e edits shares at least
m + 1 - q - q e of its q-grams with it, all on e + 1 neighbouring diagonals.  Bands of
2 (e + 1) diagonals that start at every multiple of e + 1 hold any such run whole, so a band with
fewer shared q-grams is refuted; what is left is aligned within its band.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch

Q = 8
#: Edits allowed, as a share of an item's length.
BUDGET = 0.1
#: Bytes of items that go to the executors at once; larger benchmarks take several passes.
BLOCK_BYTES = 4 << 20
_FILTER_BITS = 22
_SPREAD = np.uint64(0x9E3779B97F4A7C15)
_SLICE = 1 << 21


def normal(text: str | None) -> bytes:
    """A-Z lower-cased, white space runs one blank, none at the ends."""
    return b" ".join((text or "").encode().lower().split())


def _counted(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, and how often each stands."""
    keys = np.sort(keys)
    head = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    return keys[head], np.diff(np.append(head, len(keys)))


def banded_distance(item: np.ndarray, region: np.ndarray, width: int, most: int | None = None) -> int:
    """Fewest edits of ``item`` against a stretch of ``region``, within ``width`` diagonals from 0.

    ``region`` has len(item) + width - 1 bytes; the stretch may start and end on any diagonal.
    Once it is sure to be over ``most``, any number over it may be returned.
    """
    k = np.arange(width)
    d = np.zeros(width, np.int64)
    for i, c in enumerate(item.tolist()):
        if most is not None and not i & 7 and d.min() > most:
            break
        step = d + (region[i : i + width] != c)
        step[:-1] = np.minimum(step[:-1], d[1:] + 1)
        d = np.minimum.accumulate(step - k) + k
    return int(d.min())


class Items:
    """Q-gram index of a block of benchmark items."""

    def __init__(self, rows: list[tuple[int, str | None]], budget: float):
        kept = [(i, t) for i, t in ((i, normal(t)) for i, t in rows) if t]
        self.short = [(i, t) for i, t in kept if len(t) < Q]
        kept = [(i, t) for i, t in kept if len(t) >= Q]
        self.ids = [i for i, _ in kept]
        self.texts = [np.frombuffer(t, np.uint8) for _, t in kept]
        m = np.array([len(t) for _, t in kept], np.int64)
        self.size = m
        self.edits = np.minimum((m * budget).astype(np.int64), (m - Q) // Q)
        self.least = m + 1 - Q - Q * self.edits
        grams, owner, pos = [], [], []
        for n, (_, t) in enumerate(kept):
            g = self.grams(t)
            grams.append(g)
            owner.append(np.full(len(g), n))
            pos.append(np.arange(len(g)))
        self.own = grams
        if kept:
            grams, owner, pos = map(np.concatenate, (grams, owner, pos))
            order = np.argsort(grams, kind="stable")
            self.owner, self.pos = owner[order], pos[order]
            self.gram, self.first, self.count = np.unique(grams[order], return_index=True, return_counts=True)
            self.filter = np.zeros(1 << _FILTER_BITS, bool)
            self.filter[self.slot(self.gram)] = True

    @staticmethod
    def grams(text: bytes) -> np.ndarray:
        return np.ndarray((max(0, len(text) - Q + 1),), "<u8", text, strides=(1,))

    @staticmethod
    def slot(g: np.ndarray) -> np.ndarray:
        return (g * _SPREAD) >> np.uint64(64 - _FILTER_BITS)

    def bands(self, joined: bytes) -> tuple[np.ndarray, np.ndarray]:
        """(item, first diagonal) of all bands with enough shared q-grams."""
        grams, keys = self.grams(joined), []
        for at in range(0, len(grams), _SLICE):
            g = grams[at : at + _SLICE]
            near = np.flatnonzero(self.filter[self.slot(g)])
            g = g[near]
            n = np.minimum(np.searchsorted(self.gram, g), len(self.gram) - 1)
            same = self.gram[n] == g
            n, near = n[same], near[same] + at
            if not len(n):
                continue
            times = self.count[n]
            where = np.repeat(self.first[n] - np.concatenate(([0], np.cumsum(times)[:-1])), times) + np.arange(int(times.sum()))
            item = self.owner[where]
            band = (np.repeat(near, times) - self.pos[where]) // (self.edits[item] + 1)
            keys.append((item << 40) + band + (1 << 30))
        none = np.zeros(0, np.int64)
        if not keys:
            return none, none
        key, n = _counted(np.concatenate(keys))
        # A band of double width has the grams of two neighbouring steps.
        wide, _ = _counted(np.concatenate((key, key - 1)))
        total = np.zeros(len(wide), np.int64)
        total[np.searchsorted(wide, key)] += n
        total[np.searchsorted(wide, key - 1)] += n
        item = (wide - (1 << 30) + (1 << 20)) >> 40
        band = wide - (1 << 30) - (item << 40)
        keep = total >= self.least[item]
        return item[keep], band[keep] * (self.edits[item[keep]] + 1)

    def found(self, texts: list[bytes]) -> list[tuple[int, int, int]]:
        """(row, item id, edits) of every item in every text within the budget."""
        return [x[:3] for x in self.nearest(texts)]

    def nearest(self, texts: list[bytes]) -> list[tuple[int, int, int, int]]:
        """(row, item id, edits, bytes of the item's text): of the texts of one id the nearest, of these the shortest."""
        best: dict[tuple[int, int], tuple[int, int]] = {}
        for row, t in enumerate(texts):
            for i, s in self.short:
                if s in t:
                    best[row, i] = min((0, len(s)), best.get((row, i), (0, len(s))))
        if not self.ids:
            return [(r, i, *x) for (r, i), x in best.items()]
        joined = b"\n".join(texts) + b"\n"
        starts = np.cumsum([0, *(len(t) + 1 for t in texts)])
        raw = np.frombuffer(joined, np.uint8)
        for n, lo in zip(*(x.tolist() for x in self.bands(joined)), strict=True):
            item, e = self.texts[n], int(self.edits[n])
            width = 2 * (e + 1)
            hi = lo + len(item) + width - 1
            for row in range(max(0, int(np.searchsorted(starts, lo, "right")) - 1), len(texts)):
                a, b = int(starts[row]), int(starts[row + 1]) - 1
                if a >= hi:
                    break
                if best.get((row, self.ids[n]), (1, 0)) <= (0, len(item)) or b <= lo or b - a < len(item) - e:
                    continue
                region = np.zeros(hi - lo, np.uint8)  # zeros: outside this text
                s, t = max(a, lo), min(b, hi)
                region[s - lo : t - lo] = raw[s:t]
                if item.tobytes() in region.tobytes():
                    d = 0
                elif np.isin(self.own[n], self.grams(region.tobytes())).sum() < self.least[n]:
                    continue  # some of its q-grams were counted more than once
                else:
                    d = banded_distance(item, region, width, e)
                if d <= e:
                    key = (row, self.ids[n])
                    best[key] = min((d, len(item)), best.get(key, (d, len(item))))
        return [(r, i, *x) for (r, i), x in best.items()]


def leaks(docs: DataFrame, benchmark: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs(doc_id, text)``, ``benchmark(item_id, text)`` -> ``(doc_id, item_id, edits, item_bytes)``.

    One row for every document and item that occurs in it, case and white space aside, within
    ``budget`` edits a byte; items too short for the lemma are allowed fewer (8 bytes: none), and
    items under 8 bytes must occur as they are.  Null and empty items occur nowhere; items of one
    id count as one, the nearest, whatever the block size; repeated documents give repeated rows.  The benchmark is the
    stated query set: it goes to
    the executors in blocks of about ``block_bytes``, one pass over the documents each.
    """
    names, schema = ["doc_id", "item_id", "edits", "item_bytes"], "doc_id long, item_id long, edits int, item_bytes int"
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = None
    for block in _blocks(benchmark, block_bytes):

        def make(block=block):
            index = Items(block.value, budget)

            def step(part):
                got = index.nearest([normal(t) for t in part.column("text").to_pylist()])
                if not got:
                    return None
                row, item, edits, size = zip(*got, strict=True)
                return batch(names, [part.column("doc_id").take(pa.array(row)), pa.array(item, pa.int64()), pa.array(edits, pa.int32()), pa.array(size, pa.int32())])

            return step

        found = arrow_map(docs, make, schema)
        out = found if out is None else out.union(found)
    return out


def _blocks(benchmark: DataFrame, block_bytes: int) -> list:
    """The items as broadcasts of about ``block_bytes``, dealt by id, so that all texts of an id are in one."""
    spark = benchmark.sparkSession
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").alias("item"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("item")), F.lit(0))).first()[0]
    n = max(1, -(-total // block_bytes))
    return [spark.sparkContext.broadcast([tuple(r) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(n)) == k).collect()]) for k in range(n)]


def drop_leaks(docs: DataFrame, benchmark: DataFrame, budget: float = BUDGET, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The documents without any benchmark item (as in ``leaks``); all columns stay, nothing is shuffled."""
    for block in _blocks(benchmark, block_bytes):

        def make(block=block):
            index = Items(block.value, budget)

            def step(part):
                bad = {row for row, _, _ in index.found([normal(t) for t in part.column("text").to_pylist()])}
                return part.filter(pa.array([row not in bad for row in range(part.num_rows)])) if bad else part

            return step

        docs = arrow_map(docs, make, docs.schema)
    return docs
