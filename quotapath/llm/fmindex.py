"""A compressed FM-index over sequences of 64-bit symbols, searched for many queries in step.

The index keeps the Burrows-Wheeler transform in a wavelet matrix (a wavelet tree whose levels
are single packed bit vectors with a rank directory), the common beginnings of neighbouring
suffixes up to ``width`` symbols, a byte each, and one value for each class of suffixes that
share ``width`` symbols.  Neither texts nor suffix array are kept.
"""

from __future__ import annotations

import numpy as np


class Bits:
    """A packed bit vector; ``rank``: ones before a position."""

    def __init__(self, bits: np.ndarray):
        n = len(bits)
        packed = np.packbits(np.concatenate((bits, np.zeros(-n % 64 + 64, bool))), bitorder="little").view("<u8")
        self.words = packed
        self.before = np.concatenate(([0], np.cumsum(np.bitwise_count(packed), dtype=np.int64))).astype(np.int32)

    def rank(self, at: np.ndarray) -> np.ndarray:
        w = at >> 6
        low = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[w] + np.bitwise_count(self.words[w] & low)


class FMIndex:
    """Index of ``texts`` for patterns of up to ``width`` symbols; ``values``: one number for each text."""

    def __init__(self, texts: list[np.ndarray], values: np.ndarray, width: int):
        self.width = width
        sizes = np.array([len(t) for t in texts], np.int64)
        flat = np.concatenate(texts) if len(texts) else np.zeros(0, np.uint64)
        self.symbols, code = np.unique(flat, return_inverse=True)
        n = int(sizes.sum()) + len(texts)
        t = np.zeros(n, np.int64)  # 0 ends each text
        ends = np.cumsum(sizes + 1) - 1
        inner = np.ones(n, bool)
        inner[ends] = False
        t[inner] = code + 1
        owner = np.repeat(np.arange(len(texts)), sizes + 1)
        order, ranks = self._sort(t, width)
        last = t[order - 1]
        self.count = np.concatenate(([0], np.cumsum(np.bincount(t, minlength=len(self.symbols) + 1)))).astype(np.int64)
        self._wavelet(last)
        self.common = self._common(order, ranks, width)
        self._heads: dict[int, np.ndarray] = {}
        self.least = np.minimum.reduceat(np.asarray(values)[owner[order]], self.heads(width)[:-1]) if n else np.zeros(0, np.int64)

    @staticmethod
    def _sort(t: np.ndarray, width: int) -> tuple[np.ndarray, list[np.ndarray]]:
        """Order of the rotations by more than ``width`` symbols, and their ranks by 1, 2, 4 ... symbols.

        Prefix doubling, up to the last power of two that is not above ``width``.
        """
        n, depth = len(t), 1
        order, ranks = np.argsort(t, kind="stable"), [t.astype(np.int32)]
        while depth <= width:
            rank = ranks[-1].astype(np.int64)
            key = rank * (n + 1) + np.roll(rank, -depth)
            order = np.argsort(key, kind="stable")
            s = key[order]
            depth *= 2
            if depth <= width:
                rank[order] = np.cumsum(np.concatenate(([1], s[1:] != s[:-1]))) if n else s
                ranks.append(rank.astype(np.int32))
        return order, ranks

    @staticmethod
    def _common(order: np.ndarray, ranks: list[np.ndarray], width: int) -> np.ndarray:
        """Symbols that each suffix shares with the one before it in the order, ``width`` at most."""
        n = len(order)
        out = np.zeros(n, np.int64)
        for k in range(len(ranks) - 1, -1, -1):
            a, b = (order[1:] + out[1:]) % n, (order[:-1] + out[1:]) % n
            out[1:] += (ranks[k][a] == ranks[k][b]) << k
        return np.minimum(out, width).astype(np.uint8 if width < 256 else np.int32)

    def heads(self, depth: int) -> np.ndarray:
        """Where the classes of suffixes that share ``depth`` symbols begin; last, the end."""
        if depth not in self._heads:
            below = self.common < depth
            if len(below):
                below[0] = True
            self._heads[depth] = np.append(np.flatnonzero(below), len(below)).astype(np.int32)
        return self._heads[depth]

    def _widen(self, lo: np.ndarray, hi: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The intervals of the patterns' first ``depth`` symbols."""
        a, b = np.empty_like(lo), np.empty_like(hi)
        for d in np.unique(depth).tolist():
            own, h = np.flatnonzero(depth == d), self.heads(d)
            a[own] = h[np.searchsorted(h, lo[own], "right") - 1]
            b[own] = h[np.searchsorted(h, hi[own], "left")]
        return a, b

    def _shortened(self, code, lo, hi, held) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The longest beginnings of the patterns that ``code`` can be put before, so extended, and their lengths.

        From an interval to the next wider one, which is that of the longer of the beginnings that
        its two ends share with their neighbours outside.
        """
        a, b, length = np.zeros_like(lo), np.full_like(hi, len(self.common)), np.zeros_like(held)
        left = np.flatnonzero((code > 0) & (held > 0))
        lo, hi, held = lo.copy(), hi.copy(), held.copy()
        edge = np.append(self.common, 0).astype(np.int64)
        while len(left):
            depth = np.minimum(np.maximum(edge[lo[left]] * (lo[left] > 0), edge[hi[left]]), held[left] - 1)
            lo[left], hi[left] = self._widen(lo[left], hi[left], depth)
            held[left] = depth
            x, y = self.extend(code[left], lo[left], hi[left])
            some = y > x
            done = left[some]
            a[done], b[done], length[done] = x[some], y[some], depth[some] + 1
            left = left[~some & (depth > 0)]
        return a, b, length

    def _wavelet(self, seq: np.ndarray) -> None:
        bits = max(1, int(len(self.symbols)).bit_length())
        self.levels, self.zeros = [], []
        for b in range(bits - 1, -1, -1):
            one = (seq >> b & 1).astype(bool)
            self.levels.append((b, Bits(one)))
            self.zeros.append(int(len(seq) - one.sum()))
            seq = np.concatenate((seq[~one], seq[one]))
        codes = np.arange(len(self.symbols) + 1)
        self.origin = self._walk(codes, np.zeros(len(codes), np.int64))

    def _walk(self, code: np.ndarray, at: np.ndarray) -> np.ndarray:
        for (b, bits), zeros in zip(self.levels, self.zeros, strict=True):
            r = bits.rank(at)
            at = np.where(code >> b & 1, zeros + r, at - r)
        return at

    def code_of(self, symbols: np.ndarray) -> np.ndarray:
        """Codes of symbols; 0 for those that no text has."""
        if not len(self.symbols):
            return np.zeros(len(symbols), np.int64)
        at = np.minimum(np.searchsorted(self.symbols, symbols), len(self.symbols) - 1)
        return np.where(self.symbols[at] == symbols, at + 1, 0)

    def extend(self, code: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward step: the interval of (symbol + pattern) from the pattern's one."""
        n = len(code)
        both = np.concatenate((code, code))
        at = self._walk(both, np.concatenate((lo, hi))) - self.origin[both] + self.count[both]
        lo, hi = at[:n], at[n:]
        none = code == 0
        return np.where(none, 0, lo), np.where(none, 0, hi)

    def matching_statistics(self, queries: list[np.ndarray]) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each position of each query: the longest match that starts there, up to ``width``,
        and the least value of the texts that have it if it is of full width (else -1).

        All queries go from right to left together, a symbol a step.
        """
        sizes = np.array([len(q) for q in queries], np.int64)
        order = np.argsort(-sizes, kind="stable")
        sizes = sizes[order]
        longest = int(sizes[0]) if len(sizes) else 0
        codes = [self.code_of(queries[i]) for i in order]
        grid = np.zeros((len(codes), longest), np.int64)  # aligned at the right ends
        for k, c in enumerate(codes):
            grid[k, longest - len(c) :] = c
        length, least = np.zeros_like(grid), np.full_like(grid, -1)
        n = len(self.common)
        lo, hi, held = np.zeros(len(codes), np.int64), np.full(len(codes), n, np.int64), np.zeros(len(codes), np.int64)
        for step in range(longest):
            col = longest - 1 - step
            live = int(np.searchsorted(-sizes, -step, "left"))
            c = grid[:live, col]
            a, b = self.extend(c, lo[:live], hi[:live])
            grown = held[:live] + 1
            # No text has so long a match: go on from the longest shorter one.
            none = np.flatnonzero(b <= a)
            a[none], b[none], grown[none] = self._shortened(c[none], lo[none], hi[none], held[none])
            over = np.flatnonzero(grown >= self.width)
            if len(over):
                heads = self.heads(self.width)
                group = np.searchsorted(heads, a[over], "right") - 1
                a[over], b[over], grown[over] = heads[group], heads[group + 1], self.width
                least[over, col] = self.least[group]
            lo[:live], hi[:live], held[:live] = a, b, grown
            length[:live, col] = grown
        out: list = [None] * len(queries)
        for k, i in enumerate(order.tolist()):
            cut = longest - int(sizes[k])
            out[i] = (length[k, cut:], least[k, cut:])
        return out
