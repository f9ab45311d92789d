"""Vectorised words of many texts at once, on the UTF-8 bytes that Arrow hands over.

Words, their 64-bit hashes and window hashes come from prefix sums of a polynomial
modulo 2^64, so no Python loop runs over words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)

#: Bytes 9 to 13 and 32 separate words.
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Letters, digits and every byte of a multi-byte character.
WORDISH = np.zeros(256, bool)
WORDISH[48:58] = WORDISH[65:91] = WORDISH[97:123] = WORDISH[128:] = True


#: Powers are kept up to so many; a longer text's are made anew.
_KEPT = 1 << 21
_held: list[tuple[np.ndarray, np.ndarray]] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, _BASE, np.uint64), np.full(n, _INVERSE, np.uint64)
    up[0] = down[0] = 1
    return np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``n`` powers of the base and of its inverse; a worker keeps one pair of arrays."""
    if _held and len(_held[0][0]) >= n:
        up, down = _held[0]
    else:
        up, down = _powers(1 << max(16, int(n).bit_length()))
        if len(up) <= _KEPT:
            _held[:] = [(up, down)]
    return up[:n], down[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def text_bytes(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column, and the n + 1 offsets of its rows (null: empty)."""
    col = col.cast(pa.large_string())
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = col.buffers()
    at = np.frombuffer(offs, np.int64)[col.offset : col.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


class Words:
    """Words of a chunk: byte spans [start, end), the first word of every row, and hashes."""

    def __init__(self, raw: np.ndarray, at: np.ndarray, inside: np.ndarray):
        """``inside[b]``: whether byte b belongs to a word."""
        self.raw, self.at = raw, at
        n = len(raw)
        ok = inside[raw]
        begins = ok.copy()
        begins[1:] &= ~ok[:-1]
        ends = ok.copy()
        ends[:-1] &= ~ok[1:]
        edge = at[(at > 0) & (at < n)]
        begins[edge] = ok[edge]
        ends[edge - 1] = ok[edge - 1]
        self.start = np.flatnonzero(begins)
        self.end = np.flatnonzero(ends) + 1
        #: first[i]:first[i + 1] are the words of row i.
        self.first = np.searchsorted(self.start, at)

    def __len__(self) -> int:
        return len(self.start)

    def rows(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.at) - 1), np.diff(self.first))

    def hashes(self) -> np.ndarray:
        if not len(self.start):
            return np.zeros(0, np.uint64)
        up, down = powers(len(self.raw) + 1)
        total = np.zeros(len(self.raw) + 1, np.uint64)
        np.cumsum((self.raw.astype(np.uint64) + np.uint64(1)) * up[:-1], out=total[1:])
        h = (total[self.end] - total[self.start]) * down[self.start]
        return mix(h ^ (self.end - self.start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def window_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive entries of ``h`` (none if there are fewer)."""
    if len(h) < k:
        return np.zeros(0, np.uint64)
    up, down = powers(len(h) + 1)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum((h | np.uint64(1)) * up[:-1], out=total[1:])
    return mix((total[k:] - total[:-k]) * down[: len(h) - k + 1])
