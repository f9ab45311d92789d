"""Byte-level BPE by corpus-level merge replay, and decoding.

The distinct pieces of a whole block of texts are laid out as one symbol string.  An inverted
index holds the positions of the pairs that make each rank; merges are applied to all pieces
together in rank order, and each one re-indexes its two neighbours only.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_map, batch
from .hashtable import HashTable
from .wordvec import mix

#: A blank between two characters that are surely no white space always opens a piece.
_SAFE = r"[!-~¡-ɏ]"
_CUT = re.compile(rf"(?<={_SAFE})(?= {_SAFE})")


def read_ranks(path: str) -> dict[bytes, int]:
    """Ranks of a vocabulary file: lines of a base64 token and its rank."""
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(None, f.read().splitlines()))}


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) else x


class MergeReplay:
    """Encoder of distinct byte strings by the merges that ``ranks`` imply (fewer than 2^24 of them).

    Merges go through the ranks in ascending bands.  Within a band every piece applies its lowest
    rank, all pieces at once, until none of the band is left; so each piece sees its merges
    in rank order, and only the neighbours of a merge are looked at again.
    """

    def __init__(self, ranks: dict[bytes, int], bands: int = 48):
        self.ranks = ranks
        self.token = {r: t for t, r in ranks.items()}
        self.byte = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        #: (left << 24 | right) -> the token that both make together.
        self.pair = {ranks[t[:k]] << 24 | ranks[t[k:]]: r for t, r in ranks.items() for k in range(1, len(t)) if t[:k] in ranks and t[k:] in ranks}
        self.table = HashTable(mix(np.fromiter(self.pair, np.uint64, len(self.pair))))
        self.made = np.append(np.fromiter(self.pair.values(), np.int64, len(self.pair)), -1)
        most = max(ranks.values()) + 1
        self.edges = np.unique(np.geomspace(min(256, most), most, bands).astype(np.int64)).tolist()[1:] or [most]

    def merged(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of the token that each pair of symbols makes, -1 if there is none."""
        return self.made[self.table.find(mix((a << 24 | b).astype(np.uint64)))]

    def encode(self, pieces: list[bytes]) -> list[tuple[int, ...]]:
        """Token ids of every piece; a piece that is a token is that token alone."""
        whole = [self.ranks.get(p) for p in pieces]
        rest = [p for p, r in zip(pieces, whole, strict=True) if r is None]
        done = iter(self._replay(rest) if rest else ())
        return [(r,) if r is not None else next(done) for r in whole]

    def _replay(self, pieces: list[bytes]) -> list[tuple[int, ...]]:
        sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        n = len(raw)
        piece = np.repeat(np.arange(len(pieces)), sizes)
        sym = np.append(self.byte[raw], -1)
        # Links: n stands for nothing beyond a piece's ends.
        after, before = np.arange(1, n + 2), np.arange(-1, n)
        ends = np.cumsum(sizes)
        after[ends[sizes > 0] - 1] = n
        before[(ends - sizes)[sizes > 0]] = n
        #: Rank that the pair at each position makes now.
        now = np.full(n + 1, -1, np.int64)
        at = np.flatnonzero(after[:n] < n)
        now[at] = self.merged(sym[at], sym[at + 1])
        later = at[now[at] >= 0]
        careful: list[int] = []
        for edge in self.edges:
            due = now[later] < edge
            todo, later = later[due], later[~due]
            while len(todo):
                r = now[todo]
                todo = _distinct(todo[(r >= 0) & (r < edge)])
                if not len(todo):
                    break
                r, own = now[todo], piece[todo]
                head = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
                lowest = np.repeat(np.minimum.reduceat(r, head), np.diff(np.append(head, len(own))))
                pick = r == lowest
                p = todo[pick]
                # Of pairs that overlap, every other one from the left.
                joined = np.concatenate(([False], after[p[:-1]] == p[1:]))
                if joined.any():
                    run = np.flatnonzero(~joined)
                    place = np.arange(len(p)) - np.repeat(run, np.diff(np.append(run, len(p))))
                    p = p[place % 2 == 0]
                r = now[p]
                q = after[p]
                s = after[q]
                sym[p], sym[q], now[q], after[p] = r, -1, -1, s
                before[s] = p
                o = before[p]  # it may have been merged in this step too
                touched = _distinct(np.concatenate((p, o[o < n])))
                to = after[touched]
                x = np.where(to < n, self.merged(sym[touched], sym[to]), -1)
                now[touched] = x
                low = np.zeros(len(pieces), np.int64)
                low[piece[p]] = r
                odd = (x >= 0) & (x < low[piece[touched]])
                if odd.any():  # a merge of lower rank came up, maybe between merges of this step
                    bad = np.unique(piece[touched[odd]])
                    careful += bad.tolist()
                    gone = np.isin(piece[touched], bad)
                    now[np.flatnonzero(np.isin(piece, bad))] = -1
                    touched, x = touched[~gone], x[~gone]
                soon = (x >= 0) & (x < edge)
                later = np.concatenate((later, touched[x >= edge]))
                todo = np.concatenate((todo, touched[soon]))
        left = sym[:n]
        kept = left >= 0
        ids = left[kept].tolist()
        ends = np.cumsum(np.bincount(piece[kept], minlength=len(pieces))).tolist()
        out = [tuple(ids[a:b]) for a, b in zip([0, *ends[:-1]], ends, strict=True)]
        for i in careful:
            out[i] = self.encode_alone(pieces[i])
        return out

    def encode_alone(self, piece: bytes) -> tuple[int, ...]:
        """One piece, one merge at a time: the leftmost pair of the lowest rank, from a heap of (rank, position)."""
        sym = self.byte[np.frombuffer(piece, np.uint8)].tolist()
        n = len(sym)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        made = lambda p: self.pair.get(sym[p] << 24 | sym[after[p]], -1) if after[p] < n else -1
        heap = [(r, p) for p in range(n) if (r := made(p)) >= 0]
        heapq.heapify(heap)
        while heap:
            r, p = heapq.heappop(heap)
            if sym[p] < 0 or made(p) != r:  # merged since, or its neighbour was
                continue
            q = after[p]
            sym[p], sym[q], after[p] = r, -1, after[q]
            if after[p] < n:
                before[after[p]] = p
            for x in (before[p], p):
                if x >= 0 and (again := made(x)) >= 0:
                    heapq.heappush(heap, (again, x))
        return tuple(x for x in sym if x >= 0)


class Encoder:
    """Texts to ids; runs and pieces met before, in any text of this task, are looked up.

    For each it keeps its ids as text and the bytes that they decode to.  Of two generations of
    ``max_known`` / 2 entries the older one goes when the newer is full.
    """

    def __init__(self, ranks: dict[bytes, int], pattern: str, max_known: int = 500_000):
        self.replay, self.pattern, self.half = MergeReplay(ranks), regex.compile(pattern), max_known // 2
        self.known: dict[str, tuple[str, bytes]] = {}
        self.old: dict[str, tuple[str, bytes]] = {}
        self.text_of = {r: str(r) for r in self.replay.token}

    def learn(self, runs: set[str]) -> None:
        """Encode all unseen runs of the block in one replay of their unseen pieces."""
        if len(self.known) > self.half:
            self.old, self.known = self.known, {}
        known, old = self.known, self.old
        new = []
        for x in runs:
            if x not in known:
                if (v := old.get(x)) is not None:
                    known[x] = v
                else:
                    new.append(x)
        split = list(map(self.pattern.findall, new))
        pieces = []
        for p in set(chain.from_iterable(split)):
            if p not in known:
                if (v := old.get(p)) is not None:
                    known[p] = v
                else:
                    pieces.append(p)
        text, token = self.text_of.__getitem__, self.replay.token.__getitem__
        for p, ids in zip(pieces, self.replay.encode([p.encode() for p in pieces]), strict=True):
            known[p] = (" ".join(map(text, ids)), b"".join(map(token, ids)))
        for x, ps in zip(new, split, strict=True):
            if len(ps) > 1:
                shown, plain = zip(*map(known.__getitem__, ps), strict=True)
                known[x] = (" ".join(shown), b"".join(plain))

    def block(self, texts: list[str]) -> list[list[str]]:
        """Runs of every text, all of them known afterwards."""
        runs = [_CUT.split(t) if t else [] for t in texts]
        self.learn(set(chain.from_iterable(runs)))
        return runs

    def digest(self, runs: list[str]) -> tuple[int, str, str]:
        """Number of ids, SHA-256 of the ids as text, SHA-256 of the bytes that the ids decode to."""
        if not runs:
            return 0, hashlib.sha256().hexdigest(), hashlib.sha256().hexdigest()
        shown, plain = zip(*map(self.known.__getitem__, runs), strict=True)
        ids = " ".join(shown)
        return ids.count(" ") + 1, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(b"".join(plain)).hexdigest()

    def ids(self, runs: list[str]) -> list[int]:
        return list(map(int, chain.from_iterable(self.known[x][0].split() for x in runs)))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.replay.token.__getitem__, ids))


def _ranks(spark: SparkSession, path: str):
    """The vocabulary, read once by the driver; its size is the file's, whatever the corpus."""
    return spark.sparkContext.broadcast(read_ranks(path))


def _texts(col: pa.Array) -> list[str]:
    return [t or "" for t in col.to_pylist()]


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, ids array<int>)``; null text: no ids.  Rows keep their number and repeats."""
    ranks = _ranks(docs.sparkSession, path)

    def make():
        enc = Encoder(ranks.value, pattern)

        def step(part):
            ids = [enc.ids(r) for r in enc.block(_texts(part.column("text")))]
            return batch(["doc_id", "ids"], [part.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """``(doc_id, ids)`` -> ``(doc_id, bytes binary)``; null ids: no bytes."""
    ranks = _ranks(encoded.sparkSession, path)

    def run(batches):
        token = {r: t for t, r in ranks.value.items()}
        for part in batches:
            out = [b"".join(map(token.__getitem__, x or ())) for x in part.column("ids").to_pylist()]
            yield batch(["doc_id", "bytes"], [part.column("doc_id"), pa.array(out, pa.binary())])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, bytes binary")


def encode_checked(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_tokens, ids array<int>, decoded_sha256)``: ids, and what they decode to.

    Null text: no ids.  A text that does not survive the round trip fails the job.
    """
    ranks = _ranks(docs.sparkSession, path)
    names = ["doc_id", "n_tokens", "ids", "decoded_sha256"]

    def make():
        enc = Encoder(ranks.value, pattern)

        def step(part):
            texts = _texts(part.column("text"))
            ids, sha = [], []
            for t, runs in zip(texts, enc.block(texts), strict=True):
                n, _, decoded = enc.digest(runs)
                if decoded != hashlib.sha256(t.encode()).hexdigest():
                    raise ValueError("a text does not survive encoding and decoding")
                ids.append(np.fromstring(" ".join(enc.known[x][0] for x in runs), np.int32, sep=" ") if n else np.zeros(0, np.int32))
                sha.append(decoded)
            offs = np.cumsum([0, *map(len, ids)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(ids)))
            return batch(names, [part.column("doc_id"), pa.array(np.diff(offs).astype(np.int64)), lists, pa.array(sha)])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, n_tokens long, ids array<int>, decoded_sha256 string")


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_tokens, ids_sha256, decoded_sha256)``: encode and decode each text.

    Null or empty text: no ids, digests of nothing.
    """
    ranks = _ranks(docs.sparkSession, path)

    def make():
        enc = Encoder(ranks.value, pattern)

        def step(part):
            rows = [enc.digest(r) for r in enc.block(_texts(part.column("text")))]
            n, a, b = zip(*rows, strict=True)
            return batch(["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"], [part.column("doc_id"), pa.array(n, pa.int64()), pa.array(a), pa.array(b)])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
