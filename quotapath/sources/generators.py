"""Synthetic graphs: recursive-quadrant (power law), lattice, path, star and complete ones."""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

#: Percent of the four quadrants, and whether weights start at 0.
QUADRANTS = {1: ((57, 19, 19, 5), True), 2: ((55, 10, 10, 25), False)}


def rmat(spark: SparkSession, scale: int, kind: int = 1, edge_factor: int = 16, seed: int = 7, numbers: DataFrame | None = None) -> DataFrame:
    """``(src, dst, w)``: edge_factor * 2^scale edges, duplicates and loops included, weights by edge hash.

    ``numbers(n)``: the edges' numbers, if they are not to be the first edge_factor * 2^scale ones.
    """
    from ..functions.weights import uniform

    rows = spark.range(edge_factor << scale).select(F.col("id").alias("n")) if numbers is None else numbers.select("n")
    return rows.mapInArrow(_ends(scale, kind, seed), "src long, dst long").withColumn("w", uniform(zero=QUADRANTS[kind][1]))


#: Constants and rotations of MD5's rounds, and the words that its state begins with.
_SINES = [int(abs(math.sin(i + 1)) * 4294967296) & 0xFFFFFFFF for i in range(64)]
_TURNS = [r for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for r in four * 4]
_BEGIN = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)

#: Numbers that are hashed at once: many to a call, few enough for a cache.
HASHED = 1 << 15


def _first_word(words: list) -> np.ndarray:
    """The first four bytes, as a big-endian number, of the MD5 of messages of one block: its 16 words, arrays or numbers."""
    size = next(len(x) for x in words if isinstance(x, np.ndarray))
    a, b, c, d = (np.full(size, x, np.uint32) for x in _BEGIN)
    f, t = np.empty(size, np.uint32), np.empty(size, np.uint32)
    for i in range(64):
        if i < 16:  # d ^ (b & (c ^ d))
            g = i
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif i < 32:  # c ^ (d & (b ^ c))
            g = (5 * i + 1) % 16
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif i < 48:
            g = (3 * i + 5) % 16
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:  # c ^ (b | ~d)
            g = 7 * i % 16
            np.bitwise_not(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(f, a, out=f)
        w = words[g]
        if isinstance(w, np.ndarray):
            np.add(f, w, out=f)
            w = 0
        np.add(f, np.uint32((w + _SINES[i]) & 0xFFFFFFFF), out=f)
        np.left_shift(f, np.uint32(_TURNS[i]), out=t)
        np.right_shift(f, np.uint32(32 - _TURNS[i]), out=f)
        np.bitwise_or(f, t, out=f)
        np.add(f, b, out=f)
        a, d, c, b, f = d, c, b, f, a
    return (a + np.uint32(_BEGIN[0])).byteswap()


def _digits(n: np.ndarray, length: int) -> np.ndarray:
    """Numbers of ``length`` digits -> a row of bytes for each digit."""
    out = np.empty((length, len(n)), np.uint8)
    for k in range(length - 1, -1, -1):
        n, out[k] = n // 10, n % 10 + 48
    return out


def _hashed(n: np.ndarray, tails: list[bytes]) -> np.ndarray:
    """The first four bytes of md5(number and tail), a row a tail, for many numbers at once."""
    out = np.empty((len(tails), len(n)), np.uint32)
    lengths = np.zeros(len(n), np.int64)  # of numbers below zero: 0
    lengths[n >= 0] = 1
    for k in range(1, 19):
        lengths += n >= 10**k
    for length in np.unique(lengths).tolist():
        at = np.flatnonzero(lengths == length)
        if not length:
            for i, tail in enumerate(tails):
                out[i, at] = [int.from_bytes(hashlib.md5(b"%d%s" % (x, tail)).digest()[:4]) for x in n[at].tolist()]
            continue
        for begin in range(0, len(at), HASHED):
            some = at[begin : begin + HASHED]
            digits = _digits(n[some], length)
            for i, tail in enumerate(tails):
                rest = (tail + b"\x80").ljust(56 - length, b"\0") + (8 * (length + len(tail))).to_bytes(8, "little")
                words: list = []
                for k in range(0, 64, 4):
                    fixed = sum(rest[j - length] << 8 * (j - k) for j in range(max(k, length), k + 4))
                    moving = [digits[j].astype(np.uint32) << np.uint32(8 * (j - k)) for j in range(k, min(k + 4, length))]
                    words.append(sum(moving, np.uint32(fixed)) if moving else fixed)
                out[i, some] = _first_word(words)
    return out


def _ends(scale: int, kind: int, seed: int):
    """mapInArrow: edge numbers -> (src, dst), each bit hashed once (as columns, a filter on the ends hashes all again)."""
    (a, b, c, _), _ = QUADRANTS[kind]
    tails = [f"-{level}-{seed}".encode() for level in range(scale)]

    def run(batches):
        for part in batches:
            p = _hashed(part.column(0).to_numpy(zero_copy_only=False).astype(np.int64), tails) % np.uint32(100)
            src, dst = np.zeros(p.shape[1], np.int64), np.zeros(p.shape[1], np.int64)
            for level, x in enumerate(p):
                bit = 1 << (scale - 1 - level)
                src += (x >= a + b) * bit
                dst += (((x >= a) & (x < a + b)) | (x >= a + b + c)) * bit
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return run


def grid(spark: SparkSession, width: int, height: int) -> DataFrame:
    """A lattice, which like a road network has low degrees and a long diameter."""
    from ..functions.weights import uniform

    n = spark.range(width * height).select(F.col("id").alias("src"))
    right = n.where(F.pmod("src", F.lit(width)) < width - 1).select("src", (F.col("src") + 1).alias("dst"))
    down = n.where(F.col("src") < width * (height - 1)).select("src", (F.col("src") + width).alias("dst"))
    return right.union(down).withColumn("w", uniform())


def path(spark: SparkSession, n: int, w: int = 1) -> DataFrame:
    return spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(w).cast("long").alias("w"))


def star(spark: SparkSession, leaves: int, w: int = 1) -> DataFrame:
    return spark.range(1, leaves + 1).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), F.lit(w).cast("long").alias("w"))


def complete(spark: SparkSession, n: int) -> DataFrame:
    from ..functions.weights import uniform

    a = spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("dst"))
    return a.where("src < dst").withColumn("w", uniform())


def _edge(n: int, scale: int, kind: int, seed: int) -> tuple[int, int, int]:
    import hashlib

    (a, b, c, _), zero = QUADRANTS[kind]
    src = dst = 0
    for level in range(scale):
        p = int(hashlib.md5(f"{n}-{level}-{seed}".encode()).hexdigest()[:8], 16) % 100
        src, dst = src * 2 + (p >= a + b), dst * 2 + (a <= p < a + b or p >= a + b + c)
    w = int(hashlib.md5(f"{min(src, dst)}-{max(src, dst)}".encode()).hexdigest()[:8], 16) % 256
    return src, dst, w + (0 if zero else 1)


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _RmatReader(DataSourceReader):
    def __init__(self, options):
        self.scale, self.kind = int(options.get("scale", 8)), int(options.get("kind", 1))
        self.seed, self.slices = int(options.get("seed", 7)), int(options.get("partitions", 4))
        self.total = int(options.get("edgefactor", options.get("edgeFactor", 16))) << self.scale

    def partitions(self):
        return [_Range(self.total * k // self.slices, self.total * (k + 1) // self.slices) for k in range(self.slices)]

    def read(self, partition):
        for n in range(partition.start, partition.end):
            yield _edge(n, self.scale, self.kind, self.seed)


class RmatSource(DataSource):
    """``spark.read.format("rmat").option("scale", 10).load()``: the edges of ``rmat``, as a data source."""

    @classmethod
    def name(cls):
        return "rmat"

    def schema(self):
        return "src long, dst long, w long"

    def reader(self, schema):
        return _RmatReader(self.options)


@udtf(returnType="src long, dst long, w long")
class RmatEdges:
    """SQL table function: ``SELECT * FROM rmat_edges(8, 1)``."""

    def eval(self, scale: int, kind: int):
        for n in range(16 << scale):
            yield _edge(n, scale, kind, 7)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RmatSource)
    spark.udtf.register("rmat_edges", RmatEdges)
