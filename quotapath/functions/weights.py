"""Weights as column expressions; the pseudo-random ones are the same in every SQL engine."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def edge_hash(a: str = "src", b: str = "dst") -> Column:
    """An integer below 2^32 of the undirected edge, from md5 so that other engines agree."""
    text = F.concat_ws("-", F.least(a, b).cast("string"), F.greatest(a, b).cast("string"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def uniform(a: str = "src", b: str = "dst", high: int = 256, zero: bool = False) -> Column:
    """Uniform in [1, high], or [0, high) with ``zero``."""
    return F.pmod(edge_hash(a, b), F.lit(high)) + F.lit(0 if zero else 1)


def log_uniform(a: str = "src", b: str = "dst", bits: int = 8) -> Column:
    """2^k of a uniform k below ``bits``, plus a uniform part below 2^k: each octave is as likely."""
    h = edge_hash(a, b)
    k = F.pmod(h, F.lit(bits))
    return (F.expr("1L") * F.pow(F.lit(2), k)).cast("long") + F.pmod(F.floor(h / bits).cast("long"), F.pow(F.lit(2), k).cast("long"))


def from_strength(strength: str, scale: int = 1_000_000_000) -> Column:
    """100 / strength to the nearest integer, 1 at least; ``strength`` is an integer in units of 1 / ``scale``."""
    return F.greatest(F.expr(f"(100L * {scale} + {strength} div 2) div {strength}"), F.lit(1).cast("long"))


def cosine(a: str, b: str) -> Column:
    """Cosine of two equally long arrays of numbers."""
    dot = F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    norm = lambda c: F.sqrt(F.aggregate(F.transform(c, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x))
    return dot / (norm(a) * norm(b))
