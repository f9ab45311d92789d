"""Connected components of a link table by alternating large and small stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage_table


def _both(e: DataFrame) -> DataFrame:
    return e.select("u", "v").union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _large(e: DataFrame) -> DataFrame:
    """Link every larger neighbour of u to the least id around u."""
    n = _both(e)
    low = n.groupBy("u").agg(F.min("v").alias("m"))
    hit = n.join(low.select("u", F.least("u", "m").alias("m")), "u").where("v > u")
    return hit.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small(e: DataFrame) -> DataFrame:
    """Link u and its smaller neighbours to the least of them."""
    n = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = n.groupBy("u").agg(F.min("v").alias("m"))
    hit = n.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return hit.union(low.select("u", F.col("m").alias("v"))).distinct()


def connected_components(links: DataFrame, max_rounds: int = 64) -> DataFrame:
    """``links(u, v)`` -> ``(node, component)``: the least node reachable, for every linked node.

    Hubs are harmless: minima are taken with map-side aggregation, and the joins that follow
    are plain equi-joins which adaptive execution can split.  Every round is written to the
    shared folder.  An empty link table gives an empty result; self links are ignored.
    """
    e = stage_table(links.select("u", "v").where("u <> v").distinct(), "links")
    mark = None
    for _ in range(max_rounds):
        e = stage_table(_small(_large(e)), "stars")
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark or not now[0]:
            break
        mark = now
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    stars = e.groupBy("u").agg(F.min("v").alias("v"))
    roots = e.select(F.col("v").alias("u"), "v").distinct()
    return stars.union(roots).select(F.col("u").alias("node"), F.col("v").alias("component"))
