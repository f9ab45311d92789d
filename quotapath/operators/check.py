"""Certificates that need no other solver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import WeightedGraph


def certificate(graph: WeightedGraph, dist: DataFrame) -> DataFrame:
    """``(source, violated, unexplained)``, see ``counted``: both are 0 if the distances are final."""
    return counted(graph, dist).select("source", "violated", "unexplained")


def counted(graph: WeightedGraph, dist: DataFrame) -> DataFrame:
    """One row for each source: edges that could still lower a distance, and reached vertices that no edge
    explains; also, vertices reached and tight edges.  Distances are final if and only if the first two are 0 and each
    source is at 0."""
    d = dist.select("source", F.col("id").alias("src"), F.col("dist").alias("du"))
    t = dist.select("source", F.col("id").alias("dst"), F.col("dist").alias("dv"))
    e = d.join(graph.edges, "src").join(t, ["source", "dst"], "left")
    per = e.groupBy("source", "dst").agg(F.sum((F.col("dv").isNull() | (F.col("dv") > F.col("du") + F.col("w"))).cast("long")).alias("bad"), F.sum((F.col("dv") == F.col("du") + F.col("w")).cast("long")).alias("tight"))
    all_ = t.withColumnRenamed("dst", "id").join(per.withColumnRenamed("dst", "id"), ["source", "id"], "full")
    odd = F.when(F.col("id") == F.col("source"), F.coalesce(F.col("dv") != 0, F.lit(True))).otherwise(F.col("dv").isNotNull() & (F.coalesce("tight", F.lit(0)) == 0))
    return all_.groupBy("source").agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("violated"), F.sum(odd.cast("long")).alias("unexplained"), F.count("dv").alias("vertices"), F.coalesce(F.sum("tight"), F.lit(0)).alias("tight"))
