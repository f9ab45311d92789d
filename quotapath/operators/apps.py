"""What shortest paths are for: betweenness over many sources, nearest vertices, radius and target queries."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans.stages import Stages
from . import baselines, quota


def betweenness(graph: WeightedGraph, sources: list[int] | None = None, block: int = 64) -> DataFrame:
    """``(id, score)``: share of shortest paths through each vertex, summed over sources (default: all).

    Published dependency accumulation: path counts go down the tight edges in the order of
    distance waves, dependencies come back.  Weights must be positive.  Sources are taken ``block`` at a
    time: neither the driver nor a table holds more of them at once.
    """
    stages = Stages(graph.spark, "scores")
    drawn = iter(sources) if sources is not None else (r["id"] for r in graph.vertices.toLocalIterator())
    total = None
    while some := list(itertools.islice(drawn, block)):
        one = _dependencies(graph, some)
        total, _ = stages.write(one if total is None else total.union(one).groupBy("id").agg(F.sum("score").alias("score")), "scores", keep=2)
    return total if total is not None else graph.vertices.select("id", F.lit(0.0).alias("score")).limit(0)


def _dependencies(graph: WeightedGraph, sources: list[int]) -> DataFrame:
    stages = Stages(graph.spark, "betweenness")
    if graph.edges.where("w <= 0").take(1):
        raise ValueError("path counts need positive weights")
    dist = baselines.chaotic(graph, sources).dist  # a table already; no quota, whose supersteps would follow the edges
    u, v = dist.withColumnsRenamed({"id": "src", "dist": "du"}), dist.withColumnsRenamed({"id": "dst", "dist": "dv"})
    tight, _ = stages.write(graph.edges.join(u, "src").join(v, ["source", "dst"]).where("dv = du + w").select("source", "src", "dst"), "tight")
    # Waves: a vertex is ready once all its tight parents are counted.
    into = tight.groupBy("source", F.col("dst").alias("id")).agg(F.count("*").alias("need"))
    level, seen = stages.write(dist.where("id = source").select("source", "id", F.lit(1.0).alias("paths"), F.lit(0).alias("level")), "level", {"n": F.count("*")})
    counted, waiting, k = level, stages.write(into.withColumn("paths", F.lit(0.0)), "waiting")[0], 0
    while seen["n"]:
        k += 1
        sent = tight.join(level.withColumnRenamed("id", "src"), ["source", "src"]).groupBy("source", F.col("dst").alias("id")).agg(F.count("*").alias("got"), F.sum("paths").alias("more"))
        waiting, _ = stages.write(waiting.join(sent, ["source", "id"], "left").select("source", "id", (F.col("need") - F.coalesce("got", F.lit(0))).alias("need"), (F.col("paths") + F.coalesce("more", F.lit(0.0))).alias("paths")), "waiting", keep=3)
        level, seen = stages.write(waiting.where("need = 0").select("source", "id", "paths", F.lit(k).alias("level")), "level", {"n": F.count("*")})
        waiting = waiting.where("need > 0")
        counted, _ = stages.write(counted.union(level), "counted", keep=3)
    depend, _ = stages.write(counted.select("source", "id", "paths", "level", F.lit(0.0).alias("dep")), "depend")
    for step in range(k, 0, -1):
        low = depend.where(F.col("level") == step).select("source", F.col("id").alias("dst"), F.col("paths").alias("pv"), F.col("dep").alias("dv"))
        up = tight.join(low, ["source", "dst"]).join(counted.select("source", F.col("id").alias("src"), F.col("paths").alias("pu")), ["source", "src"])
        add = up.groupBy("source", F.col("src").alias("id")).agg(F.sum(F.col("pu") / F.col("pv") * (1 + F.col("dv"))).alias("more"))
        depend, _ = stages.write(depend.join(add, ["source", "id"], "left").select("source", "id", "paths", "level", (F.col("dep") + F.coalesce("more", F.lit(0.0))).alias("dep")), "depend", keep=3)
    return depend.where("id <> source").groupBy("id").agg(F.sum("dep").alias("score"))


def k_nearest(dist: DataFrame, k: int) -> DataFrame:
    """The ``k`` nearest vertices of each source, ties by id."""
    w = Window.partitionBy("source").orderBy("dist", "id")
    return dist.where("id <> source").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def within_radius(graph: WeightedGraph, source: int, radius: int, **options) -> DataFrame:
    """Vertices at distance ``radius`` or less; the run stops once all active ones are farther."""
    return quota.sssp(graph, source, max_dist=radius, **options).dist


def distance_to(graph: WeightedGraph, source: int, target: int, **options) -> DataFrame:
    """Distance of one target; the run stops once nothing active is nearer."""
    return quota.sssp(graph, source, target=target, **options).dist.where(F.col("id") == target)


def eccentricity(graph: WeightedGraph, source: int) -> DataFrame:
    return baselines.chaotic(graph, source).dist.groupBy("source").agg(F.max("dist").alias("eccentricity"), F.count("*").alias("reached"))
