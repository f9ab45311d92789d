"""Shortest-path trees: parents and hops with ties broken the same way everywhere."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import InvalidGraph, WeightedGraph
from ..plans.stages import Stages

#: Hops share a BIGINT with the distance: up to 2^20 of them, distances below 2^43.
HOPS, LONGEST = 1 << 20, 1 << 43


def whole_weights(graph: WeightedGraph) -> bool:
    """Whether the weights' type has no fractions."""
    return graph.edges.schema["w"].dataType.simpleString() in ("bigint", "int", "smallint", "tinyint")


def packed(graph: WeightedGraph) -> WeightedGraph:
    """Weights w * 2^20 + 1: a shortest path there is a shortest one of fewest hops."""
    if not whole_weights(graph):
        raise InvalidGraph("fractional weights do not fit a key")
    out = graph.with_edges(graph.edges.withColumn("w", F.col("w").cast("long") * HOPS + 1))
    out.edge_count = graph.edge_count
    return out


def build(graph: WeightedGraph, source: int, method=None, **options) -> DataFrame:
    """``(id, dist, hops, parent)`` of reached vertices; the parent is the least id among the tight
    neighbours one hop closer, so edges of weight 0 make no cycles.  The source has no parent.

    Whole weights share a BIGINT with the hops; distances of 2^43 or more, or 2^20 supersteps, raise.  Of
    fractional weights the tree comes from the distances.
    """
    from . import baselines

    solve = method or baselines.chaotic
    if not whole_weights(graph):
        return from_dist(graph, Stages(graph.spark, "tree").write(solve(graph, source, **options).dist, "dist")[0], source)
    if (graph.edges.agg(F.max("w")).first()[0] or 0) >= LONGEST:
        raise OverflowError("a weight is 2^43 or more")
    solved = solve(packed(graph), source, **options)
    keys, seen = Stages(graph.spark, "tree").write(solved.dist.select("id", F.col("dist").alias("key")), "keys", {"least": F.min("key"), "most": F.max("key")})
    if seen["least"] is not None and (seen["least"] < 0 or seen["most"] >= LONGEST * HOPS or solved.metrics.syncs >= HOPS):
        raise OverflowError("a distance is 2^43 or more, or a path has 2^20 hops")
    return from_keys(graph, keys, source)


def from_keys(graph: WeightedGraph, found: DataFrame, source: int) -> DataFrame:
    keys = packed(graph)
    u = found.select(F.col("id").alias("_u"), F.col("key").alias("_ku"))
    into = keys.edges.select(F.col("src").alias("_s"), F.col("dst").alias("_d"), F.col("w").alias("_w")).join(u, F.col("_s") == F.col("_u"))
    tight = into.join(found, (F.col("_d") == F.col("id")) & (F.col("key") == F.col("_ku") + F.col("_w")))
    parent = tight.groupBy("id").agg(F.min("_s").alias("parent"))
    rows = found.join(parent, "id", "left").select("id", F.floor(F.col("key") / HOPS).cast("long").alias("dist"), F.pmod("key", F.lit(HOPS)).cast("int").alias("hops"), "parent")
    return Stages(graph.spark, "tree").write(rows.withColumn("parent", F.when(F.col("id") == source, F.lit(None)).otherwise(F.col("parent"))), "tree")[0]


def from_dist(graph: WeightedGraph, dist: DataFrame, source: int, max_hops: int | None = None) -> DataFrame:
    """The same tree from known distances: breadth first over tight edges, until a wave is empty.

    With ``max_hops``, a tree that has so many hops or more raises.
    """
    stages = Stages(graph.spark, "tight")
    d = dist.select("id", "dist")
    e = graph.edges.select("src", "dst", "w").join(d.withColumnsRenamed({"id": "src", "dist": "du"}), "src").join(d.withColumnsRenamed({"id": "dst", "dist": "dv"}), "dst")
    tight, _ = stages.write(e.where("dv = du + w").select("src", "dst"), "tight")
    found, _ = stages.write(d.where(F.col("id") == source).select("id", F.lit(0).alias("hops"), F.lit(None).cast("long").alias("parent")), "found")
    for hop in itertools.count(1):
        last = found.where(F.col("hops") == hop - 1).select(F.col("id").alias("src"))
        new = tight.join(last, "src").groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("parent")).join(found.select("id"), "id", "left_anti")
        new, seen = stages.write(new.select("id", F.lit(hop).alias("hops"), "parent"), "new", {"n": F.count("*")})
        if not seen["n"]:
            break
        if max_hops is not None and hop >= max_hops:
            raise RuntimeError(f"the tree has {max_hops} hops or more")
        found, _ = stages.write(found.union(new), "found", keep=2)
    return found.join(d, "id").select("id", "dist", "hops", "parent")


def paths(tree: DataFrame) -> DataFrame:
    """``(id, path)``: the vertices from the source to each vertex, by pointer doubling (log depth joins)."""
    stages = Stages(tree.sparkSession, "paths")
    # part: the last vertices of the path, oldest first; up: the vertex before them (null: complete).
    now, seen = stages.write(tree.select("id", F.array("id").alias("part"), F.col("parent").alias("up")), "paths", {"open": F.count("up")})
    while seen["open"]:
        above = now.select(F.col("id").alias("up"), F.col("part").alias("_part"), F.col("up").alias("_up"))
        step = now.join(above, "up", "left").select("id", F.when(F.col("_part").isNull(), F.col("part")).otherwise(F.concat("_part", "part")).alias("part"), F.col("_up").alias("up"))
        now, seen = stages.write(step, "paths", {"open": F.count("up")}, keep=2)
    return now.select("id", F.col("part").alias("path"))


def heaviest_edge(graph: WeightedGraph, tree: DataFrame) -> DataFrame:
    """``(id, he)``: the least heaviest edge over all shortest paths of fewest hops; null at the source.

    Waves by hops over tight edges: the value of a vertex is the minimum over its tight parents
    of the larger of their value and the edge.
    """
    stages = Stages(tree.sparkSession, "heaviest")
    kind = "long" if whole_weights(graph) else "double"
    t = tree.select("id", "dist", "hops")
    e = graph.edges.join(t.withColumnsRenamed({"id": "src", "dist": "du", "hops": "hu"}), "src").join(t.withColumnsRenamed({"id": "dst", "dist": "dv", "hops": "hv"}), "dst")
    tight, _ = stages.write(e.where("dv = du + w and hv = hu + 1").select("src", "dst", "w", "hv"), "tight")
    depth = t.agg(F.max("hops")).first()[0] or 0
    level, _ = stages.write(t.where("hops = 0").select("id", F.lit(None).cast(kind).alias("he")), "he")
    out = [level]
    for h in range(1, depth + 1):
        into = tight.where(F.col("hv") == h).join(level.withColumnRenamed("id", "src"), "src")
        level, _ = stages.write(into.groupBy(F.col("dst").alias("id")).agg(F.min(F.greatest("he", F.col("w").cast(kind))).alias("he")), "he")
        out.append(level)
        if len(out) > 16:
            merged = out[0]
            for x in out[1:]:
                merged = merged.union(x)
            out = [stages.write(merged, "levels")[0]]
    merged = out[0]
    for x in out[1:]:
        merged = merged.union(x)
    return merged


def path_to(tree: DataFrame, target: int) -> DataFrame:
    """``(step, id, dist)`` along the path to ``target``."""
    one = paths(tree).where(F.col("id") == target).select(F.posexplode("path").alias("step", "id"))
    return one.join(tree.select("id", "dist"), "id").select("step", "id", "dist")
