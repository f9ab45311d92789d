"""Repair: relax edges that a run has not seen, and what follows from it."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.stages import Stages
from ..plans.superstep import SsspResult


def pulled(rest: DataFrame, dist: DataFrame) -> DataFrame:
    """Edges of ``rest`` that might lower their target: its distance is above the edge's weight, or unknown.

    Only the target's side is needed for the test, so the edges that fail never move to their source.
    """
    at = dist.select(F.col("id").alias("_t"), F.col("dist").alias("_dt"))
    return rest.join(at, F.col("dst") == F.col("_t"), "left").where("_dt is null or _dt > w").select("src", "dst", "w")


def run(graph: WeightedGraph, rest: DataFrame, dist: DataFrame, source: int, pull_test: bool = True, layout=None, rest_edges: int | None = None) -> SsspResult:
    """Distances that are right but for the edges ``rest`` -> distances of ``graph``: one wave over
    ``rest``, then chaotic relaxation from whatever it lowered.

    With a ``layout`` of the graph each part empties its own list, in any order, before the parts exchange
    what they buffered; without, an exchange follows each wave.  ``rest_edges``: how many ``rest`` has, if known.
    """
    from . import quota

    began = time.time()
    stages = Stages(graph.spark, "repair")
    base = stages.write(dist.select("id", "dist"), "base")[0]
    total = rest_edges if rest_edges is not None else rest.count()
    edges, seen = stages.write(pulled(rest, base), "pulled", {"n": F.count("*")}) if pull_test else (rest, {"n": total})
    quiet = base.select("id", "dist", F.lit(False).alias("stay"), F.lit(False).alias("due"))
    state = superstep.apply(quiet, superstep.candidates(base, edges))
    if layout is None:
        out = superstep.run(graph, source, superstep.Chaotic(), state=state, stages=stages)
    else:
        out = quota.sssp(graph, source, quota=None, queue="unordered", layout=layout, state=state)
    out.metrics.relaxations += seen["n"]
    out.metrics.skipped += total - seen["n"]
    out.metrics.syncs += 1
    out.metrics.seconds = time.time() - began
    return out


def insert_edges(graph: WeightedGraph, new_edges: DataFrame, dist: DataFrame, source: int) -> tuple[WeightedGraph, SsspResult]:
    """New edges, or lower weights of old ones, as a repair: the new graph and its distances."""
    both = WeightedGraph.from_edges(graph.undirected.select("src", "dst", "w").union(new_edges.select("src", "dst", "w")), graph.directed, vertices=graph.extra_vertices, name=graph.name, validate=False)
    both = both.stored(Stages(graph.spark, "grown"))
    added = WeightedGraph.from_edges(new_edges, graph.directed, validate=False).edges
    return both, run(both, added, dist, source)


def remove_edges(graph: WeightedGraph, gone: DataFrame, dist: DataFrame, source: int) -> tuple[WeightedGraph, SsspResult]:
    """Edges that go, or whose weight grew: forget every vertex whose tree path used one, then relax
    from the rest.  ``gone(src, dst)``; higher weights are a removal and an insertion."""
    from . import tree

    t = tree.from_dist(graph, dist, source)
    pair = gone.select(F.least("src", "dst").alias("_a"), F.greatest("src", "dst").alias("_b")).distinct()
    left = graph.edges.withColumn("_a", F.least("src", "dst")).withColumn("_b", F.greatest("src", "dst")).join(pair, ["_a", "_b"], "left_anti").select("src", "dst", "w")
    less = graph.with_edges(left).stored(Stages(graph.spark, "less"))
    cut = t.where("parent is not null").withColumn("_a", F.least("id", "parent")).withColumn("_b", F.greatest("id", "parent")).join(pair, ["_a", "_b"], "left_semi").select("id")
    way = tree.paths(t).select("id", F.explode("path").alias("on"))
    lost = way.join(cut.withColumnRenamed("id", "on"), "on", "left_semi").select("id").distinct()
    kept = t.select("id", "dist").join(lost, "id", "left_anti")
    # The border is relaxed again; what is inside cannot change.
    state = kept.select("id", "dist", F.lit(True).alias("active"), F.lit(False).alias("due"))
    border = less.edges.join(lost.withColumnRenamed("id", "dst"), "dst", "left_semi").select(F.col("src").alias("id")).distinct()
    state = state.join(border.withColumn("_b", F.lit(True)), "id", "left").select("id", "dist", F.coalesce("_b", F.lit(False)).alias("active"), "due")
    return less, superstep.run(less, source, superstep.Chaotic(), state=state)
