"""The classic schedules: sequential and parallel Dijkstra, Bellman-Ford, chaotic relaxation, distance buckets."""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.superstep import RunMetrics, SsspResult
from ..plans.stages import Stages


def chaotic(graph: WeightedGraph, source: int | list[int], **options) -> SsspResult:
    """All active vertices of all sources at once: as many supersteps as the longest shortest path has edges, or few
    more, whatever the graph's size."""
    return superstep.run(graph, source, superstep.Chaotic(), **options)


def dijkstra_waves(graph: WeightedGraph, source: int, **options) -> SsspResult:
    """All active vertices of the least distance at once; syncs are the distinct distances."""
    return superstep.run(graph, source, superstep.MinimumFirst(), **options)


def bellman_ford(graph: WeightedGraph, source: int, rounds: int | None = None, early_stop: bool = False, **options) -> SsspResult:
    """Every reached vertex in each of ``rounds`` (default: as many as vertices) rounds."""
    if rounds is None:
        rounds = graph.vertices.count()
    out = superstep.run(graph, source, superstep.AllReached(rounds, early_stop), **options)
    # A relaxation of an unreached vertex lowers nothing but is work all the same.
    out.metrics.relaxations = out.metrics.syncs * graph.edges.count()
    return out


def delta_stepping(graph: WeightedGraph, source: int, delta: int | None, heavy_split: bool = True, schedule: list[tuple[int, int]] | None = None, **options) -> SsspResult:
    """Buckets of width ``delta`` (None: one bucket, which is chaotic relaxation; 1: parallel Dijkstra).

    ``schedule``: (from distance, delta) steps, for narrow buckets near the source and wide ones far away.
    """
    if delta is not None and delta <= 0:
        raise ValueError("delta is positive")
    return superstep.run(graph, source, superstep.Buckets(delta, heavy_split, schedule), **options)


def dijkstra_local(graph: WeightedGraph, source: int) -> SsspResult:
    """Sequential Dijkstra in one task: a reference for graphs that one task can hold, no more."""
    superstep.initial_state(graph, source)
    kind = graph.edges.schema["w"].dataType.simpleString()

    def solve(t: pa.Table) -> pa.Table:
        src, dst, w = (t.column(c).to_numpy() for c in ("src", "dst", "w"))
        order = np.argsort(src, kind="stable")
        ids, first = np.unique(src[order], return_index=True)
        bounds = dict(zip(ids.tolist(), zip(first.tolist(), np.append(first[1:], len(src)).tolist(), strict=True), strict=True))
        dst, w = dst[order].tolist(), w[order].tolist()
        dist, done, heap, used = {source: 0}, set(), [(0, source)], 0
        while heap:
            d, u = heapq.heappop(heap)
            if u in done:
                continue
            done.add(u)
            a, b = bounds.get(u, (0, 0))
            used += b - a
            for k in range(a, b):
                v, c = dst[k], d + w[k]
                if v not in dist or c < dist[v]:
                    dist[v] = c
                    heapq.heappush(heap, (c, v))
        value = pa.int64() if kind == "bigint" else pa.float64()
        return pa.table({"id": pa.array(list(dist), pa.int64()), "dist": pa.array(list(dist.values()), value), "used": pa.array([used] * len(dist), pa.int64())})

    # An edge to nowhere keeps the group even if the graph has no edge.
    stages = Stages(graph.spark, "dijkstra")
    rows = graph.edges.select("src", "dst", "w").groupBy(F.lit(0).alias("_all")).applyInArrow(solve, f"id long, dist {kind}, used long")
    got, seen = stages.write(rows, "dist", {"used": F.max("used")})
    dist = got.select(F.lit(source).cast("long").alias("source"), "id", "dist")
    if seen["used"] is None:
        dist = graph.spark.range(1).select(F.lit(source).cast("long").alias("source"), F.lit(source).cast("long").alias("id"), F.lit(0).cast(kind).alias("dist"))
    return SsspResult(dist, RunMetrics(seen["used"] or 0, 1), graph)
