"""Pruning: edges that no shortest path from any vertex uses, found from one shortest-path tree.

For an edge (u, v) and a common ancestor x of its ends, the way u - x - v has the length
d(u) + d(v) - 2 d(x).  If that is below w(u, v), the edge is on no shortest path at all.
The lowest common ancestor gives the sharpest test; any other one is safe.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.stages import Stages
from . import tree as trees


@dataclass
class PruneResult:
    graph: WeightedGraph
    #: (u, v, w) with u < v, of all rounds.
    useless: DataFrame
    stats: dict


def _ends(graph: WeightedGraph, t: DataFrame, *columns: str) -> DataFrame:
    """Undirected edges with what the tree says of both ends; ends that it does not reach drop out."""
    u = t.select(F.col("id").alias("src"), *(F.col(c).alias(f"{c}_u") for c in columns))
    v = t.select(F.col("id").alias("dst"), *(F.col(c).alias(f"{c}_v") for c in columns))
    return graph.undirected.select("src", "dst", "w").join(u, "src").join(v, "dst")


def _below(graph: WeightedGraph, way: str) -> str:
    """Whether a way round is shorter than the edge.  Fractional sums have rounding errors: what is within a
    billionth part of the distances counts as equal, so no edge that is needed goes."""
    return f"{way} < w" if trees.whole_weights(graph) else f"{way} + 1e-9 * (dist_u + dist_v) < w"


def root_test(graph: WeightedGraph, t: DataFrame) -> DataFrame:
    """Useless by the source alone: d(u) + d(v) < w."""
    return _ends(graph, t, "dist").where(_below(graph, "dist_u + dist_v")).select("src", "dst", "w")


def by_paths(graph: WeightedGraph, t: DataFrame) -> DataFrame:
    """Lowest common ancestor from the two paths' common beginning: for shallow trees."""
    way = t.select("id", "dist").join(trees.paths(t), "id")
    e = _ends(graph, way, "dist", "path")
    same = F.size(F.filter(F.arrays_zip(F.col("path_u").alias("a"), F.col("path_v").alias("b")), lambda z: z["a"] == z["b"]))
    e = e.withColumn("lca", F.element_at("path_u", same))
    at = t.select(F.col("id").alias("lca"), F.col("dist").alias("dx"))
    return e.join(at, "lca").where(_below(graph, "dist_u + dist_v - 2 * dx")).select("src", "dst", "w")


def by_descent(graph: WeightedGraph, t: DataFrame, levels: int | None = None) -> tuple[DataFrame, int]:
    """Subtree roots go down level by level; edges are tested inside their subtree and retired when
    their ends part.  Marked edges are not tested again."""
    stages = Stages(graph.spark, "descent")
    way = stages.write(t.select("id", "dist").join(trees.paths(t), "id"), "ways")[0]
    left, seen = stages.write(_ends(graph, way, "dist", "path"), "left", {"n": F.count("*")})
    at = t.select(F.col("id").alias("root"), F.col("dist").alias("dx"))
    marked, level = None, 0
    while seen["n"] and (levels is None or level < levels):
        level += 1
        both = left.withColumn("root", F.try_element_at("path_u", F.lit(level))).where(F.col("root").isNotNull() & (F.col("root") == F.try_element_at("path_v", F.lit(level))))
        tested = stages.write(both.join(at, "root").withColumn("useless", F.expr(_below(graph, "dist_u + dist_v - 2 * dx"))).drop("root", "dx"), "tested")[0]
        found = tested.where("useless").select("src", "dst", "w")
        marked = found if marked is None else marked.union(found)
        left, seen = stages.write(tested.where("not useless").drop("useless"), "left", {"n": F.count("*")}, keep=2)
    none = graph.edges.select("src", "dst", "w").limit(0)
    return (marked if marked is not None else none), level


def by_lifting(graph: WeightedGraph, t: DataFrame) -> DataFrame:
    """Lowest common ancestors with binary lifting: log depth joins, no array grows with the depth."""
    stages = Stages(graph.spark, "lifting")
    depth = t.agg(F.max("hops")).first()[0] or 0
    bits = max(1, int(depth).bit_length())
    jump, _ = stages.write(t.select("id", F.coalesce("parent", "id").alias("up")), "jump")
    jumps = [jump]
    for _ in range(bits - 1):
        j = jumps[-1]
        nxt = j.select("id", F.col("up").alias("_m")).join(j.select(F.col("id").alias("_m"), F.col("up").alias("_up")), "_m").select("id", F.col("_up").alias("up"))
        jumps.append(stages.write(nxt, "jump")[0])
    e = _ends(graph, t, "dist", "hops").withColumn("a", F.when(F.col("hops_u") >= F.col("hops_v"), F.col("src")).otherwise(F.col("dst"))).withColumn("b", F.when(F.col("hops_u") >= F.col("hops_v"), F.col("dst")).otherwise(F.col("src")))
    e = e.withColumn("gap", F.abs(F.col("hops_u") - F.col("hops_v")))
    for k in range(bits - 1, -1, -1):  # the deeper end climbs to the other's level
        j = jumps[k].withColumnsRenamed({"id": "a", "up": "_ja"})
        e = e.join(j, "a").withColumn("a", F.when(F.shiftright("gap", k).bitwiseAND(1) == 1, F.col("_ja")).otherwise(F.col("a"))).drop("_ja")
    e, _ = stages.write(e, "level")
    for k in range(bits - 1, -1, -1):  # both climb while they stay apart
        ja, jb = jumps[k].withColumnsRenamed({"id": "a", "up": "_ja"}), jumps[k].withColumnsRenamed({"id": "b", "up": "_jb"})
        e = e.join(ja, "a").join(jb, "b")
        apart = (F.col("a") != F.col("b")) & (F.col("_ja") != F.col("_jb"))
        e = e.select("src", "dst", "w", "dist_u", "dist_v", F.when(apart, F.col("_ja")).otherwise(F.col("a")).alias("a"), F.when(apart, F.col("_jb")).otherwise(F.col("b")).alias("b"))
        e, _ = stages.write(e, "climb", keep=2)
    up = jumps[0].withColumnsRenamed({"id": "a", "up": "_ja"})
    e = e.join(up, "a").withColumn("lca", F.when(F.col("a") == F.col("b"), F.col("a")).otherwise(F.col("_ja")))
    at = t.select(F.col("id").alias("lca"), F.col("dist").alias("dx"))
    return e.join(at, "lca").where(_below(graph, "dist_u + dist_v - 2 * dx")).select("src", "dst", "w")


def _all_sources(graph: WeightedGraph, seed: int):
    """All vertices in the order of ``sample_sources``, drawn in growing lots."""
    n, given = 64, 0
    while True:
        drawn = graph.sample_sources(n, seed)
        yield from drawn[given:]
        if len(drawn) < n:
            return
        n, given = 4 * n, n


def _small(graph: WeightedGraph, total: int) -> bool:
    """Whether a task can hold the graph: few edges, and no path whose key could overflow."""
    if graph.edges.schema["w"].dataType.simpleString() not in superstep.WHOLE or 2 * total > superstep.ONE_TASK_EDGES:
        return False
    n = graph.vertices.count()
    heaviest = graph.edges.agg(F.max("w")).first()[0] or 0
    return n < trees.HOPS and heaviest * n < trees.LONGEST


#: Sources that are tried at once, at most: of the last lot, what comes after the end is in vain.
LOT = 512


def _in_lots(graph: WeightedGraph, total: int, quiet: int, seed: int, stages: Stages) -> PruneResult:
    """Rounds from random sources until ``quiet`` ones in a row find nothing, for a graph that each task can hold.

    An edge that is on no shortest path is in no tree, so what a source finds does not depend on the rounds
    before it: many sources are tried at once, each edge counts for the first round that found it, and rounds
    after the quiet ones do not count.
    """
    spark, tasks = graph.spark, graph.spark.sparkContext.defaultParallelism
    kind = graph.edges.schema["w"].dataType
    left = graph.edges.select("src", "dst", F.col("w").cast("long").alias("w"))
    known, found, useless, sources, size = 0, [], [], _all_sources(graph, seed), 64
    while True:
        lot = list(itertools.islice(sources, size))
        size = min(2 * size, LOT)
        if not lot:
            break
        dealt = [(list(range(known + t, known + len(lot), tasks)), lot[t::tasks]) for t in range(min(tasks, len(lot)))]
        asked = spark.createDataFrame(dealt, "rounds array<int>, sources array<long>").repartition(len(dealt))
        whole = left.groupBy(F.lit(0).alias("_all")).applyInArrow(_packed, "ids binary, src binary, dst binary, w binary")  # one row
        tried = asked.crossJoin(F.broadcast(whole)).mapInArrow(_rounds, "round int, src long, dst long, w long")
        first, _ = stages.write(tried.groupBy("src", "dst", "w").agg(F.min("round").alias("round")), "tried")
        counts = {r["round"]: r["n"] for r in first.groupBy("round").agg(F.count("*").alias("n")).collect()}
        for k in range(known, known + len(lot)):
            found.append(counts.get(k, 0))
            if len(found) >= quiet and not any(found[len(found) - quiet :]):
                break
        useless.append(first.where(F.col("round") < len(found)).select("src", "dst", F.col("w").cast(kind).alias("w")))
        known += len(lot)
        pair = useless[-1].select(F.col("src").alias("_a"), F.col("dst").alias("_b"))
        kept = left.withColumn("_a", F.least("src", "dst")).withColumn("_b", F.greatest("src", "dst")).join(pair, ["_a", "_b"], "left_anti")
        left, _ = stages.write(kept.select("src", "dst", "w"), "kept", keep=2)
        if len(found) < known or (len(found) >= quiet and not any(found[len(found) - quiet :])):
            break
    every = graph.edges.select("src", "dst", "w").limit(0)
    for one in useless:
        every = every.union(one)
    stats = {"edges": total, "rounds": len(found), "levels": 0, "found": found, "useless": sum(found), "share": sum(found) / total if total else 0.0}
    return PruneResult(graph.with_edges(left.withColumn("w", F.col("w").cast(kind))), every, stats)


def _packed(t: pa.Table) -> pa.Table:
    """Edges in order of both ends, as one row of arrays; ends by their places in ``ids``."""
    src, dst, w = (t.column(c).to_numpy() for c in ("src", "dst", "w"))
    ids, order = np.unique(np.concatenate((src, dst))), np.lexsort((dst, src))
    arrays = {"ids": ids, "src": np.searchsorted(ids, src[order]), "dst": np.searchsorted(ids, dst[order]), "w": w[order]}
    return pa.table({c: pa.array([x.astype(np.int64).tobytes()], pa.binary()) for c, x in arrays.items()})


def _rounds(batches):
    """mapInArrow: some sources, in order, and the graph -> each useless edge with the first of their rounds that finds it."""
    for part in batches:
        for i in range(part.num_rows):
            ids, src, dst, w = (np.frombuffer(part.column(c)[i].as_buffer(), np.int64) for c in ("ids", "src", "dst", "w"))
            for k, v in zip(part.column("rounds")[i].as_py(), part.column("sources")[i].as_py(), strict=True):
                s = int(np.searchsorted(ids, v))
                if s == len(ids) or ids[s] != v:  # it has no edge
                    continue
                bad = _useless(s, _keys(s, len(ids), src, dst, w), src, dst, w)
                if not bad.any():
                    continue
                yield pa.RecordBatch.from_arrays([pa.array(np.full(int(bad.sum()), k, np.int32)), pa.array(ids[src[bad]]), pa.array(ids[dst[bad]]), pa.array(w[bad])], names=["round", "src", "dst", "w"])
                gone = src[bad] * len(ids) + dst[bad]
                keep = ~np.isin(np.minimum(src, dst) * len(ids) + np.maximum(src, dst), gone)
                src, dst, w = src[keep], dst[keep], w[keep]


_FAR = np.iinfo(np.int64).max


def _keys(s: int, n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Distance and hops from ``s`` in one number, as trees have them, by ranges of the nearest active vertices."""
    first = np.searchsorted(src, np.arange(n + 1))
    far, active = np.full(n, _FAR), np.zeros(n, bool)
    far[s], active[s] = 0, True
    width = max(1, int(w.max(initial=0)) // 4) * trees.HOPS
    while True:
        on = np.flatnonzero(active)
        if not len(on):
            return far
        on = on[far[on] < far[on].min() + width]
        active[on] = False
        count = first[on + 1] - first[on]
        who = np.repeat(on, count)
        e = np.arange(len(who)) - np.repeat(np.cumsum(count) - count, count) + first[who]
        cand, to = far[who] + w[e] * trees.HOPS + 1, dst[e]
        lower = cand < far[to]
        np.minimum.at(far, to[lower], cand[lower])
        active[to[lower]] = True


def _useless(s: int, far: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Which edges (once each, from the lower end) the tree of ``far`` shows to be on no shortest path, by ``by_lifting``'s test."""
    up = np.arange(len(far))
    at = far[src]
    tight = np.flatnonzero((at != _FAR) & (at == far[dst] + w * trees.HOPS + 1))
    head = tight[np.flatnonzero(np.diff(src[tight], prepend=-1))]  # edges are in order, so the first one has the least parent
    up[src[head]] = dst[head]
    up[s] = s
    dist, hops = far // trees.HOPS, far % trees.HOPS
    jumps = [up]
    while not np.array_equal(nxt := jumps[-1][jumps[-1]], jumps[-1]):
        jumps.append(nxt)
    e = np.flatnonzero((src < dst) & (at != _FAR) & (far[dst] != _FAR))
    deep = hops[src[e]] >= hops[dst[e]]
    a, b = np.where(deep, src[e], dst[e]), np.where(deep, dst[e], src[e])
    gap = hops[a] - hops[b]
    for k, j in enumerate(jumps):  # the deeper end climbs to the other's level
        a = np.where((gap >> k) & 1 == 1, j[a], a)
    for j in reversed(jumps):  # both climb while they stay apart
        apart = j[a] != j[b]
        a, b = np.where(apart, j[a], a), np.where(apart, j[b], b)
    meet = np.where(a == b, a, up[a])
    bad = np.zeros(len(src), bool)
    bad[e] = dist[src[e]] + dist[dst[e]] - 2 * dist[meet] < w[e]
    return bad


def run(graph: WeightedGraph, source: int | None = None, *, method: str = "lifting", levels: int | None = None, rounds: int = 1, until_stable: bool = False, quiet: int = 1, seed: int = 42, tree: DataFrame | None = None, base=None) -> PruneResult:
    """Remove useless edges found from a random (or the given) source; more rounds use other sources.

    ``method``: root, paths, descent (with ``levels``) or lifting; all but the first find the same.
    ``until_stable``: random sources, or the given one, are tried until ``quiet`` rounds in a row find
    nothing (at most all vertices, each once; on graphs of up to ``superstep.ONE_TASK_EDGES`` edges, many
    at once).  Edges in parts that the source does not reach stay.
    """
    if graph.directed:
        raise ValueError("pruning walks edges both ways: the graph must be undirected")
    stages = Stages(graph.spark, "prune")
    if until_stable:
        sources = itertools.repeat(source) if source is not None else _all_sources(graph, seed)
    else:
        sources = [source] * rounds if source is not None else graph.sample_sources(rounds, seed)
    total = graph.undirected.count()
    if until_stable and source is None and tree is None and base is None and levels is None and method != "root" and _small(graph, total):
        return _in_lots(graph, total, quiet, seed, stages)
    useless, idle, stats = graph.edges.select("src", "dst", "w").limit(0), 0, {"edges": total, "rounds": 0, "levels": 0, "found": []}
    for s in sources:
        t = tree if tree is not None and not stats["rounds"] else trees.build(graph, s, base)
        if method == "descent":
            found, stats["levels"] = by_descent(graph, t, levels)
        elif method == "root" or levels == 1:
            found = root_test(graph, t)
        elif method == "paths":
            found = by_paths(graph, t)
        elif method == "lifting":
            found = by_lifting(graph, t)
        else:
            raise ValueError(f"unknown method {method}")
        found, seen = stages.write(found, "useless", {"n": F.count("*")})
        useless = found if not stats["rounds"] else useless.union(found)
        stats["rounds"] += 1
        stats["found"].append(seen["n"])
        if seen["n"]:
            pair = found.select(F.col("src").alias("_a"), F.col("dst").alias("_b"))
            kept = graph.edges.withColumn("_a", F.least("src", "dst")).withColumn("_b", F.greatest("src", "dst")).join(pair, ["_a", "_b"], "left_anti")
            graph = graph.with_edges(stages.write(kept.select("src", "dst", "w"), "kept")[0])
        idle = 0 if seen["n"] else idle + 1
        if until_stable and idle >= quiet:
            break
    stats["useless"] = sum(stats["found"])
    stats["share"] = stats["useless"] / total if total else 0.0
    return PruneResult(graph, useless, stats)
