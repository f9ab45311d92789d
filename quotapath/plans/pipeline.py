"""Steps in order: layout, prune, extract, solve, repair; with the time of each, and tuning."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..operators import baselines, extract, layout, prune, quota
from .stages import Stages
from .superstep import SsspResult

#: Every shortest-path method by name; each takes (graph, source, **options).
METHODS = {
    "quota": quota.sssp,
    "quota_relational": lambda g, s, **o: quota.sssp(g, s, kernel="relational", **o),
    "quota_heap": lambda g, s, **o: quota.sssp(g, s, queue="heap", **o),
    "delta": lambda g, s, delta=32, **o: baselines.delta_stepping(g, s, delta, **o),
    "chaotic": baselines.chaotic,
    "dijkstra_waves": baselines.dijkstra_waves,
    "dijkstra_local": baselines.dijkstra_local,
    "bellman_ford": baselines.bellman_ford,
    "quota_extract": lambda g, s, threshold=48, **o: extract.sssp(g, s, threshold, "quota", **o),
    "delta_extract": lambda g, s, threshold=48, delta=32, **o: extract.sssp(g, s, threshold, "delta", delta=delta, **o),
    "quota_pruned": lambda g, s, **o: quota.sssp(prune.run(g).graph, s, **o),
    "delta_pruned": lambda g, s, delta=32, **o: baselines.delta_stepping(prune.run(g).graph, s, delta, **o),
}


@dataclass
class PipelineResult:
    results: list[SsspResult]
    #: Seconds of each engine: load, layout, prune, solve.
    timings: dict = field(default_factory=dict)
    prune: prune.PruneResult | None = None

    def shares(self, sources: int) -> dict:
        """Share of each engine if so many sources were solved: one-off engines once, solving for each."""
        solve = self.timings["solve"] / max(1, len(self.results)) * sources
        total = sum(v for k, v in self.timings.items() if k != "solve") + solve
        return {k: (solve if k == "solve" else v) / total for k, v in self.timings.items()}


def run(graph: WeightedGraph, sources: list[int], steps: tuple[str, ...] = (), *, threshold=48, base: str = "quota", parts: int | None = None, delta: int = 32, **options) -> PipelineResult:
    """``steps``: any of prune and extract, before solving with ``base`` (quota or delta)."""
    unknown = set(steps) - {"prune", "extract"}
    if unknown:
        raise ValueError(f"unknown steps {sorted(unknown)}")
    timings, pruned = {}, None

    def timed(name, make):
        began = time.time()
        out = make()
        timings[name] = timings.get(name, 0.0) + time.time() - began
        return out

    stages = Stages(graph.spark, "pipeline")
    graph = timed("load", lambda: graph.stored(stages))
    if "prune" in steps:
        # Without the heavy useless edges, few edges are left to pull; the test stays, it is safe.
        pruned = timed("prune", lambda: prune.run(graph))
        graph = pruned.graph
    solve_options = {"delta": delta} if base == "delta" else dict(options)
    out = PipelineResult([], timings, pruned)
    parts = parts or int(graph.spark.conf.get("spark.sql.shuffle.partitions"))
    if "extract" in steps:
        solve_options["prepared"] = timed("layout", lambda: extract.prepare(graph, threshold, parts=parts if base == "quota" else None))
    elif base == "quota":
        solve_options["layout"] = timed("layout", lambda: layout.build(graph, parts))
    for s in sources:
        if "extract" in steps:
            out.results.append(timed("solve", lambda s=s: extract.sssp(graph, s, threshold, base, **solve_options)))
        else:
            out.results.append(timed("solve", lambda s=s: (quota.sssp if base == "quota" else baselines.delta_stepping)(graph, s, **solve_options)))
    return out


def search(make, candidates, objective: str = "seconds", alpha: float = 0.0, beta: float = 0.0) -> tuple[int, list[dict]]:
    """Best parameter on one source: ``make(value)`` gives an SsspResult.  By seconds, or by the cost model."""
    rows = []
    for c in candidates:
        r = make(c)
        rows.append({"value": c, "seconds": r.metrics.seconds, "relaxations": r.metrics.relaxations, "syncs": r.metrics.syncs})
        rows[-1]["model"] = model(r.metrics.relaxations, r.metrics.syncs, alpha, beta)
    return min(rows, key=lambda r: r[objective])["value"], rows


def search_quota(graph: WeightedGraph, source: int, candidates=tuple(1 << k for k in range(7, 15)), objective: str = "seconds", parts: int | None = None, **cost) -> tuple[int, list[dict]]:
    """The layout is built once, so candidates differ by their quota only."""
    plan = layout.build(graph, parts or int(graph.spark.conf.get("spark.sql.shuffle.partitions")))
    return search(lambda q: quota.sssp(graph, source, quota=q, layout=plan), candidates, objective, **cost)


def search_delta(graph: WeightedGraph, source: int, candidates=tuple(1 << k for k in range(14)), objective: str = "seconds", **cost) -> tuple[int, list[dict]]:
    return search(lambda d: baselines.delta_stepping(graph, source, d), candidates, objective, **cost)


def predicted_time(edges: int, excess: int, quota_value: int, parts: int, edge: float, start: float, byte: float) -> float:
    """(E + L) / P edges in turn and (E + L) / D exchanges, each ``start`` a part and ``byte`` an edge of the quota."""
    return edge * (edges + excess) / parts + (edges + excess) / quota_value * (start * parts + byte * quota_value)


def model(relaxations: int, syncs: int, alpha: float, beta: float, parts: int = 1) -> float:
    """Predicted time: work shared by the parts, a fixed cost and a cost an edge for each exchange."""
    return beta * relaxations / parts + alpha * syncs


def parameter_table(graph: WeightedGraph, source: int, quota_value: int, delta: int, threshold: int, parts: int) -> DataFrame:
    """One row of work and synchronisation of both methods, core ratio and pruned share."""
    from ..operators import metrics

    a = quota.sssp(graph, source, quota=quota_value, parts=parts)
    b = baselines.delta_stepping(graph, source, delta)
    core = metrics.core_ratio(graph, threshold).first()
    p = prune.run(graph, source)
    row = (graph.name, quota_value, metrics.overhead(a), a.metrics.syncs, delta, metrics.overhead(b), b.metrics.syncs, threshold, core["light"] / max(1, core["edges"]), p.stats["share"])
    return graph.spark.createDataFrame([row], "graph string, quota int, quota_overhead double, quota_syncs int, delta int, delta_overhead double, delta_syncs int, threshold int, core_ratio double, pruned double")


def rolled_up(runs: DataFrame) -> DataFrame:
    """Run records summed by graph and method, by graph, and over all."""
    return runs.rollup("graph", "method").agg(F.count("*").alias("runs"), F.sum("relaxations").alias("relaxations"), F.sum("syncs").alias("syncs"))
