"""Light cores: solve on the light edges first, then repair with the others."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.stages import Stages
from ..plans.superstep import SsspResult
from . import baselines, quota, repair
from . import layout as layouts


def core(graph: WeightedGraph, threshold, inclusive: bool = False) -> tuple[WeightedGraph, DataFrame]:
    """(edges lighter than ``threshold``, the others): two filters that reach the scan."""
    light = F.col("w") <= threshold if inclusive else F.col("w") < threshold
    return graph.with_edges(graph.edges.where(light), f"{graph.name}-core"), graph.edges.where(~light)


def pick_threshold(che: DataFrame, cew: DataFrame, min_cover: float = 0.8) -> int | None:
    """The least x of which heaviest edges up to x cover ``min_cover`` of the vertices, as a threshold for ``core``: from
    the curves (x, share) of heaviest edges and of edge weights.

    None if edges up to x are no smaller a share of the edges than of the vertices they cover: such a
    core leaves the repair as much as it saves.
    """
    row = che.where(F.col("share") >= min_cover).agg(F.min(F.struct("x", "share")).alias("c")).first()["c"]
    if row is None:
        return None
    edges = cew.where(F.col("x") <= F.lit(row["x"])).agg(F.coalesce(F.max("share"), F.lit(0.0))).first()[0]
    return int(row["x"]) + 1 if edges < row["share"] else None


@dataclass
class Prepared:
    """What is made once for a graph and a threshold, whatever the sources."""

    light: WeightedGraph
    rest: DataFrame
    rest_edges: int
    light_layout: layouts.Layout | None = None
    layout: layouts.Layout | None = None


def prepare(graph: WeightedGraph, threshold, inclusive: bool = False, parts: int | None = None) -> Prepared:
    """The core, the other edges, and (with ``parts``) layouts of the core and of the whole graph."""
    stages = Stages(graph.spark, "core")
    light, rest = core(graph, threshold, inclusive)
    light, (rest, seen) = light.stored(stages), stages.write(rest, "rest", {"n": F.count("*")})
    made = Prepared(light, rest, seen["n"])
    if parts:
        made.light_layout, made.layout = layouts.build(light, parts), layouts.build(graph, parts)
    return made


def phase_one(graph: WeightedGraph, light: WeightedGraph, source: int, base: str = "quota", **options) -> SsspResult:
    """Distances over the core by ``base``.  A source outside it starts on the whole graph; once all active
    vertices are inside, ``base`` goes on from there."""
    methods = {"quota": quota.sssp, "delta": baselines.delta_stepping, "chaotic": baselines.chaotic}
    if light.edges.where(F.col("src") == source).take(1):
        out = methods[base](light, source, **options)
        return SsspResult(out.dist, out.metrics, graph)
    stages = Stages(graph.spark, "outside")
    inside = stages.write(light.edges.select(F.col("src").alias("id")).distinct(), "inside")[0]
    outside = superstep.run(graph, source, superstep.Chaotic(), until=lambda now: not now.where("active").join(inside, "id", "left_anti").take(1))
    state = outside.state
    if not state.where("active").take(1):
        return SsspResult(outside.dist, outside.metrics, graph)
    out = methods[base](light, source, state=state, **options)
    out.metrics.syncs += outside.metrics.syncs
    out.metrics.relaxations += outside.metrics.relaxations
    out.metrics.seconds += outside.metrics.seconds
    # What was reached outside the core keeps its distance.
    both = outside.dist.unionByName(out.dist).groupBy("source", "id").agg(F.min("dist").alias("dist"))
    return SsspResult(stages.write(both, "dist")[0], out.metrics, graph)


def sssp(graph: WeightedGraph, source: int, threshold, base: str = "quota", pull_test: bool = True, inclusive: bool = False, prepared: Prepared | None = None, **options) -> SsspResult:
    """Core first, then repair: exact distances over the whole graph.

    ``prepared``: core and layouts from ``prepare``, so that only solving is left; with layouts the repair goes
    part by part too.
    """
    made = prepared or prepare(graph, threshold, inclusive)
    if made.light_layout is not None and base == "quota":
        options = {"layout": made.light_layout, **options}
    first = phase_one(graph, made.light, source, base, **options)
    out = repair.run(graph, made.rest, first.dist, source, pull_test, made.layout, made.rest_edges)
    out.metrics.phase_one = first.metrics
    out.metrics.relaxations += first.metrics.relaxations
    out.metrics.syncs += first.metrics.syncs
    out.metrics.seconds += first.metrics.seconds
    return out
