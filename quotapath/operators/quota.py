"""Quota supersteps: each part relaxes its own vertices in distance order until it has used its quota of
edges, then all parts exchange what they buffered for each other."""

from __future__ import annotations

import json
import time

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.stages import Stages
from ..plans.superstep import RunMetrics, SsspResult
from . import layout as layouts
from .kernels import KNOWN, MESSAGE, PACKED, QUEUED, SEEN, STATE, STATS, TRACE, all_supersteps, ended, local_quota, pack, pack_state, step_schema, unpack, unpack_trace

DEFAULT_QUOTA = 1 << 12

#: A packed edge takes a quarter of the bytes of one of ``superstep``'s.
PACKED_SHARE = 4


def _slots(spark: SparkSession, parts: int) -> list[int]:
    """A key for each part that hash partitioning into ``parts`` sends to a partition of its own."""
    keys = spark.range(64 * parts).select(F.col("id").cast("int").alias("slot")).groupBy(F.pmod(F.hash("slot"), F.lit(parts)).alias("p")).agg(F.min("slot").alias("slot"))
    found = {r["p"]: r["slot"] for r in keys.collect()}
    return [found.get(k, 64 * parts + k) for k in range(parts)]


def sssp(
    graph: WeightedGraph,
    source: int | list[int],
    *,
    quota: int | None = DEFAULT_QUOTA,
    parts: int | None = None,
    kernel: str = "arrow",
    queue: str = "bucket",
    send_cap: float | None = 1.25,
    layout: layouts.Layout | None = None,
    split_threshold: int | None = None,
    strategy: str = "permuted",
    max_supersteps: int | None = None,
    target: int | None = None,
    max_dist: int | None = None,
    trace: bool = False,
    state: DataFrame | None = None,
) -> SsspResult:
    """Shortest paths from one source, or from several at once over one adjacency.

    ``quota``: edges that a part uses between exchanges (None: until its worklist is empty).
    ``send_cap``: messages to each other part are at most send_cap * quota / parts a superstep, nearest
    first; the rest waits.  ``kernel``: "arrow" cascades inside a part, "relational" makes one wave a
    superstep without Python.  ``target``, ``max_dist``: stop once all active vertices are farther.
    ``state(id, dist, active)``: what is known of one source already; vertices of it that the graph has
    not are left out.
    """
    sources = [source] if isinstance(source, int) else list(source)
    if quota is not None and quota < 1:
        raise ValueError("quota is positive")
    parts = layout.parts if layout else parts or int(graph.spark.conf.get("spark.sql.shuffle.partitions"))
    if kernel == "relational":
        if len(sources) != 1:
            raise ValueError("the relational kernel takes one source")
        return superstep.run(graph, sources[0], superstep.QuotaWaves(quota or 1 << 62, parts), max_steps=max_supersteps)
    began = time.time()
    layout = layout or layouts.build(graph, parts, strategy, split_threshold)
    stages = Stages(graph.spark, "quota")
    whole = graph.edges.schema["w"].dataType.simpleString() in ("bigint", "int", "smallint", "tinyint")
    kind, value = ("bigint", np.dtype(np.int64)) if whole else ("double", np.dtype(np.float64))
    starts = layout.owners.where(F.col("id").isin(sources)).select("part", "id").collect()
    if state is None and {r["id"] for r in starts} != set(sources):
        raise ValueError("a source is not in the graph")
    slots = _slots(graph.spark, parts)
    home = {r["id"]: r["part"] for r in starts}
    schema = step_schema(kind)
    if state is None:
        first = [(MESSAGE, home[s], slots[home[s]], s, -1, np.array([s]).tobytes(), np.zeros(1, value).tobytes(), b"", 1, 0, 0, 0, 0 if whole else 0.0, None) for s in sources]
        now = graph.spark.createDataFrame(first, schema)
    else:
        known = state.select("id", F.col("dist").cast(kind).alias("dist"), "active").join(layout.owners.select("id", "part"), "id")
        now, _ = stages.write(known.groupBy("part").applyInArrow(pack_state(slots, sources[0], value), schema), "known")
    # Packed once; from then on a superstep reads a part as one row of arrays, without sorting or converting edges.
    edges = layout.edges.select(F.col("part").alias("part"), "src", "dst", F.col("w").cast(kind).alias("w"), "dst_part")
    owners = layout.owners.select(F.col("part").alias("_part"), F.col("id").alias("id"))
    packed = edges.groupBy("part").cogroup(owners.groupBy("_part")).applyInArrow(pack(slots, value), PACKED)
    packed, size = stages.write(packed, "packed", {"edges": F.coalesce(F.sum("edges"), F.lit(0))})
    if size["edges"] * len(sources) <= PACKED_SHARE * superstep.ONE_TASK_EDGES:
        all_ = F.lit(0).alias("_all")
        ran = now.groupBy(all_).cogroup(packed.groupBy(all_)).applyInArrow(all_supersteps(slots, quota, queue, send_cap, trace, value, target, max_dist, max_supersteps), f"{schema}, superstep int")
        now, _ = stages.write(ran, "supersteps")
        out = RunMetrics()
        out.steps = [json.loads(bytes(r["ids"])) for r in now.where(F.col("kind") == SEEN).orderBy("superstep").select("ids").collect()]
        out.syncs, out.relaxations = len(out.steps), sum(seen["relaxations"] for seen in out.steps)
        if trace:
            out.trace, out.part_stats, out.received = _told(now, F.col("superstep"), kind, value)
        packed = packed.repartition(parts, "slot").persist()
        return _finished(graph, layout, stages, now, packed, parts, kind, value, out, max_dist, began)
    packed = packed.repartition(parts, "slot").persist()
    run = local_quota(slots, quota, queue, send_cap, trace, value, target)
    # An explicit number of partitions: small supersteps must not be put into one task.
    by_part = _by_part(packed, parts)
    total = lambda k, c: F.coalesce(F.sum(F.when(F.col("kind") == k, F.col(c))), F.lit(0))
    watch = {
        "relaxations": total(STATS, "used"),
        "local": total(STATS, "local"),
        "remote": total(STATS, "remote"),
        "messages": total(MESSAGE, "n"),
        "queued": total(QUEUED, "n"),
        "active": total(STATE, "n"),
        "least": F.min("least"),
        "mark": F.max("mark"),
        "busiest": F.max(F.when(F.col("kind") == STATS, F.col("used"))),
    }
    out, traces, stats, inboxes = RunMetrics(), [], [], []
    try:
        while max_supersteps is None or out.syncs < max_supersteps:
            step = by_part(now.where(F.col("kind").isin(STATE, MESSAGE, QUEUED, KNOWN))).applyInArrow(run, schema)
            now, seen = stages.write(step, "superstep", watch, keep=0 if trace else 3)
            out.syncs += 1
            out.relaxations += seen["relaxations"]
            out.steps.append(seen)
            if trace:
                for held, one in zip((traces, stats, inboxes), _told(now, F.lit(out.syncs - 1), kind, value), strict=True):
                    held.append(one)
            if ended(seen, target, max_dist):
                break
    except BaseException:
        packed.unpersist()
        raise
    for name, found in (("trace", traces), ("part_stats", stats), ("received", inboxes)):
        for one in found[1:]:
            found[0] = found[0].union(one)
        setattr(out, name, found[0] if found else None)
    return _finished(graph, layout, stages, now, packed, parts, kind, value, out, max_dist, began)


def _by_part(packed: DataFrame, parts: int):
    return lambda df: df.repartition(parts, "slot").groupBy("slot").cogroup(packed.groupBy("slot"))


def _told(now: DataFrame, at: Column, kind: str, value: np.dtype) -> tuple[DataFrame, DataFrame, DataFrame]:
    """What a table of supersteps tells of the relaxations, the parts and what they received; ``at``: the superstep."""
    rows = now.where(F.col("kind") == TRACE).select("source", "part", "ids", "dists", "extra", at.cast("int").alias("superstep"))
    rows = rows.mapInArrow(unpack_trace(value), f"superstep int, source long, part int, seq int, id long, d_used {kind}, degree long")
    stats = now.where(F.col("kind") == STATS).select(at.alias("superstep"), "part", F.col("used").alias("relaxations"), "local", "remote", F.col("n").alias("sent"))
    inbox = now.where(F.col("kind") == MESSAGE).groupBy(at.alias("superstep"), "part").agg(F.sum("n").alias("received"))
    return rows, stats, inbox.select("superstep", "part", "received")


def _finished(graph: WeightedGraph, layout: layouts.Layout, stages: Stages, now: DataFrame, packed: DataFrame, parts: int, kind: str, value: np.dtype, out: RunMetrics, max_dist, began: float) -> SsspResult:
    """The result from the last superstep's states."""
    try:
        dist, _ = stages.write(_by_part(packed, parts)(now.where(F.col("kind") == STATE)).applyInArrow(unpack(value), f"source long, id long, dist {kind}"), "dist")
    finally:
        packed.unpersist()
    if layout.copies is not None:  # copies of hubs have the distance of their vertex
        dist = dist.join(layouts.small(layout.copies.select(F.col("copy").alias("id"))), "id", "left_anti")
    if max_dist is not None:
        dist = dist.where(F.col("dist") <= max_dist)
    out.seconds = time.time() - began
    return SsspResult(dist.select("source", "id", "dist"), out, graph)


def multi(graph: WeightedGraph, sources: list[int], mode: str = "batched", **options) -> SsspResult:
    """Many sources: "batched" shares each superstep and adjacency, "sequential" runs one after another."""
    layout = options.pop("layout", None) or layouts.build(graph, options.get("parts") or int(graph.spark.conf.get("spark.sql.shuffle.partitions")), options.pop("strategy", "permuted"))
    if mode == "batched":
        return sssp(graph, sources, layout=layout, **options)
    runs = [sssp(graph, s, layout=layout, **options) for s in sources]
    dist = runs[0].dist
    for r in runs[1:]:
        dist = dist.union(r.dist)
    total = RunMetrics(sum(r.metrics.relaxations for r in runs), sum(r.metrics.syncs for r in runs), sum(r.metrics.seconds for r in runs))
    return SsspResult(dist, total, graph)
