"""One superstep loop for all schedules.

What sets shortest-path algorithms apart is which active vertices are relaxed next.  A schedule says
that; relaxing, combining, activating, storing and counting are the same for all.  A state
row is a reached vertex: ``(id, dist, active, due)``; a vertex without a row is unreached.
"""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from ..graph import WeightedGraph
from .stages import Stages


@dataclass
class RunMetrics:
    """relaxations: edges used at the sender; skipped: edges that a pull test found needless without a
    relaxation; syncs: exchanges; steps: what each superstep saw."""

    relaxations: int = 0
    syncs: int = 0
    seconds: float = 0.0
    steps: list[dict] = field(default_factory=list)
    trace: DataFrame | None = None
    part_stats: DataFrame | None = None
    received: DataFrame | None = None
    skipped: int = 0


@dataclass
class SsspResult:
    #: (source, id, dist) of reached vertices.
    dist: DataFrame
    metrics: RunMetrics
    graph: WeightedGraph
    #: The last state table (id, dist, active, due), where the run has one.
    state: DataFrame | None = None

    def with_unreached(self) -> DataFrame:
        """All vertices; dist is null where there is no path."""
        sources = self.dist.select("source").distinct()
        every = self.graph.vertices.crossJoin(F.broadcast(sources))  # sources: the query's own list
        return every.join(self.dist, ["source", "id"], "left").select("source", "id", "dist")


#: Graphs of up to this many edges are solved in one task, where a superstep is no Spark job.  Larger ones are never.
ONE_TASK_EDGES = 1 << 23

#: Frontiers of up to this many vertices go to all tasks, which read the stored edges as they are.
SMALL_FRONTIER = 1 << 20
#: Runs of more supersteps sort and cache their edges.
FEW_STEPS = 12

#: Types of weights without fractions.
WHOLE = ("bigint", "int", "smallint", "tinyint")


@dataclass
class Choice:
    """Which state rows to relax now, over which edges; ``close``: they are no longer due afterwards."""

    #: Rows that are active, due, or all; ``at``, ``below``: of these the ones at, or below, a distance.
    rows: str = "active"
    at: float | None = None
    below: float | None = None
    #: Edges of weights below, or from, this one.
    light: float | None = None
    heavy: float | None = None
    #: Instead of ``rows``: a condition on columns of the schedule's window.
    condition: Column | None = None
    #: After relaxing, picked rows stay due for a later pass over their other edges.
    mark_due: bool = False
    close: bool = False
    #: The picked rows' active flag goes (a pass over due edges leaves it).
    settle: bool = True
    #: What the edges are: all, light or heavy.
    kind: str = "all"

    @property
    def select(self) -> Column:
        if self.condition is not None:
            return self.condition
        some = F.lit(True) if self.rows == "all" else F.col(self.rows)
        if self.at is not None:
            some = some & (F.col("dist") == F.lit(self.at))
        return some if self.below is None else some & (F.col("dist") < F.lit(self.below))

    @property
    def edges(self) -> Column | None:
        if self.light is not None:
            return F.col("w") < self.light
        return None if self.heavy is None else F.col("w") >= self.heavy


class Schedule:
    """``choose`` gets the last step's statistics and says what is relaxed next; None ends the run."""

    def choose(self, seen: dict) -> Choice | None:
        raise NotImplementedError

    def window(self, state: DataFrame, degrees: DataFrame) -> DataFrame:
        """Extra columns of the state that the selection needs."""
        return state


class Chaotic(Schedule):
    """All active vertices, in no order."""

    def choose(self, seen):
        return Choice() if seen["active"] else None


class MinimumFirst(Schedule):
    """All active vertices of the least distance: Dijkstra's order, ties in parallel."""

    def choose(self, seen):
        return Choice(at=seen["least"]) if seen["active"] else None


class AllReached(Schedule):
    """Every reached vertex each round, active or not; ``early_stop`` ends when nothing changes."""

    def __init__(self, rounds: int, early_stop: bool = False):
        self.left, self.early_stop = rounds, early_stop

    def choose(self, seen):
        if not self.left or (self.early_stop and not seen["active"]):
            return None
        self.left -= 1
        return Choice("all")


class Buckets(Schedule):
    """Distance ranges [i delta, (i + 1) delta), the least non-empty one until it has no active vertex.

    ``split``: edges of weight delta or more wait until their bucket is closed, and are used once
    for each vertex of it.  ``widths``: (from distance, delta) steps instead of one delta.
    """

    def __init__(self, delta: int | None, split: bool = True, widths: list[tuple[int, int]] | None = None):
        self.widths = widths or ([(0, delta)] if delta is not None else None)
        self.split = split and delta is not None and not (widths and len(widths) > 1)
        self.delta, self.end = delta, None

    def _end(self, dist) -> float | None:
        if self.widths is None:
            return None
        base, delta = next((b, d) for b, d in reversed(self.widths) if dist >= b)
        end = base + ((dist - base) // delta + 1) * delta
        return min([end, *(b for b, _ in self.widths if b > dist)])

    def choose(self, seen):
        if not seen["active"] and not seen["due"]:
            return None
        if self.split and seen["due"] and (not seen["active"] or seen["least"] >= self.end):
            return Choice("due", heavy=self.delta, close=True, settle=False, kind="heavy")
        self.end = self._end(seen["least"])
        return Choice(below=self.end, light=self.delta if self.split else None, mark_due=self.split, kind="light" if self.split else "all")


class QuotaWaves(Schedule):
    """In each part the nearest active vertices, as many as have ``quota`` edges together (one at least).

    The relational form of the quota: one wave of relaxations between exchanges.
    """

    def __init__(self, quota: int, parts: int):
        self.quota, self.parts = quota, parts

    def choose(self, seen):
        return Choice(condition=F.col("active") & (F.col("_before") < self.quota)) if seen["active"] else None

    def window(self, state, degrees):
        order = Window.partitionBy("_part", "active").orderBy("dist", "id").rowsBetween(Window.unboundedPreceding, -1)
        known = state.join(degrees, "id", "left").withColumn("_part", F.pmod(F.xxhash64("id"), F.lit(self.parts)))
        return known.withColumn("_before", F.coalesce(F.sum(F.coalesce("degree", F.lit(0))).over(order), F.lit(0))).drop("degree", "_part")


def initial_state(graph: WeightedGraph, source: int | list[int]) -> DataFrame:
    """The source at distance 0, active; of several, each with its own rows (``source``).  An unknown source is an error."""
    kind = graph.edges.schema["w"].dataType.simpleString()
    if not isinstance(source, int):
        known = graph.vertices.where(F.col("id").isin(source)).select("id")
        if unknown := sorted(set(source) - {r["id"] for r in known.collect()}):
            raise ValueError(f"vertices {unknown} are not in the graph")
        # The query's own list, as one row of an array.
        each = graph.spark.range(1).select(F.explode(F.array(*(F.lit(s).cast("long") for s in dict.fromkeys(source)))).alias("source"))
        return each.select("source", F.col("source").alias("id"), F.lit(0).cast(kind).alias("dist"), F.lit(True).alias("active"), F.lit(False).alias("due"))
    if not graph.has(source):
        raise ValueError(f"vertex {source} is not in the graph")
    return graph.spark.range(1).select(F.lit(source).cast("long").alias("id"), F.lit(0).cast(kind).alias("dist"), F.lit(True).alias("active"), F.lit(False).alias("due"))


def _keys(df: DataFrame) -> list[str]:
    """What a row of a state is known by: its vertex, and its source where there are several."""
    return ["source", "id"] if "source" in df.columns else ["id"]


def candidates(frontier: DataFrame, edges: DataFrame) -> DataFrame:
    """Relax: ``(id, cand)`` for each edge out of ``frontier(id, dist)``, one row an edge."""
    out = edges.select(F.col("src").alias("_u"), F.col("dst").alias("_v"), "w")
    return frontier.join(out, F.col("id") == F.col("_u")).select(*_keys(frontier)[:-1], F.col("_v").alias("id"), (F.col("dist") + F.col("w")).alias("cand"))


def apply(state: DataFrame, cands: DataFrame) -> DataFrame:
    """Combine and activate: state rows (with ``stay``: still active) and candidates meet in one shuffle.

    Minima are taken before it, so a hub gets one message from each task.  Only a strict
    decrease activates.
    """
    keys = _keys(state)
    both = state.select(*keys, "dist", "stay", "due", F.lit(None).cast(cands.schema["cand"].dataType).alias("cand")).unionByName(
        cands.select(*keys, F.lit(None).cast(state.schema["dist"].dataType).alias("dist"), F.lit(False).alias("stay"), F.lit(False).alias("due"), "cand")
    )
    met = both.groupBy(*keys).agg(F.min("dist").alias("old"), F.min("cand").alias("cand"), F.max("stay").alias("stay"), F.max("due").alias("due"))
    lower = F.col("cand").isNotNull() & (F.col("old").isNull() | (F.col("cand") < F.col("old")))
    return met.select(*keys, F.least("old", "cand").alias("dist"), (F.col("stay") | lower).alias("active"), "due")


def _metrics(active: Column) -> dict:
    return {
        "active": F.coalesce(F.sum(F.col("active").cast("long")), F.lit(0)),
        "due": F.coalesce(F.sum(F.col("due").cast("long")), F.lit(0)),
        "least": F.min(F.when(F.col("active"), F.col("dist"))),
        "reached": F.count("*"),
    }


def run(graph: WeightedGraph, source: int | list[int], schedule: Schedule, *, state: DataFrame | None = None, stop=None, until=None, max_steps: int | None = None, stages: Stages | None = None, trace: bool = False) -> SsspResult:
    """Relax by ``schedule`` until it ends (or ``stop(seen)``, or ``until(state)`` after a superstep, is true) from
    the source, or from ``state``.  Several sources share each superstep (where the schedule does without a window, and
    without a trace).

    One Spark job a superstep: its table is written to the shared folder, counts ride along.  A graph of up to
    ``ONE_TASK_EDGES`` edges has its supersteps, the same ones, in one task; so have the last ones of a larger graph
    in chaotic order, once the vertices that can be reached are known to have no more edges than that.
    """
    if not isinstance(source, int) and (trace or isinstance(schedule, QuotaWaves)):
        raise ValueError("a trace, and a window, is of one source")
    began = time.time()
    stages = stages or Stages(graph.spark, "sssp")
    n = int(graph.spark.conf.get("spark.sql.shuffle.partitions"))
    plain = isinstance(source, int) and stop is None and until is None and not isinstance(schedule, QuotaWaves)
    plain = plain and graph.edges.schema["w"].dataType.simpleString() in (*WHOLE, "double")
    if plain and graph.edge_count is not None and graph.edge_count <= ONE_TASK_EDGES:
        return _in_one_task(graph, source, schedule, graph.edges, state, max_steps, stages, trace, began)
    # Adjacency keeps its partitioning and order through the run: only frontiers move to it and are sorted.  It is made when first asked for.
    adjacency = graph.edges.repartition(n, "src").sortWithinPartitions("src").persist()
    if plain and graph.edge_count is None and adjacency.count() <= ONE_TASK_EDGES:
        try:
            return _in_one_task(graph, source, schedule, adjacency, state, max_steps, stages, trace, began)
        finally:
            adjacency.unpersist()
    degrees = None
    now, seen = stages.write(state if state is not None else initial_state(graph, source), "state", _metrics(F.col("active")), keep=3)
    out = RunMetrics()
    used: list[DataFrame] = []
    cuts: dict[str, Column | None] = {}
    # Whether to look, once, if what can be reached fits one task.
    look = plain and isinstance(schedule, Chaotic) and state is None and not trace
    try:
        while not (stop and stop(seen)) and (choice := schedule.choose(seen)) is not None:
            if max_steps is not None and out.syncs >= max_steps:
                break
            if isinstance(schedule, QuotaWaves) and degrees is None:
                degrees = adjacency.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))
            base = schedule.window(now, degrees)
            picked = base.where(choice.select)
            flagged = base.withColumn("_pick", F.coalesce(choice.select, F.lit(False)))
            few = graph.edge_count is not None and seen["active"] <= SMALL_FRONTIER and choice.rows == "active" and choice.condition is None and out.syncs < FEW_STEPS
            edges = graph.edges if few else adjacency
            edges = edges if choice.edges is None else edges.where(choice.edges)
            frontier = picked.select(*_keys(base), "dist")
            cands = candidates(F.broadcast(frontier) if few else frontier, edges).withColumn("_one", F.lit(1))
            keep = flagged.select(
                *_keys(base),
                "dist",
                (F.col("active") & ~F.col("_pick")).alias("stay") if choice.settle else F.col("active").alias("stay"),
                (F.col("due") | F.col("_pick")).alias("due") if choice.mark_due else ((F.col("due") & ~F.col("_pick")).alias("due") if choice.close else F.col("due")),
            )
            watch = Observation()
            cands = cands.observe(watch, F.count("*").alias("relaxations")).drop("_one")
            if trace:
                used.append(stages.write(picked.select("id", F.col("dist").alias("d_used"), F.lit(out.syncs).alias("superstep"), F.lit(choice.kind).alias("kind")), "trace")[0])
                cuts[choice.kind] = choice.edges
            before = seen["reached"]
            now, seen = stages.write(apply(keep, cands), "state", _metrics(F.col("active")), keep=3)
            moved = watch.get["relaxations"]
            out.relaxations += moved
            out.syncs += 1
            out.steps.append({**seen, "relaxations": moved, "closing": choice.close})
            if until and until(now):
                break
            if look and seen["reached"] == before and seen["active"]:
                # All edges out of all reached vertices were used once, and led nowhere new.
                look = False
                known = now.select(F.col("id").alias("src"))
                within = graph.edges.join(F.broadcast(known) if seen["reached"] <= SMALL_FRONTIER else known, "src", "left_semi")
                if seen["reached"] <= ONE_TASK_EDGES and within.count() <= ONE_TASK_EDGES:
                    rest = _in_one_task(graph, source, schedule, within, now, None if max_steps is None else max_steps - out.syncs, stages, False, began)
                    out.steps += rest.metrics.steps
                    out.syncs, out.relaxations, out.seconds = out.syncs + rest.metrics.syncs, out.relaxations + rest.metrics.relaxations, rest.metrics.seconds
                    return SsspResult(rest.dist, out, graph, rest.state)
    finally:
        adjacency.unpersist()
    if trace:
        # A relaxed vertex's degree is that of the edges its pass used.
        rows = used[0] if used else now.select("id", F.col("dist").alias("d_used"), F.lit(0).alias("superstep"), F.lit("all").alias("kind")).limit(0)
        for u in used[1:]:
            rows = rows.union(u)
        degree = graph.degrees.withColumn("kind", F.lit("all")).limit(0)
        for kind, cut in cuts.items():
            some = graph.edges if cut is None else graph.edges.where(cut)
            degree = degree.union(some.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree")).withColumn("kind", F.lit(kind)))
        # All vertices of a pass are relaxed at once: none has a place before another's.
        out.trace = rows.join(degree, ["id", "kind"], "left").select("superstep", F.lit(-1).alias("part"), F.lit(0).alias("seq"), "id", "d_used", F.coalesce("degree", F.lit(0)).alias("degree"), "kind")
    out.seconds = time.time() - began
    each = F.lit(source).cast("long").alias("source") if isinstance(source, int) else F.col("source")
    return SsspResult(now.select(each, "id", "dist"), out, graph, now)


def _in_one_task(graph: WeightedGraph, source: int, schedule: Schedule, edges: DataFrame, state: DataFrame | None, max_steps: int | None, stages: Stages, trace: bool, began: float) -> SsspResult:
    """``run`` for a small graph: one job."""
    kind = graph.edges.schema["w"].dataType.simpleString()
    value = np.dtype(np.int64) if kind in WHOLE else np.dtype(np.float64)
    wide = "bigint" if value == np.int64 else "double"
    first = state if state is not None else initial_state(graph, source)
    exact = F.col("dist").cast(wide).alias("dist")
    all_ = F.lit(0).alias("_all")
    # Edges meet as a few rows of arrays.
    bundles = edges.select("src", "dst", F.col("w").cast(wide).alias("w")).mapInArrow(_bundled, "src binary, dst binary, w binary")
    rows = first.select("id", exact, "active", "due").groupBy(all_).cogroup(bundles.groupBy(all_))
    # row: 0 a vertex's last state, 1 a relaxed vertex, 2 a superstep's counts.
    ran, _ = stages.write(rows.applyInArrow(_supersteps(schedule, value, max_steps, trace), f"row int, superstep int, id long, dist {wide}, active boolean, due boolean, degree long, note string"), "supersteps")
    out = RunMetrics()
    out.steps = [json.loads(r["note"]) for r in ran.where("row = 2").orderBy("superstep").select("note").collect()]
    out.syncs, out.relaxations = len(out.steps), sum(seen["relaxations"] for seen in out.steps)
    back = F.col("dist").cast(first.schema["dist"].dataType).alias("dist")
    if trace:
        out.trace = ran.where("row = 1").select("superstep", F.lit(-1).alias("part"), F.lit(0).alias("seq"), "id", back.alias("d_used"), "degree", F.col("note").alias("kind"))
    now = ran.where("row = 0").select("id", back, "active", "due")
    out.seconds = time.time() - began
    return SsspResult(now.select(F.lit(source).cast("long").alias("source"), "id", "dist"), out, graph, now)


def _bundled(batches):
    """mapInArrow: edges -> their bytes, a row a batch."""
    for b in batches:
        if b.num_rows:
            yield pa.RecordBatch.from_arrays([pa.array([c.to_numpy(zero_copy_only=False).tobytes()], pa.binary()) for c in b.columns], names=b.schema.names)


def _supersteps(schedule: Schedule, value: np.dtype, max_steps: int | None, trace: bool):
    """(state, edges) -> rows of ``_in_one_task``."""
    far = np.iinfo(np.int64).max if value == np.int64 else np.inf

    def kernel(key, state: pa.Table, edges: pa.Table) -> pa.Table:
        src, dst, w = (np.frombuffer(b"".join(edges.column(c).to_pylist()), kind) for c, kind in (("src", np.int64), ("dst", np.int64), ("w", value)))
        start = state.column("id").to_numpy()
        order = np.argsort(src, kind="stable")  # edges come in sorted runs
        src, dst, w = src[order], dst[order], w[order]
        ids = src[np.append(True, src[1:] != src[:-1])] if len(src) else src
        if not all(len(ids) and (ids[np.minimum(np.searchsorted(ids, x), len(ids) - 1)] == x).all() for x in (start, dst)):  # vertices without an edge out
            ids = np.unique(np.concatenate((start, ids, dst)))
        first = np.searchsorted(src, np.append(ids, np.iinfo(np.int64).max))
        dst = np.searchsorted(ids, dst)
        at = np.searchsorted(ids, start)
        dist, reached, active, due = np.full(len(ids), far, value), *(np.zeros(len(ids), bool) for _ in range(3))
        dist[at], reached[at] = state.column("dist").to_numpy(), True
        active[at], due[at] = (state.column(c).to_numpy(zero_copy_only=False) for c in ("active", "due"))

        # The active, and the due, vertices also as lists: a superstep costs what these hold, not what the graph does.
        on_list, due_list, n_reached = np.flatnonzero(active), np.flatnonzero(due), int(reached.sum())

        def looked() -> dict:
            on = dist[on_list]
            return {"active": len(on), "due": len(due_list), "least": on.min().item() if len(on) else None, "reached": n_reached}

        seen, notes, used = looked(), [], []
        while (choice := schedule.choose(seen)) is not None and (max_steps is None or len(notes) < max_steps):
            who = np.flatnonzero(reached) if choice.rows == "all" else due_list if choice.rows == "due" else on_list
            if choice.at is not None:
                who = who[dist[who] == choice.at]
            if choice.below is not None:
                who = who[dist[who] < choice.below]
            n = first[who + 1] - first[who]
            on = np.repeat(np.arange(len(who)), n)
            k = np.arange(len(on)) - np.repeat(np.cumsum(n) - n, n) + first[who][on]
            if choice.light is not None or choice.heavy is not None:
                some = w[k] < choice.light if choice.light is not None else w[k] >= choice.heavy
                on, k = on[some], k[some]
            if trace:
                used.append((len(notes), ids[who], dist[who], np.bincount(on, minlength=len(who)), choice.kind))
            if choice.settle:
                active[who] = False
                on_list = on_list[active[on_list]]
            if choice.mark_due:
                due_list = np.concatenate((due_list, who[~due[who]]))
                due[who] = True
            elif choice.close:
                due[who] = False
                due_list = due_list[due[due_list]]
            cand, to = dist[who][on] + w[k], dst[k]
            lower = cand < dist[to]
            cand, to = cand[lower], to[lower]
            np.minimum.at(dist, to, cand)
            to = np.unique(to)
            n_reached += int((~reached[to]).sum())
            on_list = np.concatenate((on_list, to[~active[to]]))
            active[to] = reached[to] = True
            seen = looked()
            notes.append(json.dumps({**seen, "relaxations": len(on), "closing": choice.close}))

        last = np.flatnonzero(reached)
        cols = [[np.zeros(len(last), np.int32), np.zeros(len(last), np.int32), ids[last], dist[last], active[last], due[last], np.zeros(len(last), np.int64), np.full(len(last), None)]]
        for step, who, d, degree, kind in used:
            n = len(who)
            cols.append([np.full(n, 1, np.int32), np.full(n, step, np.int32), who, d, np.zeros(n, bool), np.zeros(n, bool), degree, np.full(n, kind, object)])
        n = len(notes)
        cols.append([np.full(n, 2, np.int32), np.arange(n, dtype=np.int32), np.zeros(n, np.int64), np.zeros(n, value), np.zeros(n, bool), np.zeros(n, bool), np.zeros(n, np.int64), np.array(notes, object)])
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64() if value == np.int64 else pa.float64(), pa.bool_(), pa.bool_(), pa.int64(), pa.string()]
        return pa.table([pa.array(np.concatenate(c), t) for c, t in zip(zip(*cols, strict=True), kinds, strict=True)], names=["row", "superstep", "id", "dist", "active", "due", "degree", "note"])

    return kernel
