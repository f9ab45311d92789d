"""Measures of work, synchronisation, coverage and balance."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ids import running
from ..graph import WeightedGraph
from ..plans import superstep
from ..plans.superstep import SsspResult
from . import repair
from . import tree as trees


def minimum_work(graph: WeightedGraph, dist: DataFrame) -> int:
    """Relaxations of Dijkstra: each reached vertex once, all of its edges."""
    return dist.select("id").join(graph.degrees, "id").agg(F.coalesce(F.sum("degree"), F.lit(0))).first()[0]


def work(result: SsspResult) -> int:
    """Edges relaxed, and edges that a pull test looked at and skipped: both are looked at once for it."""
    return result.metrics.relaxations + result.metrics.skipped


def overhead(result: SsspResult) -> float:
    """(R - R_min) / R_min."""
    least = minimum_work(result.graph, result.dist)
    return (work(result) - least) / least if least else 0.0


def excess(result: SsspResult) -> int:
    return work(result) - minimum_work(result.graph, result.dist)


def degree_distance(graph: WeightedGraph, dist: DataFrame, bin_width: int = 1) -> DataFrame:
    """``(x, y)``: edges of the vertices at each distance (or bin of distances, by its lower end)."""
    return dist.join(graph.degrees, "id").groupBy((F.floor(F.col("dist") / bin_width) * bin_width).cast("long").alias("x")).agg(F.sum("degree").alias("y"))


def distribution_shape(y: DataFrame) -> DataFrame:
    """Mean, spread, skewness and kurtosis of a distribution ``(x, y)``."""
    m = y.agg(F.sum("y").alias("n"), (F.sum(F.col("x") * F.col("y")) / F.sum("y")).alias("mean"))
    c = y.crossJoin(F.broadcast(m)).withColumn("c", F.col("x") - F.col("mean"))  # one row
    s = c.agg(F.max("mean").alias("mean"), *((F.sum(F.pow("c", F.lit(k)) * F.col("y")) / F.max("n")).alias(f"m{k}") for k in (2, 3, 4)))
    return s.select("mean", F.sqrt("m2").alias("deviation"), (F.col("m3") / F.pow("m2", F.lit(1.5))).alias("skewness"), (F.col("m4") / F.pow("m2", F.lit(2)) - 3).alias("kurtosis"))


def cumulative(values: DataFrame, column: str) -> DataFrame:
    """``(x, n, share)``: how many values are x or less."""
    kind = "double" if values.schema[column].dataType.simpleString().startswith(("double", "float", "decimal")) else "long"
    counts = values.where(F.col(column).isNotNull()).groupBy(F.col(column).cast(kind).alias("x")).agg(F.count("*").alias("k"))
    summed = running(counts, ["x"], "k", "n")
    total = summed.agg(F.max("n")).first()[0] or 1
    return summed.select("x", "n", (F.col("n") / F.lit(total)).alias("share"))


def che(graph: WeightedGraph, tree: DataFrame) -> DataFrame:
    """Share of the vertices whose heaviest edge is x or lighter."""
    return cumulative(trees.heaviest_edge(graph, tree), "he")


def cew(graph: WeightedGraph) -> DataFrame:
    """Share of the edges of weight x or less."""
    return cumulative(graph.undirected, "w")


def core_ratio(graph: WeightedGraph, threshold, inclusive: bool = False) -> DataFrame:
    light = F.col("w") <= threshold if inclusive else F.col("w") < threshold
    return graph.undirected.agg(F.count("*").alias("edges"), F.coalesce(F.sum(light.cast("long")), F.lit(0)).alias("light"))


def phase_one_coverage(first: DataFrame, final: DataFrame) -> DataFrame:
    """Vertices whose distance is final after phase one."""
    a = first.select("id", F.col("dist").alias("_d"))
    return final.select("id", "dist").join(a, "id", "left").agg(F.count("*").alias("vertices"), F.coalesce(F.sum((F.col("_d") == F.col("dist")).cast("long")), F.lit(0)).alias("final"))


def pull_rate(rest: DataFrame, dist: DataFrame) -> DataFrame:
    """How many of the remaining edges pass the pull test."""
    passed = repair.pulled(rest, dist).agg(F.count("*").alias("passed"))
    return rest.agg(F.count("*").alias("edges")).crossJoin(passed)  # one row each


def premature(trace: DataFrame, dist: DataFrame) -> DataFrame:
    """Relaxations of a vertex at more than its final distance."""
    return trace.join(dist.select("id", F.col("dist").alias("d_final")), "id").where("d_used > d_final")


def culprits(trace: DataFrame, tree: DataFrame) -> DataFrame:
    """For each premature relaxation, the first vertex of the final path that had its final distance (or had it
    under way) but was not relaxed with it before.  ``in_flight``: it got it in the same superstep or later.

    A vertex is relaxed with its final distance once; path vertices that were so before the relaxation
    are done, the first other one is the culprit.  Before: in an earlier superstep, or earlier (``seq``) in the same
    one on the same part.  Passes over heavy edges are at final distances only: they are left out.

    Traces and trees of up to ``superstep.ONE_TASK_EDGES`` rows together are looked at in one task, by jumps towards the root; of
    larger ones each path is written out.
    """
    if "kind" in trace.columns:
        trace = trace.where("kind <> 'heavy'")
    kinds = [df.schema[c].dataType.simpleString() for df, c in ((trace, "d_used"), (tree, "dist"))]
    if all(k in ("bigint", "double") for k in kinds) and trace.count() + tree.count() <= superstep.ONE_TASK_EDGES:
        all_ = F.lit(0).alias("_all")
        rows = trace.select("superstep", "part", "seq", "id", "d_used", "degree").groupBy(all_).cogroup(tree.select("id", "dist", "parent").groupBy(all_))
        return rows.applyInArrow(_culprits, f"superstep int, id long, d_used {kinds[0]}, degree long, culprit long, in_flight boolean, x {kinds[1]}")
    early = premature(trace, tree)
    at = F.min(F.struct("superstep", "part", "seq"))
    done = trace.join(tree.select("id", F.col("dist").alias("d_final")), "id").where("d_used = d_final").groupBy(F.col("id").alias("on")).agg(at.alias("at"))
    done = done.select("on", F.col("at.superstep").alias("done_at"), F.col("at.part").alias("done_part"), F.col("at.seq").alias("done_seq"))
    way = trees.paths(tree)
    steps = early.join(way, "id").select("superstep", "part", "seq", "id", "d_used", "degree", F.posexplode("path").alias("place", "on"))
    late = steps.join(done, "on", "left").where("done_at is null or done_at > superstep or (done_at = superstep and not (done_part = part and done_seq < seq))")
    first = late.groupBy("superstep", "part", "seq", "id", "d_used").agg(F.min(F.struct("place", "on", "done_at")).alias("c"), F.max("degree").alias("degree"))
    d = tree.select(F.col("id").alias("culprit"), F.col("dist").alias("x"))
    return first.select("superstep", "id", "d_used", "degree", F.col("c.on").alias("culprit"), (F.col("c.done_at") > F.col("superstep")).alias("in_flight")).join(d, "culprit")


def _culprits(key, trace: pa.Table, tree: pa.Table) -> pa.Table:
    """``culprits`` in one task.  For the relaxations of one part, what is done has an order (superstep, then place in the part; on
    other parts after all places), so the first vertex of a path that comes too late is where the latest one so far first does."""
    ids = np.sort(tree.column("id").to_numpy())
    own = np.searchsorted(ids, tree.column("id").to_numpy())
    n, final, up = len(ids), np.empty(len(ids), tree.column("dist").to_numpy().dtype), np.arange(len(ids))
    final[own] = tree.column("dist").to_numpy()
    parent = tree.column("parent")
    has = parent.is_valid().to_numpy(zero_copy_only=False)
    up[own[has]] = np.searchsorted(ids, parent.drop_null().to_numpy())
    who = trace.column("id").to_numpy()
    at = np.minimum(np.searchsorted(ids, who), max(0, n - 1))
    known = ids[at] == who if n else np.zeros(len(who), bool)
    step, part, seq, used, degree = (trace.column(c).to_numpy()[known] for c in ("superstep", "part", "seq", "d_used", "degree"))
    at, step, seq = at[known], step.astype(np.int64), seq.astype(np.int64)
    # When each vertex was first relaxed with its final distance; never: after all.
    never, late = np.iinfo(np.int64).max, (1 << 32) - 1
    done_at, done_part, done_seq = np.full(n, -1, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
    right = np.flatnonzero(used == final[at])
    right = right[np.lexsort((seq[right], part[right], step[right]))[::-1]]  # the first one is written last
    done_at[at[right]], done_part[at[right]], done_seq[at[right]] = step[right], part[right], seq[right]
    jumps = [up]
    while len(jumps) < 64 and not np.array_equal(nxt := jumps[-1][jumps[-1]], jumps[-1]):
        jumps.append(nxt)
    cols: list[tuple] = [(np.zeros(0, np.int64),) * 2]
    for p in np.unique(part):
        early = np.flatnonzero((part == p) & (used > final[at]))
        order = np.where(done_at < 0, never, (done_at << 32) + np.where(done_part == p, done_seq, late))
        for j in jumps:  # the latest one on the way from the root
            order = np.maximum(order, order[j])
        limit, v = (step[early] << 32) + seq[early], at[early]
        some = order[v] >= limit
        early, limit, v = early[some], limit[some], v[some]
        for j in reversed(jumps):
            higher = order[j[v]] >= limit
            v = np.where(higher, j[v], v)
        cols.append((early, v))
    early, v = (np.concatenate(c) for c in zip(*cols, strict=True))
    flight = pa.array(done_at[v] > step[early], mask=done_at[v] < 0)
    arrays = [pa.array(step[early].astype(np.int32)), pa.array(ids[at[early]]), pa.array(used[early]), pa.array(degree[early].astype(np.int64)), pa.array(ids[v]), flight, pa.array(final[v])]
    return pa.table(arrays, names=["superstep", "id", "d_used", "degree", "culprit", "in_flight", "x"])


def overhead_distribution(trace: DataFrame, tree: DataFrame, bin_width: int = 1) -> DataFrame:
    """``(x, y)``: premature edge relaxations by the final distance of their culprit."""
    return culprits(trace, tree).groupBy((F.floor(F.col("x") / bin_width) * bin_width).cast("long").alias("x")).agg(F.sum("degree").alias("y"))


def overhead_phase(distribution: DataFrame, delta: int, slots: int = 8) -> DataFrame:
    """Where in a bucket of width ``delta`` the excess arises: by the place of x in its bucket."""
    return distribution.groupBy(F.floor(F.pmod("x", F.lit(delta)) * slots / delta).cast("long").alias("slot")).agg(F.sum("y").alias("y"))


def part_balance(part_stats: DataFrame) -> DataFrame:
    """Relaxations of each part over a run."""
    return part_stats.groupBy("part").agg(F.sum("relaxations").alias("relaxations"), F.sum("remote").alias("remote"), F.max("sent").alias("most_sent"))


def distinct_distances(dist: DataFrame) -> DataFrame:
    return dist.agg(F.countDistinct("dist").alias("waves"))


def degree_skew(graph: WeightedGraph) -> DataFrame:
    """Vertices, most edges of one, mean, and the edges of the busiest hundredth."""
    d = graph.degrees
    cut = d.agg(F.expr("percentile(degree, 0.99)")).first()[0] or 0
    return d.agg(F.count("*").alias("vertices"), F.max("degree").alias("max_degree"), F.avg("degree").alias("mean_degree"), F.sum(F.when(F.col("degree") > cut, F.col("degree")).otherwise(0)).alias("top_edges"))


def received_bound(result: SsspResult, quota: int) -> DataFrame:
    """One row: the most messages that a part received in a superstep, and that as a share of the quota."""
    most = F.coalesce(F.max("received"), F.lit(0))
    return result.metrics.received.agg(most.alias("most_received"), (most / F.lit(quota)).alias("share_of_quota"))


def balance_ratio(part_stats: DataFrame) -> DataFrame:
    """One row: relaxations of the busiest part over the mean, summed over the run, and the worst superstep's."""
    total = part_stats.groupBy("part").agg(F.sum("relaxations").alias("r")).agg((F.max("r") / F.avg("r")).alias("run_ratio"))
    step = part_stats.groupBy("superstep").agg(F.max("relaxations").alias("m"), F.avg("relaxations").alias("a")).where("a > 0").agg(F.max(F.col("m") / F.col("a")).alias("worst_step_ratio"))
    return total.crossJoin(step)  # one row each


def speedups(seconds: DataFrame) -> DataFrame:
    """``(method, cores, seconds, teps)`` -> speed-up over the method's fewest cores, efficiency, and rate a core."""
    base = seconds.groupBy("method").agg(F.min_by("seconds", "cores").alias("_s"), F.min("cores").alias("_c"))
    gain = F.col("_s") / F.col("seconds")
    return seconds.join(base, "method").select("method", "cores", "seconds", gain.alias("speedup"), (gain * F.col("_c") / F.col("cores")).alias("efficiency"), (F.col("teps") / F.col("cores")).alias("teps_a_core"))


def mean_teps(results: list[SsspResult]) -> float:
    """Mean rate over sources: existing edges over each run's seconds."""
    edges = results[0].graph.undirected.count()
    return sum(edges / r.metrics.seconds for r in results) / len(results)


def teps(graph: WeightedGraph, seconds: float) -> float:
    """Existing edges a second, however often each was relaxed."""
    return graph.undirected.count() / seconds if seconds else float("inf")
