"""A superstep costs what it uses: what is queued, held back, joined and solved of larger graphs."""

import numpy as np
import pyarrow as pa

from quotapath import queries
from quotapath.graph import WeightedGraph
from quotapath.operators import baselines, kernels, quota
from quotapath.plans import superstep
from quotapath.plans.stages import Stages
from quotapath.sources import generators

SF = "/root/testdata/sf0.001"


def _ring(n, value=np.dtype(np.int64)):
    """One part that has every other vertex of a ring, so half of its edges leave it."""
    src = np.repeat(np.arange(n), 2)
    dst = np.stack((np.arange(n) + 1, np.arange(n) - 1), 1).ravel() % n
    edges = pa.table({"src": src, "dst": dst, "w": np.ones(2 * n, np.int64), "dst_part": (dst % 4 == 0).astype(np.int32)})
    return kernels.Adjacency(kernels.pack([0, 1], value)((pa.scalar(0),), edges, pa.table({"id": np.arange(n)})), value)


def test_a_small_quota_queues_few_vertices():
    phase = kernels.LocalPhase(_ring(4000), "bucket")
    phase.receive(np.arange(4000), np.arange(4000))
    pushed, push = [], phase.queue.push
    phase.queue.push = lambda d, v: (pushed.append(v), push(d, v))
    phase.run(8, False)
    assert phase.used == 8 and len(pushed) < 100


def test_no_quota_for_buckets_alone(spark, monkeypatch):
    def no(*_, **__):
        raise AssertionError("only buckets are asked for")

    monkeypatch.setattr(quota, "sssp", no)
    assert queries.QUERIES["overhead_phase_rmat2"](spark, SF).count()


def test_small_reach_in_a_large_graph_is_solved_in_one_task(spark, monkeypatch):
    """Supersteps after the last new vertex are no Spark jobs, and are the same ones."""
    one = generators.rmat(spark, 6, 2)
    far = one.selectExpr("src + 1000 AS src", "dst + 1000 AS dst", "w")
    graph = WeightedGraph.from_edges(one.union(far)).stored(Stages(spark, "two"))
    s = WeightedGraph.from_edges(one).busiest()
    want = baselines.chaotic(graph, s)
    monkeypatch.setattr(superstep, "ONE_TASK_EDGES", graph.edge_count - 1)
    ran, write = [], Stages.write
    monkeypatch.setattr(Stages, "write", lambda self, df, name, *a, **k: (ran.append(name), write(self, df, name, *a, **k))[1])
    got = baselines.chaotic(graph, s)
    assert {tuple(r) for r in got.dist.collect()} == {tuple(r) for r in want.dist.collect()}
    assert (got.metrics.steps, got.metrics.syncs, got.metrics.relaxations) == (want.metrics.steps, want.metrics.syncs, want.metrics.relaxations)
    assert "supersteps" in ran and ran.count("state") < got.metrics.syncs
