"""Small graphs have their supersteps in one task: the same ones, with the same counts, traces and culprits."""

import pytest

from quotapath.graph import WeightedGraph
from quotapath.operators import baselines, layout, metrics, prune, quota
from quotapath.operators import tree as trees
from quotapath.plans import superstep
from quotapath.plans.stages import Stages
from quotapath.sources import generators


@pytest.fixture(scope="module")
def graphs(spark):
    small, power = (WeightedGraph.from_edges(generators.rmat(spark, k, 2)).stored(Stages(spark, "power")) for k in (4, 6))
    return {"small": small, "power": power, "long": WeightedGraph.from_edges(generators.grid(spark, 3, 30)).stored(Stages(spark, "long"))}


def _rows(df):
    return sorted((tuple(r) for r in df.select(*sorted(df.columns)).collect()), key=repr)


RUNS = {
    "quota": ("long", lambda g, s: quota.sssp(g, s, quota=16, parts=4, trace=True)),
    "capped": ("power", lambda g, s: quota.sssp(g, s, quota=32, parts=4, send_cap=0.5, trace=True)),
    "split": ("power", lambda g, s: quota.sssp(g, s, quota=32, parts=4, split_threshold=12, trace=True)),
    "alone": ("power", lambda g, s: quota.sssp(g, s, quota=32, parts=1)),
    "near": ("power", lambda g, s: quota.sssp(g, s, quota=8, parts=2, max_dist=40)),
    "chaotic": ("power", lambda g, s: baselines.chaotic(g, s, trace=True)),
    "delta": ("power", lambda g, s: baselines.delta_stepping(g, s, 64, trace=True)),
    "widths": ("power", lambda g, s: baselines.delta_stepping(g, s, 64, schedule=[(0, 32), (128, 256)])),
    "waves": ("power", baselines.dijkstra_waves),
    "rounds": ("power", lambda g, s: baselines.bellman_ford(g, s, early_stop=True)),
}


@pytest.mark.parametrize("name", list(RUNS))
def test_one_task_does_the_same(graphs, monkeypatch, name):
    graph, make = graphs[RUNS[name][0]], RUNS[name][1]
    s = graph.busiest()
    one = make(graph, s)
    monkeypatch.setattr(superstep, "ONE_TASK_EDGES", 0)
    many = make(graph, s)
    assert _rows(one.dist) == _rows(many.dist)
    assert (one.metrics.relaxations, one.metrics.syncs, one.metrics.steps) == (many.metrics.relaxations, many.metrics.syncs, many.metrics.steps)
    for part in ("trace", "part_stats", "received"):
        a, b = getattr(one.metrics, part), getattr(many.metrics, part)
        assert (a is None) == (b is None)
        if a is not None:
            assert _rows(a) == _rows(b)
    if one.metrics.trace is not None and name != "split":
        t = trees.build(graph, s)
        monkeypatch.undo()
        trace = one.metrics.trace
        told = metrics.culprits(trace, t)
        found = _rows(told)
        monkeypatch.setattr(superstep, "ONE_TASK_EDGES", 0)
        assert found == _rows(metrics.culprits(trace, t)) and found


def test_supersteps_of_a_small_graph_are_no_jobs(spark, graphs):
    """Several times the supersteps, and no more jobs."""
    plan, tracker, used = layout.build(graphs["long"], 2), spark.sparkContext.statusTracker(), []
    for q in (1, 64):
        spark.sparkContext.setJobGroup(f"quota {q}", "")
        r = quota.sssp(graphs["long"], 0, quota=q, layout=plan)
        used.append((r.metrics.syncs, len(tracker.getJobIdsForGroup(f"quota {q}"))))
    assert used[0][0] > 4 * used[1][0] and used[0][1] == used[1][1]
    spark.sparkContext.setJobGroup("rest", "")


def test_rounds_of_pruning_at_once(graphs, monkeypatch):
    one = prune.run(graphs["small"], until_stable=True, quiet=2)
    monkeypatch.setattr(prune, "_small", lambda *_: False)
    many = prune.run(graphs["small"], until_stable=True, quiet=2)
    assert one.stats == many.stats and sum(one.stats["found"]) > 0
    assert _rows(one.useless) == _rows(many.useless) and _rows(one.graph.edges) == _rows(many.graph.edges)
