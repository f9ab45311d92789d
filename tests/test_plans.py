"""Tuning, engine shares, parameter tables and the SQL surface."""

import pytest

from quotapath import WeightedGraph
from quotapath.operators import extract, metrics, quota
from quotapath.plans import pipeline
from quotapath.plans.stages import Stages
from quotapath.sources import generators, tables


@pytest.fixture(scope="module")
def graph(spark):
    return WeightedGraph.from_edges(generators.rmat(spark, 6, 2), name="rmat").stored(Stages(spark, "rmat"))


def test_search(graph):
    s = graph.busiest()
    best, seen = pipeline.search_quota(graph, s, (16, 4096), "model", parts=3, alpha=1.0, beta=0.0)
    assert best == 4096 and seen[0]["syncs"] > seen[1]["syncs"]
    best, seen = pipeline.search_delta(graph, s, (16, 1 << 13), "model", alpha=0.0, beta=1.0)
    assert best == min(seen, key=lambda r: r["relaxations"])["value"]
    assert pipeline.model(100, 5, 2.0, 0.5, 10) == 15.0


def test_shares_follow_the_number_of_sources(graph):
    out = pipeline.run(graph, graph.sample_sources(2), ("prune",), parts=3)
    one, many = out.shares(1), out.shares(1024)
    assert abs(sum(one.values()) - 1) < 1e-9 and one["solve"] < many["solve"]
    assert {r.metrics.syncs > 0 for r in out.results} == {True}
    with pytest.raises(ValueError):
        pipeline.run(graph, [0], ("other",))


def test_parameter_table_and_threshold(graph, spark):
    s = graph.busiest()
    row = pipeline.parameter_table(graph, s, 512, 32, 48, 3).first()
    assert row["quota_overhead"] >= 0 and row["delta_overhead"] >= 0 and 0 < row["core_ratio"] < 0.3 and 0 < row["pruned"] < 1
    from quotapath.operators import tree

    x = extract.pick_threshold(metrics.che(graph, tree.build(graph, s)), metrics.cew(graph), 0.8)
    light, _ = extract.core(graph, x)
    cover = metrics.phase_one_coverage(extract.phase_one(graph, light, s).dist, quota.sssp(graph, s).dist).first()
    assert cover["final"] >= 0.8 * cover["vertices"] - 1


def test_rollup_and_view(graph, spark):
    runs = spark.createDataFrame([("g", "quota", 10, 2), ("g", "delta", 12, 5), ("h", "quota", 1, 1)], "graph string, method string, relaxations long, syncs int")
    total = [r for r in pipeline.rolled_up(runs).collect() if r["graph"] is None]
    assert [(r["runs"], r["relaxations"], r["syncs"]) for r in total] == [(3, 23, 8)]
    graph.register_views("t_")
    tables.sssp_view(spark, "t_edges", graph.busiest(), "t_out", "chaotic")
    assert spark.sql("SELECT count(*) FROM t_out WHERE dist = 0").first()[0] >= 1
