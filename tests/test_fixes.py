"""Fractional weights, ids below zero, sources outside a core, work that adds up, and long paths."""

import random
import time

import pytest
from pyspark.sql import functions as F

from quotapath import WeightedGraph
from quotapath.graph import InvalidGraph
from quotapath.operators import baselines, check, extract, layout, metrics, prune, quota
from quotapath.operators import tree as trees
from quotapath.plans.stages import Stages
from quotapath.sources import generators

from .test_engine import EDGES, found, random_edges, solve

FRACTIONAL = "src long, dst long, w double"


@pytest.mark.parametrize("method", ["root", "paths", "descent", "lifting"])
def test_fractional_pruning_keeps_all_distances(spark, method):
    triangle = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 0.9), (1, 2, 0.9), (0, 2, 1.5)], FRACTIONAL), integer=False)
    assert prune.run(triangle, 0, method=method).useless.count() == 0
    flat = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 0.9), (1, 2, 0.9), (0, 2, 1.8), (0, 3, 9.5)], FRACTIONAL), integer=False)
    assert prune.run(flat, 0, method=method).useless.count() == 0
    rng = random.Random(8)
    edges = [(a, b, round(rng.random() * 2, 3)) for a, b, _ in random_edges(3)]
    g = WeightedGraph.from_edges(spark.createDataFrame(edges, FRACTIONAL), integer=False).stored(Stages(spark, "f"))
    out = prune.run(g, 0, method=method)
    kept = [tuple(r) for r in out.graph.undirected.collect()]
    assert method == "root" or out.stats["useless"]
    for s in (0, 5, 11):
        want = solve(edges, s)
        assert solve(kept, s) == pytest.approx(want) and set(solve(kept, s)) == set(want)


def test_fractional_trees_and_curves(spark):
    g = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 0.5), (1, 2, 0.25), (0, 2, 1.5)], FRACTIONAL), integer=False)
    t = trees.build(g, 0)
    assert {r["id"]: (r["dist"], r["hops"], r["parent"]) for r in t.collect()} == {0: (0.0, 0, None), 1: (0.5, 1, 0), 2: (0.75, 2, 1)}
    assert {r["id"]: r["he"] for r in trees.heaviest_edge(g, t).collect()} == {0: None, 1: 0.5, 2: 0.5}
    assert [(r["x"], r["n"]) for r in metrics.cew(g).orderBy("x").collect()] == [(0.25, 1), (0.5, 2), (1.5, 3)]
    with pytest.raises(InvalidGraph):
        trees.packed(g)
    with pytest.raises(OverflowError):
        trees.build(WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 1 << 43)], EDGES)), 0)


def test_ids_below_zero(spark):
    star = [(-1, i, 2) for i in range(-15, 15) if i != -1]
    g = WeightedGraph.from_edges(spark.createDataFrame(star, EDGES)).stored(Stages(spark, "star"))
    split, copies = layout.split_hubs(g, 5, 3)
    assert copies.join(g.vertices.withColumnRenamed("id", "copy"), "copy").count() == 0
    for source in (-1, -7):
        assert found(quota.sssp(g, source, quota=4, parts=3, split_threshold=5)) == solve(star, source)


def test_extraction_never_does_less_than_the_minimum(spark):
    g = WeightedGraph.from_edges(generators.rmat(spark, 7, 2), name="rmat").stored(Stages(spark, "rmat"))
    s = g.busiest()
    want = found(baselines.chaotic(g, s))
    made = extract.prepare(g, 48, parts=3)
    for prepared in (None, made):
        r = extract.sssp(g, s, 48, prepared=prepared, quota=256, **({} if prepared else {"parts": 3}))
        assert found(r) == want and r.metrics.skipped > 0 and metrics.overhead(r) >= 0
    no_test = extract.sssp(g, s, 48, pull_test=False, prepared=made, quota=256)
    assert found(no_test) == want and no_test.metrics.skipped == 0 and no_test.metrics.relaxations > r.metrics.relaxations


def test_source_outside_the_core(spark):
    edges = [(0, 1, 50), (1, 2, 60), (1, 3, 2), (3, 4, 3), (4, 5, 1), (2, 5, 4), (5, 6, 70), (7, 8, 1)]
    g = WeightedGraph.from_edges(spark.createDataFrame(edges, EDGES))
    for base, options in (("quota", {"quota": 2, "parts": 2}), ("delta", {"delta": 2}), ("chaotic", {})):
        light, _ = extract.core(g, 10)
        first = extract.phase_one(g, light, 0, base, **options)
        assert found(first)[0] == 0 and found(first)[1] == 50
        assert found(extract.sssp(g, 0, 10, base, **options)) == solve(edges, 0)
    lonely = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 50), (2, 3, 1)], EDGES))
    assert found(extract.sssp(lonely, 0, 10, quota=2, parts=2)) == {0: 0, 1: 50}


def test_threshold_needs_both_curves(spark):
    che = spark.createDataFrame([(4, 50, 0.5), (9, 90, 0.9), (20, 100, 1.0)], "x long, n long, share double")
    even = spark.createDataFrame([(5, 1, 0.1), (9, 2, 0.2), (20, 9, 1.0)], "x long, n long, share double")
    assert extract.pick_threshold(che, even) == 10
    heavy = spark.createDataFrame([(5, 9, 0.95), (20, 10, 1.0)], "x long, n long, share double")
    assert extract.pick_threshold(che, heavy) is None
    assert extract.pick_threshold(che, even, 2.0) is None


@pytest.mark.parametrize("seed", [1, 2])
def test_overhead_distribution_sums_to_the_excess(spark, seed):
    """On one component, every premature relaxation has one culprit: the distribution adds up to R - R_min."""
    rng = random.Random(seed)
    edges = [(i, rng.randrange(i), rng.randrange(1, 40)) for i in range(1, 50)] + [(rng.randrange(50), rng.randrange(50), rng.randrange(1, 40)) for _ in range(160)]
    g = WeightedGraph.from_edges(spark.createDataFrame(edges, EDGES)).stored(Stages(spark, "sum"))
    t = trees.build(g, 0)
    runs = [quota.sssp(g, 0, quota=1 << 10, parts=3, trace=True), baselines.chaotic(g, 0, trace=True), baselines.delta_stepping(g, 0, 12, heavy_split=False, trace=True)]
    for r in runs:
        assert metrics.excess(r) == sum(x["y"] for x in metrics.overhead_distribution(r.metrics.trace, t).collect()) > 0
    split = baselines.delta_stepping(g, 0, 12, trace=True)
    assert metrics.excess(split) == sum(x["y"] for x in metrics.overhead_distribution(split.metrics.trace, t).collect())
    late = metrics.culprits(runs[0].metrics.trace, t).alias("c")
    done = runs[0].metrics.trace.join(t.select("id", F.col("dist").alias("final")), "id").where("d_used = final").select(F.col("id").alias("culprit"), F.col("superstep").alias("at"))
    assert late.join(done, "culprit").where("at < superstep").count() == 0


def test_parts_get_no_more_than_the_bound(spark):
    g = WeightedGraph.from_edges(generators.rmat(spark, 7, 1)).stored(Stages(spark, "rmat"))
    r = quota.sssp(g, g.busiest(), quota=64, parts=3, trace=True)
    row = metrics.received_bound(r, 64).first()
    assert 0 < row["most_received"] and row["share_of_quota"] <= 1.25
    ratio = metrics.balance_ratio(r.metrics.part_stats).first()
    assert 1 <= ratio["run_ratio"] <= 3 and ratio["worst_step_ratio"] >= 1


def test_long_path_with_a_finite_quota(spark):
    """Ten thousand vertices in a row: what a superstep costs does not grow with the graph."""
    g = WeightedGraph.from_edges(generators.path(spark, 10_000), validate=False).stored(Stages(spark, "path"))
    plan = layout.build(g, 3, "block")
    began = time.time()
    r = quota.sssp(g, 0, quota=1 << 10, layout=plan)
    assert r.dist.count() == 10_000 and tuple(check.certificate(g, r.dist).first())[1:] == (0, 0)
    assert r.metrics.syncs < 40 and time.time() - began < 120


def test_speedups(spark):
    runs = spark.createDataFrame([("quota", 1, 8.0, 100.0), ("quota", 4, 2.5, 320.0), ("delta", 1, 9.0, 90.0)], "method string, cores int, seconds double, teps double")
    got = {(r["method"], r["cores"]): (r["speedup"], r["efficiency"], r["teps_a_core"]) for r in metrics.speedups(runs).collect()}
    assert got == {("quota", 1): (1.0, 1.0, 100.0), ("quota", 4): (3.2, 0.8, 80.0), ("delta", 1): (1.0, 1.0, 90.0)}
