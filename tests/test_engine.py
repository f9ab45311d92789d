"""Hand-computed results on the six-vertex graph, and properties on random graphs."""

import heapq
import random

import pytest
from pyspark.sql import functions as F

from quotapath import WeightedGraph, workloads
from quotapath.graph import InvalidGraph
from quotapath.operators import apps, baselines, check, extract, layout, metrics, prune, quota, repair
from quotapath.operators import tree as trees
from quotapath.plans import pipeline
from quotapath.plans.stages import Stages
from quotapath.sources import generators, tables

EDGES = "src long, dst long, w long"
FINAL = {0: 0, 1: 1, 2: 2, 3: 4, 4: 5, 5: 6}


def solve(edges, source, directed=False):
    adj = {}
    for a, b, w in edges:
        adj.setdefault(a, []).append((b, w))
        if not directed:
            adj.setdefault(b, []).append((a, w))
    dist, heap = {source: 0}, [(0, source)]
    while heap:
        d, u = heapq.heappop(heap)
        if d > dist[u]:
            continue
        for v, w in adj.get(u, ()):
            if v not in dist or d + w < dist[v]:
                dist[v] = d + w
                heapq.heappush(heap, (d + w, v))
    return dist


def found(result, source=None):
    rows = result.dist if source is None else result.dist.where(F.col("source") == source)
    return {r["id"]: r["dist"] for r in rows.collect()}


@pytest.fixture(scope="module")
def toy(spark):
    return WeightedGraph.from_edges(workloads.toy(spark, ""), name="toy").stored(Stages(spark, "toy"))


def random_edges(seed, n=24, m=60, high=9):
    rng = random.Random(seed)
    return [(rng.randrange(n), rng.randrange(n), rng.randrange(high)) for _ in range(m)] + [(100, 101, 3), (101, 102, 0)]


@pytest.fixture(scope="module", params=[1])
def rand(request, spark):
    edges = random_edges(request.param)
    g = WeightedGraph.from_edges(spark.createDataFrame(edges, EDGES)).stored(Stages(spark, "rand"))
    return g, edges


@pytest.mark.parametrize(
    ("make", "work", "syncs"),
    [
        (lambda g: baselines.chaotic(g, 0), 19, 5),
        (lambda g: baselines.dijkstra_waves(g, 0), 14, 6),
        (lambda g: baselines.delta_stepping(g, 0, 3, heavy_split=False), 14, 5),
        (lambda g: baselines.delta_stepping(g, 0, 3), 14, 8),
        (lambda g: baselines.delta_stepping(g, 0, 1, heavy_split=False), 14, 6),
        (lambda g: baselines.delta_stepping(g, 0, None), 19, 5),
        (lambda g: baselines.bellman_ford(g, 0), 84, 6),
        (lambda g: baselines.dijkstra_local(g, 0), 14, 1),
        (lambda g: quota.sssp(g, 0, quota=4, parts=1), 14, 4),
        (lambda g: quota.sssp(g, 0, quota=3, parts=1), 14, 5),
        (lambda g: quota.sssp(g, 0, quota=None, parts=1), 14, 1),
    ],
)
def test_work_and_syncs_by_hand(toy, make, work, syncs):
    r = make(toy)
    assert found(r) == FINAL and (r.metrics.relaxations, r.metrics.syncs) == (work, syncs)


def test_two_parts_by_hand(spark, toy):
    owners = spark.createDataFrame([(v, int(v > 2), 0) for v in range(6)], "id long, part int, degree long")
    a, b = owners.select(F.col("id").alias("src"), "part"), owners.select(F.col("id").alias("dst"), F.col("part").alias("dst_part"))
    plan = layout.Layout(toy, owners, toy.edges.join(a, "src").join(b, "dst"), 2)
    for q, syncs in ((None, 3), (3, 6)):  # the last exchange learns that nothing is left
        r = quota.sssp(toy, 0, quota=q, layout=plan, send_cap=None)
        assert found(r) == FINAL and r.metrics.relaxations == 14 and r.metrics.syncs <= syncs
        assert all(s["busiest"] is None or q is None or s["busiest"] <= q for s in r.metrics.steps)


def test_measures_by_hand(toy):
    d = baselines.chaotic(toy, 0, trace=True)
    t = trees.build(toy, 0)
    assert {r["id"]: (r["dist"], r["hops"], r["parent"]) for r in t.collect()} == {0: (0, 0, None), 1: (1, 1, 0), 2: (2, 1, 0), 3: (4, 2, 1), 4: (5, 3, 3), 5: (6, 4, 4)}
    assert {(r["x"], r["y"]) for r in metrics.degree_distance(toy, d.dist).collect()} == {(0, 2), (1, 3), (2, 2), (4, 2), (5, 3), (6, 2)}
    assert metrics.minimum_work(toy, d.dist) == 14 and metrics.excess(d) == 5 and abs(metrics.overhead(d) - 5 / 14) < 1e-9
    assert {(r["x"], r["y"]) for r in metrics.overhead_distribution(d.metrics.trace, t).collect()} == {(4, 5)}
    assert {r["id"]: r["he"] for r in trees.heaviest_edge(toy, t).collect()} == {0: None, 1: 1, 2: 2, 3: 3, 4: 3, 5: 3}
    assert {(r["x"], r["n"]) for r in metrics.che(toy, t).collect()} == {(1, 1), (2, 2), (3, 5)}
    assert [r["id"] for r in trees.path_to(t, 5).orderBy("step").collect()] == [0, 1, 3, 4, 5]


def test_extraction_by_hand(toy):
    light, rest = extract.core(toy, 3)
    assert set(found(extract.phase_one(toy, light, 0))) == {0, 1, 2}
    assert found(extract.sssp(toy, 0, 3)) == FINAL
    light, rest = extract.core(toy, 4)
    first = extract.phase_one(toy, light, 0)
    assert found(first) == FINAL and repair.pulled(rest, first.dist).count() == 0
    assert extract.core(toy, 3, inclusive=True)[0].undirected.count() == 5


def test_pruning_by_hand(toy):
    for method in ("root", "paths", "descent", "lifting"):
        assert [tuple(r) for r in prune.run(toy, 0, method=method).useless.collect()] == [(1, 4, 8)]


@pytest.mark.parametrize(
    "make",
    [
        lambda g, s: baselines.chaotic(g, s),
        lambda g, s: baselines.delta_stepping(g, s, 4),
        lambda g, s: baselines.delta_stepping(g, s, 4, schedule=[(0, 2), (6, 5)]),
        lambda g, s: quota.sssp(g, s, quota=5, parts=3),
        lambda g, s: quota.sssp(g, s, quota=2, parts=3, send_cap=0.5, queue="heap"),
        lambda g, s: quota.sssp(g, s, quota=None, parts=4, queue="unordered", strategy="hash"),
        lambda g, s: quota.sssp(g, s, quota=6, parts=40),
        lambda g, s: quota.sssp(g, s, quota=7, parts=3, split_threshold=4),
        lambda g, s: quota.sssp(g, s, quota=8, parts=2, kernel="relational"),
        lambda g, s: extract.sssp(g, s, 3),
        lambda g, s: extract.sssp(g, s, 3, "delta", delta=4, pull_test=False),
        lambda g, s: pipeline.run(g, [s], ("prune", "extract"), threshold=3).results[0],
    ],
)
def test_methods_agree(rand, make):
    g, edges = rand
    r = make(g, 0)
    assert found(r) == solve(edges, 0)
    assert tuple(check.certificate(g, r.dist).first()) == (0, 0, 0)


def test_many_sources(rand):
    g, edges = rand
    for mode in ("batched", "sequential"):
        r = quota.multi(g, [0, 5, 100], mode, quota=9, parts=3)
        assert all(found(r, s) == solve(edges, s) for s in (0, 5, 100))


def test_pruning_keeps_all_distances(rand):
    g, edges = rand
    marked = {m: {(r[0], r[1]) for r in prune.run(g, 0, method=m).useless.collect()} for m in ("root", "paths", "descent", "lifting")}
    assert marked["root"] <= marked["paths"] == marked["descent"] == marked["lifting"]
    kept = [tuple(r) for r in prune.run(g, 0).graph.undirected.collect()]
    for s in range(0, 24, 4):
        assert solve(kept, s) == solve(edges, s)
    again = prune.run(prune.run(g, 0).graph, 0)
    assert again.stats["useless"] == 0


def test_trees(rand):
    g, edges = rand
    t = trees.build(g, 0)
    a = sorted(map(repr, t.select("id", "dist", "hops", "parent").collect()))
    d = baselines.chaotic(g, 0).dist
    assert sorted(map(repr, trees.from_dist(g, d, 0).collect())) == a
    rows = {r["id"]: r for r in t.collect()}
    for r in trees.paths(t).collect():
        p = r["path"]
        assert p[0] == 0 and p[-1] == r["id"] and len(p) == rows[r["id"]]["hops"] + 1


def test_layouts(rand):
    g, _ = rand
    for strategy in ("permuted", "block", "hash"):
        plan = layout.build(g, 4, strategy)
        assert plan.owners.count() == g.vertices.count() == plan.owners.select("id").distinct().count()
        assert plan.edges.count() == g.edges.count()
    sizes = [r["edges"] for r in layout.balance(layout.build(g, 4)).collect()]
    busiest = g.degrees.agg(F.max("degree")).first()[0]
    assert max(sizes) <= g.edges.count() / 4 + busiest
    split, copies = layout.split_hubs(g, 5, 3)
    assert split.degrees.where("id < 0").agg(F.max("degree")).first()[0] <= busiest
    assert copies.groupBy("id").count().where("count <> 3").count() == 0


def test_growth_and_shrinkage(rand, spark):
    g, edges = rand
    new = spark.createDataFrame([(0, 23, 1), (5, 100, 2), (7, 8, 0)], EDGES)
    d = baselines.chaotic(g, 0).dist
    g2, r = repair.insert_edges(g, new, d, 0)
    assert found(r) == solve(edges + [tuple(x) for x in new.collect()], 0)
    gone = g.undirected.where("(src + dst) % 3 = 0")
    left = {tuple(x) for x in g.undirected.collect()} - {tuple(x) for x in gone.collect()}
    _, r = repair.remove_edges(g, gone.select("src", "dst"), d, 0)
    assert found(r) == solve(left, 0)


def test_stops(rand):
    g, edges = rand
    want = solve(edges, 0)
    assert {r["id"]: r["dist"] for r in apps.within_radius(g, 0, 5, quota=4, parts=2).collect()} == {v: d for v, d in want.items() if d <= 5}
    far = max(want, key=lambda v: (want[v], v))
    assert apps.distance_to(g, 0, far, quota=4, parts=2).first()["dist"] == want[far]


def test_unreached_and_bad_input(spark, toy):
    g = WeightedGraph.from_edges(spark.createDataFrame([(1, 2, 3), (4, 5, 1), (6, 6, 2)], EDGES), vertices=spark.createDataFrame([(9,)], "id long"))
    assert {(r["id"], r["dist"]) for r in quota.sssp(g, 1, parts=2).with_unreached().collect()} == {(1, 0), (2, 3), (4, None), (5, None), (9, None)}
    assert found(baselines.chaotic(g, 9)) == {9: 0} == found(quota.sssp(g, 9, parts=2))
    for method in (baselines.chaotic, quota.sssp):
        with pytest.raises(ValueError):
            method(g, 77)
    for bad in ([(1, 2, -1)], [(1, 2, None)], [(None, 2, 1)]):
        with pytest.raises(InvalidGraph):
            WeightedGraph.from_edges(spark.createDataFrame(bad, EDGES))
    with pytest.raises(InvalidGraph):
        WeightedGraph.from_edges(spark.createDataFrame([(1, 2, 0.5)], "src long, dst long, w double"))
    with pytest.raises(ValueError):
        prune.run(WeightedGraph.from_edges(spark.createDataFrame([(1, 2, 1)], EDGES), directed=True), 1)


def test_fractional_weights(spark):
    g = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 0.5), (1, 2, 0.25), (0, 2, 1.5)], "src long, dst long, w double"), integer=False)
    assert found(quota.sssp(g, 0, queue="heap", parts=2)) == {0: 0.0, 1: 0.5, 2: 0.75} == found(baselines.chaotic(g, 0))


def test_generators_agree(spark, tmp_path):
    generators.register(spark)
    want = sorted(tuple(r) for r in generators.rmat(spark, 4, 1).collect())
    assert sorted(tuple(r) for r in spark.read.format("rmat").option("scale", 4).option("kind", 1).load().collect()) == want
    assert sorted(tuple(r) for r in spark.sql("SELECT * FROM rmat_edges(4, 1)").collect()) == want
    assert generators.grid(spark, 5, 4).count() == 31 and generators.complete(spark, 6).count() == 15
    assert generators.star(spark, 7).count() == 7 and generators.path(spark, 7).count() == 6
    (tmp_path / "g.txt").write_text("c comment\np sp 3 2\na 1 2 5\na 2 3 6\n")
    assert sorted(tuple(r) for r in tables.read_edges(spark, str(tmp_path / "g.txt"), "text").collect()) == [(1, 2, 5), (2, 3, 6)]
    tables.save_by_weight(spark.createDataFrame([(1, 2, 5), (2, 3, 60)], EDGES), str(tmp_path / "bands"), [10, 50])
    assert spark.read.parquet(str(tmp_path / "bands")).where("band = 0").count() == 1


def test_betweenness(toy):
    assert {r["id"]: r["score"] for r in apps.betweenness(toy).collect()} == {0: 7.0, 1: 11.0, 2: 0.0, 3: 11.0, 4: 7.0, 5: 0.0}


def test_work_falls_with_the_quota(spark):
    """Small quotas do nearly no excess work, larger ones need fewer exchanges until that is flat."""
    g = WeightedGraph.from_edges(generators.rmat(spark, 7, 2)).stored(Stages(spark, "rmat"))
    s = g.busiest()
    plan = layout.build(g, 4)
    runs = [quota.sssp(g, s, quota=q, layout=plan).metrics for q in (8, 64, 4096)]
    assert runs[0].relaxations <= runs[1].relaxations <= runs[2].relaxations
    assert runs[0].syncs > runs[1].syncs >= runs[2].syncs
    assert all(step["messages"] <= 4 * 4 * max(1, int(1.25 * 32 / 4)) for step in quota.sssp(g, s, quota=32, layout=plan).metrics.steps)


def test_pruning_goes_on_past_quiet_sources(spark):
    """Sources of a part without useless edges come first; the other part's edge is still found."""
    g = WeightedGraph.from_edges(spark.createDataFrame([(0, 1, 1), (1, 2, 1), (0, 2, 9), (3, 4, 1), (4, 5, 1)], EDGES))
    p = prune.run(g, until_stable=True, quiet=6)
    assert [tuple(r) for r in p.useless.collect()] == [(0, 2, 9)] and p.stats["rounds"] == 6


def test_tree_from_distances_is_whole_or_raises(spark):
    g = WeightedGraph.from_edges(spark.createDataFrame([(i, i + 1, 1) for i in range(5)], EDGES))
    d = spark.createDataFrame([(i, i) for i in range(6)], "id long, dist long")
    assert trees.from_dist(g, d, 0).count() == 6
    with pytest.raises(RuntimeError):
        trees.from_dist(g, d, 0, max_hops=3)
