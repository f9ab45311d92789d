"""What made queries slow or partial on larger tables."""

import pytest

from quotapath import queries, workloads
from quotapath.operators import apps, baselines, quota
from quotapath.plans.stages import Stages

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def custpart(spark):
    return workloads.graph(spark, SF, "custpart").stored(Stages(spark, "custpart"))


def test_sources_share_the_supersteps(custpart):
    sources = custpart.sample_sources(2)
    both = baselines.chaotic(custpart, sources)
    one = [baselines.chaotic(custpart, s) for s in sources]
    assert {tuple(r) for r in both.dist.collect()} == {tuple(r) for r in one[0].dist.union(one[1].dist).collect()}
    assert both.metrics.syncs == max(r.metrics.syncs for r in one)
    with pytest.raises(ValueError, match="not in the graph"):
        baselines.chaotic(custpart, [sources[0], -5])


def _no_quota(*_, **__):
    raise AssertionError("its supersteps follow the number of edges")


def test_betweenness_takes_no_quota(spark, monkeypatch):
    monkeypatch.setattr(quota, "sssp", _no_quota)
    g = workloads.graph(spark, "", "toy").stored(Stages(spark, "toy"))
    assert {r["id"]: r["score"] for r in apps.betweenness(g).collect()} == {0: 7.0, 1: 11.0, 2: 0.0, 3: 11.0, 4: 7.0, 5: 0.0}


@pytest.mark.parametrize("name", ["certificate_custpart", "degdist_custpart", "distinct_distances_custpart"])
def test_measures_take_no_quota(spark, monkeypatch, name):
    monkeypatch.setattr(quota, "sssp", _no_quota)
    assert queries.QUERIES[name](spark, SF).count()


@pytest.mark.parametrize("name", ["core_ratio_rmat2", "degree_skew_rmat2", "edges_common", "edges_left_over", "edges_toy", "rmat1_edges", "rmat2_edges"])
def test_generated_edges_are_drawn_from_a_table(spark, name):
    import duckdb

    got = queries.QUERIES[name](spark, SF)
    assert any(f.endswith(("/part.parquet", "/lineitem.parquet")) for f in got.inputFiles())
    con = duckdb.connect()
    for t in ("part", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.sql(queries.ORACLE_SQL[name])
    at = [want.columns.index(c) for c in got.columns]
    assert sorted(map(tuple, got.collect())) == sorted(tuple(r[i] for i in at) for r in want.fetchall())


def test_nearest_vectors_by_blocks(spark, tmp_path, monkeypatch):
    """Every 50th vector against all, by brute force; with copies, a zero and a null, over several blocks."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.parquet as pq

    rows = np.random.default_rng(3).integers(-4, 5, (230, 6)).astype(np.float32)
    rows[10:25] = rows[100]  # copies tie, so ids decide
    rows[7] = 0
    vectors = [None if i == 9 else r.tolist() for i, r in enumerate(rows)]
    pq.write_table(pa.table({"vec_id": pa.array(range(230), pa.int64()), "embedding": pa.array(vectors, pa.list_(pa.float32()))}), tmp_path / "embeddings.parquet")
    monkeypatch.setattr(workloads, "KNN_BLOCK", 40)
    unit = rows.astype(float) / np.maximum(np.sqrt((rows.astype(float) ** 2).sum(1)), 1e-9)[:, None]
    cos = np.round(unit @ unit.T, 9)
    want = {(s, d) for s in range(0, 230, 50) for d in sorted((d for d in range(230) if d not in (s, 7, 9)), key=lambda d: (-cos[s, d], d))[:4]}
    assert {(r["src"], r["dst"]) for r in workloads.knn(spark, str(tmp_path)).collect()} == want


def test_every_vector_has_its_neighbours(spark, tmp_path, monkeypatch):
    """``sssp_float_knn`` asked every 50th one only: against brute force, over several blocks and groups."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.parquet as pq

    rows = np.random.default_rng(5).normal(size=(130, 6)).astype(np.float32)
    rows[20:40] = rows[90]  # copies tie, so ids decide
    pq.write_table(pa.table({"vec_id": pa.array(range(130), pa.int64()), "embedding": pa.array(rows.tolist(), pa.list_(pa.float32()))}), tmp_path / "embeddings.parquet")
    monkeypatch.setattr(workloads, "KNN_BLOCK", 16)
    monkeypatch.setattr(workloads, "KNN_GROUP", 3)
    unit = rows.astype(float) / np.sqrt((rows.astype(float) ** 2).sum(1))[:, None]
    cos = np.round(unit @ unit.T, 9)
    near = {s: sorted((d for d in range(130) if d != s), key=lambda d: (-cos[s, d], d))[:4] for s in range(130)}
    assert {(r["src"], r["dst"]) for r in workloads.knn(spark, str(tmp_path), every=1).collect()} == {(s, d) for s in near for d in near[s]}
    edges = {(min(s, d), max(s, d)): 1 - cos[s, d] for s in near for d in near[s]}
    ends = [v for e in edges for v in e]
    source = min(set(ends), key=lambda v: (-ends.count(v), v))
    want = {source: 0.0}
    while True:
        lower = [(v, want[u] + w) for (a, b), w in edges.items() for u, v in ((a, b), (b, a)) if u in want and want[u] + w < want.get(v, np.inf) - 1e-12]
        if not lower:
            break
        for v, d in lower:
            want[v] = min(d, want.get(v, np.inf))
    got = {r["id"]: r["dist"] for r in queries.QUERIES["sssp_float_knn"](spark, str(tmp_path)).collect()}
    assert got == pytest.approx({v: round(d, 6) for v, d in want.items()}, abs=2e-6)


def test_common_edges_do_not_pass_the_driver(spark):
    """The join of ``intersect`` broadcast a side that looked as small as the keys it was drawn from."""
    assert "Broadcast" not in queries.QUERIES["edges_common"](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_numbers_are_hashed_many_at_once():
    import hashlib

    import numpy as np

    from quotapath.sources import generators

    n = np.array([0, 7, 10, 99, 100, 123456, 10**9, 10**12 - 1, 10**17 + 3, 10**18, 2**63 - 1, -1, -987654321])
    tails = [f"-{level}-7".encode() for level in (0, 9, 10, 29)]
    want = [[int.from_bytes(hashlib.md5(b"%d%s" % (x, t)).digest()[:4]) for x in n.tolist()] for t in tails]
    assert generators._hashed(n, tails).tolist() == want


def test_edges_of_generated_graphs_are_hashed_once(spark):
    """As columns, the filter on loops hashed every bit of an edge again."""
    from quotapath.graph import WeightedGraph
    from quotapath.sources import generators

    plan = WeightedGraph.from_edges(generators.rmat(spark, 6, 2), validate=False).edges._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("md5") <= 2  # of the weight only
