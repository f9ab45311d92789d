"""Packed parts hold few bytes an edge, and many edges of one distance are relaxed as arrays with the same outcome."""

import heapq
import json

import numpy as np
import pyarrow as pa
import pytest

from quotapath.graph import WeightedGraph
from quotapath.operators import kernels, quota
from quotapath.plans import superstep
from quotapath.plans.stages import Stages
from quotapath.sources import generators

PARTS = 4


def _edges(seed, low, kind):
    rng = np.random.default_rng(seed)
    a, b = rng.integers(0, 200, 1500), rng.integers(0, 200, 1500) ** 2 // 200
    pairs = np.unique(np.minimum(a, b)[a != b] * 1000 + np.maximum(a, b)[a != b])
    return pairs // 1000, pairs % 1000, rng.integers(low, 40, len(pairs)).astype(kind)


def _packed(a, b, w, value):
    src, dst, w = np.concatenate((a, b)), np.concatenate((b, a)), np.concatenate((w, w))
    slots, tables = list(range(PARTS)), []
    for p in range(PARTS):
        own = src % PARTS == p
        edges = pa.table({"src": src[own], "dst": dst[own], "w": w[own], "dst_part": (dst[own] % PARTS).astype(np.int32)})
        tables.append(kernels.pack(slots, value)((pa.scalar(p),), edges, pa.table({"id": np.unique(src[own])})))
    return pa.concat_tables(tables).combine_chunks()


def _run(packed, quota_value, queue, cap, value):
    slots = list(range(PARTS))
    first = kernels._table([(kernels.MESSAGE, 1, 1, 1, -1, np.array([1]).tobytes(), np.zeros(1, value).tobytes(), b"", 1, 0, 0, 0, value.type(0).item(), None)], value)
    out = kernels.all_supersteps(slots, quota_value, queue, cap, True, value, None, None, 5000)(None, first, packed)
    steps = [json.loads(x) for k, x in zip(out["kind"].to_pylist(), out["ids"].to_pylist(), strict=True) if k == kernels.SEEN]
    trace = [r for k, *r in zip(*(out[c].to_pylist() for c in ("kind", "superstep", "part", "ids", "dists", "extra")), strict=True) if k == kernels.TRACE]
    dist = {}
    for k, p, d in zip(out["kind"].to_pylist(), out["part"].to_pylist(), out["dists"].to_pylist(), strict=True):
        if k == kernels.STATE:
            adj = kernels.Adjacency(packed.slice(packed["part"].to_pylist().index(p), 1), value)
            dist |= {i: x for i, x in zip(adj.ids.tolist(), np.frombuffer(d, value).tolist(), strict=True) if x != adj.unreached}
    return steps, trace, dist


@pytest.mark.parametrize("quota_value", [16, 200, None])
@pytest.mark.parametrize(("low", "queue", "kind"), [(1, "bucket", np.int64), (0, "bucket", np.int64), (1, "heap", np.float64), (1, "unordered", np.int64)])
def test_as_arrays_or_one_by_one(monkeypatch, quota_value, low, queue, kind):
    value = np.dtype(kind)
    a, b, w = _edges(7, low, kind)
    near: dict = {}
    for x, y, z in zip(a.tolist(), b.tolist(), w.tolist(), strict=True):
        near.setdefault(x, []).append((y, z))
        near.setdefault(y, []).append((x, z))
    want, heap = {1: 0}, [(0, 1)]
    while heap:
        d, u = heapq.heappop(heap)
        for v, z in near[u] if d == want[u] else ():
            if d + z < want.get(v, np.inf):
                want[v] = d + z
                heapq.heappush(heap, (d + z, v))
    packed, runs = _packed(a, b, w, value), []
    for some in (1, 10**9):
        monkeypatch.setattr(kernels, "AS_ARRAYS", some)
        runs.append(_run(packed, quota_value, queue, 0.5, value))
    assert runs[0][2] == want and runs[0] == runs[1]


def test_a_packed_edge_is_a_few_bytes():
    """It took 24 bytes."""
    n = 20_000
    src, dst = np.repeat(np.arange(n), 20), np.random.default_rng(1).integers(0, n, 20 * n)
    edges = pa.table({"src": src, "dst": dst, "w": np.full(20 * n, 256), "dst_part": np.zeros(20 * n, np.int32)})
    packed = kernels.pack([0], np.dtype(np.int64))((pa.scalar(0),), edges, pa.table({"id": np.arange(n)}))
    assert packed.nbytes < 8 * 20 * n


def test_packed_parts_stay_in_one_task(spark, monkeypatch):
    """Of a graph with more edges than a task takes as plain rows, but not as packed ones, a superstep is no job."""
    graph = WeightedGraph.from_edges(generators.rmat(spark, 6, 2)).stored(Stages(spark, "power"))
    monkeypatch.setattr(superstep, "ONE_TASK_EDGES", graph.edge_count // 2)
    ran, write = [], Stages.write
    monkeypatch.setattr(Stages, "write", lambda self, df, name, *a, **k: (ran.append(name), write(self, df, name, *a, **k))[1])
    assert quota.sssp(graph, graph.busiest(), quota=64, parts=2).metrics.syncs > 2
    assert "supersteps" in ran and "superstep" not in ran
