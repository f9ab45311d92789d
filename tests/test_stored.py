"""Undirected graphs are written with each edge once; degrees are tallied in arrays."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from quotapath import graph as graphs
from quotapath import workloads
from quotapath.graph import InvalidGraph, WeightedGraph
from quotapath.plans.stages import Stages

SF = "/root/testdata/sf0.001"


def test_each_edge_is_written_once(spark):
    made = workloads.graph(spark, SF, "custpart")
    g = made.stored(Stages(spark, "custpart"), check=True)
    written = spark.read.parquet(*g.edges.inputFiles())
    n = g.undirected.count()
    assert written.count() == n and g.edge_count == g.edges.count() == 2 * n
    assert {tuple(r) for r in g.edges.collect()} == {tuple(r) for r in made.edges.collect()}
    row = g.degrees.orderBy(F.desc("degree"), "id").first()
    assert g.busiest() == row["id"] and g.has(row["id"]) and not g.has(-3)


@pytest.mark.parametrize("directed", [False, True])
def test_busiest_of_equal_ones_is_the_least(spark, directed):
    rows = [(9, 1, 1), (9, 2, 1), (4, 5, 1), (4, 6, 1), (-7, 3, 1)]
    g = WeightedGraph.from_edges(spark.createDataFrame(rows, "src long, dst long, w long"), directed=directed)
    assert g.busiest() == g.stored(Stages(spark, "even")).busiest() == 4
    with pytest.raises(InvalidGraph, match="no edges"):
        WeightedGraph.from_edges(spark.createDataFrame([(1, 1, 1)], "src long, dst long, w long")).busiest()


def test_tallies_of_several_lots_add_up(monkeypatch):
    monkeypatch.setattr(graphs, "COUNTED_IDS", 8)
    ids = np.random.default_rng(5).integers(-20, 20, 300)
    lots = [pa.RecordBatch.from_arrays([pa.array(x, pa.int64())], names=["src"]) for x in np.split(ids, 30)]
    told = list(graphs._tally(3)(iter(lots)))
    assert len(told) == 30
    best = [graphs._most((), pa.Table.from_batches(told).filter(pa.array([p == k for b in told for p in b.column("part").to_pylist()]))).to_pylist()[0] for k in range(3)]
    values, counts = np.unique(ids, return_counts=True)
    assert max(best, key=lambda r: (r["degree"], -r["id"])) == {"id": int(values[counts.argmax()]), "degree": int(counts.max())}
