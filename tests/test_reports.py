"""Forms that SQL cannot hold against: physical plans, sketches, functions."""

import pytest
from pyspark.sql import functions as F

from quotapath import WeightedGraph, workloads
from quotapath.functions import weights
from quotapath.graph import InvalidGraph
from quotapath.operators import apps, reports
from quotapath.plans.stages import Stages


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_bucketed_join_exchanges_nothing(spark):
    a = reports.bucketed(spark.range(2000).select(F.col("id"), (F.col("id") * 2).alias("x")), "id", 4, "left")
    b = reports.bucketed(spark.range(0, 2000, 3).select(F.col("id"), F.lit(1).alias("y")), "id", 4, "right")
    both = a.hint("merge").join(b, "id")
    assert "Exchange" not in plan(both) and "SortMergeJoin" in plan(both) and both.count() == 667


def test_hints(spark):
    a, b = spark.range(100), spark.range(50)
    assert "ShuffledHashJoin" in plan(reports.hinted_join(a, b, "id", "shuffle_hash")) and "SortMergeJoin" in plan(reports.hinted_join(a, b, "id", "merge"))
    assert reports.hinted_join(a, b, "id", "").count() == 50


def test_sketched_quantiles(spark):
    row = reports.quantiles(spark.range(10_001), "id", exact=False).first()
    assert abs(row["q50"] - 5000) <= 2 and abs(row["distinct"] - 10_001) < 600 and row["none_negative"] and row["some_zero"]


def test_portable_weight_equals_the_built_in(spark):
    e = spark.createDataFrame([(3, 9), (9, 3), (0, 1 << 40)], "src long, dst long")
    assert e.select(reports.portable_weight()("src", "dst").alias("w")).collect() == e.select(weights.uniform().alias("w")).collect()


def test_log_sum(spark):
    got = reports.log_sums(spark.createDataFrame([(1, 1000.0), (1, 1000.0), (2, 0.0)], "k long, x double"), "k", "x")
    assert {r["k"]: round(r["log_sum"], 6) for r in got.collect()} == {1: 1000.693147, 2: 0.0}


def test_weights_are_checked_as_they_are_written(spark):
    for bad in ((1, 2, -1), (1, 2, None)):
        g = WeightedGraph.from_edges(spark.createDataFrame([bad], "src long, dst long, w long"), validate=False)
        with pytest.raises(InvalidGraph):
            g.stored(Stages(spark, "bad"), check=True)


def test_betweenness_in_blocks(spark):
    g = WeightedGraph.from_edges(workloads.toy(spark, ""), name="toy").stored(Stages(spark, "toy"))
    assert {r["id"]: r["score"] for r in apps.betweenness(g, block=4).collect()} == {0: 7.0, 1: 11.0, 2: 0.0, 3: 11.0, 4: 7.0, 5: 0.0}
