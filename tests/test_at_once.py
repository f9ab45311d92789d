"""Runs that do not need each other are made at the same time."""

import threading

from quotapath import queries
from quotapath.operators import baselines, quota
from quotapath.operators import tree as trees
from quotapath.plans.stages import at_once


def test_runs_meet_and_keep_their_order(spark):
    met = threading.Barrier(2, timeout=20)
    assert at_once(spark, lambda: (met.wait(), spark.range(3).count())[1], lambda: (met.wait(), spark.range(5).count())[1]) == [3, 5]


def test_tree_quota_and_buckets_meet(spark, monkeypatch):
    met = threading.Barrier(3, timeout=60)

    def meeting(run):
        return lambda *a, **k: (met.wait(), run(*a, **k))[1]

    for where, name in ((trees, "build"), (quota, "sssp"), (baselines, "delta_stepping")):
        monkeypatch.setattr(where, name, meeting(getattr(where, name)))
    rows = queries.QUERIES["overhead_adds_up_rmat2"](spark, "/root/testdata/sf0.001").collect()
    assert [(r["method"], r["unexplained"]) for r in rows] == [("quota", 0), ("delta", 0)] and rows[0]["min_work"] == rows[1]["min_work"] > 0
