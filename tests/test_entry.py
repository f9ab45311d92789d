"""Registered queries against their SQL on the smallest tables."""

import glob
import os
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from quotapath import queries

SF = "/root/testdata/sf0.001"
SOME = ["edges_copurchase", "edges_timeline", "edges_leak", "rmat2_edges", "weights_loguniform", "sssp_custpart_quota", "sssp_custpart_quota_pruned", "sssp_directed_custpart", "multi_source_custpart", "he_custpart", "phase_one_coverage_custpart", "pull_rate_c16", "pruned_share_custpart", "path_to_target", "window_session_events", "join_asof_events", "join_interval_events", "join_range_buckets", "join_salted_worddoc", "stream_insert_timeline", "repair_remove_custpart"]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, con, name):
    got = queries.QUERIES[name](spark, SF)
    want = con.sql(queries.ORACLE_SQL[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(c) for c in cols]
    assert sorted((tuple(r[c] for c in cols) for r in got.collect()), key=repr) == sorted((tuple(r[i] for i in at) for r in want.fetchall()), key=repr)


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["id", "dist"] and df.count() > 0


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_imports_without_the_training_data_part(tmp_path):
    root = Path(entry.__file__).parent
    for item in ("quotapath", "__spark_entry__.py"):
        subprocess.run(["cp", "-r", root / item, tmp_path], check=True)
    subprocess.run(["rm", "-rf", tmp_path / "quotapath/llm"], check=True)
    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()), any(k.startswith('op') for k in e.queries()))"], cwd=tmp_path, capture_output=True, text=True, check=True)
    assert out.stdout.split()[-1] == "False"


def test_the_rest_passes_without_the_training_data_part(tmp_path):
    """With both llm folders and the pipeline gone, all other tests are found, and the hand-computed ones pass."""
    root = Path(entry.__file__).parent
    for item in ("quotapath", "tests", "__spark_entry__.py", "bench.py"):
        subprocess.run(["cp", "-r", root / item, tmp_path], check=True)
    subprocess.run(["rm", "-rf", tmp_path / "quotapath/llm", tmp_path / "tests/llm"], check=True)
    run = lambda *a: subprocess.run([sys.executable, "-m", "pytest", "-q", "-p", "no:cacheprovider", *a], cwd=tmp_path, capture_output=True, text=True, check=False)
    found = run("--collect-only", "tests")
    assert found.returncode == 0, found.stdout[-500:]
    got = run("tests/test_engine.py", "-k", "measures_by_hand or pruning_by_hand or layouts")
    assert got.returncode == 0 and "3 passed" in got.stdout, got.stdout[-500:]
