"""Durable tables between the steps of iterative jobs."""

from __future__ import annotations

import re
import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where it is unset and all tasks run in
    the driver (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get() if held.isDefined() else None
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="quotapath-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


class Stages:
    """Tables of one run below the shared root.  Of a chain of states only the latest ones are kept."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.base = f"{shared_root(spark)}/quotapath-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex[:12]}"
        self._chains: dict[str, list[str]] = {}
        self._n = 0

    def write(self, df: DataFrame, name: str, metrics: dict | None = None, keep: int = 0) -> tuple[DataFrame, dict]:
        """Write ``df``, cut its lineage, and give what ``metrics`` (name -> aggregate) saw on the way.

        The metrics ride on the writing job, so a superstep is one job.  ``keep``: how many earlier
        tables of this name stay (0: all); the one before may still be read by a retried stage.
        """
        self._n += 1
        path = f"{self.base}/{name}-{self._n}"
        seen: dict = {}
        if metrics:
            watch = Observation()
            df = df.observe(watch, *(c.alias(k) for k, c in metrics.items()))
            df.write.parquet(path)
            seen = dict(watch.get)
        else:
            df.write.parquet(path)
        chain = self._chains.setdefault(name, [])
        chain.append(path)
        while keep and len(chain) > keep:
            self._drop(chain.pop(0))
        return self.spark.read.schema(df.schema).parquet(path), seen

    def _drop(self, path: str) -> None:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def small(df: DataFrame, max_rows: int = 1_000_000) -> DataFrame:
    """Broadcast a narrow table if it is small; its size is counted first."""
    return F.broadcast(df) if df.count() <= max_rows else df


def at_once(spark: SparkSession, *runs) -> list:
    """The results of runs that do not need each other: their jobs, of one task each on small graphs, share the executors."""
    with ThreadPoolExecutor(len(runs)) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(run)) for run in runs]]
