"""Shared plumbing: durable stage tables, Arrow chunking, checked broadcasts."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 20
BATCH_BYTES = 4 << 20


def shared_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``.

    Only where the session has none and all its tasks run in the driver (tests) a temporary folder is set.
    """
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


def new_folder(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/quotapath-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex[:12]}"


def stage_table(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends here.

    A lost executor costs a re-read, never a recomputation of what came before.
    """
    spark, path = df.sparkSession, new_folder(df.sparkSession, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_folder(spark: SparkSession, path: str) -> None:
    """Remove a folder below the shared root through Hadoop's file system."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_side(df: DataFrame, max_rows: int) -> tuple[DataFrame, bool]:
    """Mark ``df`` for broadcast only if it has at most ``max_rows`` rows.

    The count is over the caller's narrow table of fixed-width columns, so rows bound bytes.
    """
    fits = df.count() <= max_rows
    return (F.broadcast(df) if fits else df), fits


def hashed_share(column: str, share) -> Column:
    """Whether a row is in the share of rows whose id hash is least: the same rows at every partitioning, no sort."""
    return F.shiftrightunsigned(F.xxhash64(column), 11).cast("double") < F.lit(float(1 << 53)) * share


def frequent(df: DataFrame, size: str, most: int, cutoff: int = 1, by: str | None = None) -> DataFrame:
    """The rows of ``size`` cutoff or more; if they are over ``most`` (of a value of ``by``), those from the least
    size on, in steps of a twelfth, that leave so many.  The driver sees one count a step."""
    step = F.floor(8 * F.log2(F.col(size).cast("double"))).cast("int")
    df = df.where(F.col(size) >= cutoff)
    group = F.col(by) if by else F.lit(0)
    steps = df.groupBy(group.alias("g"), step.alias("s")).count().collect()
    least: dict = {}
    kept: dict = {}
    for r in sorted(steps, key=lambda r: -r["s"]):
        kept[r["g"]] = kept.get(r["g"], 0) + r["count"]
        if kept[r["g"]] <= most:
            least[r["g"]] = r["s"]
    some = F.lit(False)
    for g, s in least.items():
        some = some | ((group == g) & (step >= s))
    return df.where(some)


def chunks(batches: Iterator[pa.RecordBatch], column: str, max_bytes: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of the batches whose ``column`` holds about ``max_bytes`` at most (one row at least)."""
    for batch in batches:
        col = batch.column(column)
        if not len(col):
            continue
        sizes = pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False)
        start, held = 0, 0
        for i, n in enumerate(sizes.tolist()):
            if held and held + n > max_bytes:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += n
        yield batch.slice(start)


def small_batches(spark: SparkSession, size: int = BATCH_BYTES) -> None:
    """Rows of whole texts cross to Python in Arrow batches of about ``size`` bytes (one row at least), however
    long the texts are: a batch is held several times over by the JVM and by each worker.  The bound
    is a runtime setting that Spark reads when a query runs; it changes how rows are sent, never which.
    A session that asks for less keeps its own."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    own = re.fullmatch(r"(\d+)b?", spark.conf.get(key))
    if own is None or int(own[1]) > size:
        spark.conf.set(key, size)


def arrow_map(df: DataFrame, make: Callable, schema, text: str = "text", max_bytes: int = CHUNK_BYTES) -> DataFrame:
    """mapInArrow over bounded chunks; ``make()`` is called once a task and gives chunk -> batch or None."""

    small_batches(df.sparkSession)

    def run(batches):
        step = make()
        for part in chunks(batches, text, max_bytes):
            out = step(part)
            if out is not None:
                yield out
        pa.default_memory_pool().release_unused()  # the worker stays and waits for other tasks

    return df.mapInArrow(run, schema)


def batch(schema_names: list[str], columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(columns, names=schema_names)
