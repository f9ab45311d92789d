"""Graphs that grow: distances kept up to date as edges arrive, and windowed edge weights."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..graph import WeightedGraph
from ..operators import baselines, repair
from ..plans.stages import Stages


class LiveDistances:
    """Distances from one source over edges that arrive in batches.

    Inserts and lower weights are a repair of the stored distances; rows with ``op`` "remove" are edges that
    go (a higher weight is a removal and an insert).  Graph and distances are tables with the number of the batch they
    include, written before it counts as done: a batch that is played again changes nothing, also after a
    restart with ``folder``.
    """

    def __init__(self, graph: WeightedGraph, source: int, folder: str | None = None):
        """``folder``: where states are kept, and taken up from if there are any; else a folder of this run."""
        self.spark, self.source, self.given = graph.spark, source, graph
        self.stages = Stages(graph.spark, "live")
        self.folder = folder or f"{self.stages.base}/states"
        self.relaxations = 0
        self.done = self._latest()
        if self.done is None:
            self._keep(-1, graph, baselines.chaotic(graph.stored(self.stages), source).dist)
        self._load()

    def _latest(self) -> int | None:
        """Number of the last whole state: its mark is written after its tables."""
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/done")
        fs = path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        names = [f.getPath().getName() for f in fs.listStatus(path)] if fs.exists(path) else []
        return max((int(n) for n in names if n.lstrip("-").isdigit()), default=None)

    def _keep(self, batch_id: int, graph: WeightedGraph, dist: DataFrame) -> None:
        graph.edges.write.mode("overwrite").parquet(f"{self.folder}/{batch_id}/edges")
        dist.select("id", "dist").write.mode("overwrite").parquet(f"{self.folder}/{batch_id}/dist")
        self.spark.range(1).write.mode("overwrite").parquet(f"{self.folder}/done/{batch_id}")
        self.done = batch_id

    def _load(self) -> None:
        read = lambda t: self.spark.read.parquet(f"{self.folder}/{self.done}/{t}")
        self.graph, self.dist = self.given.with_edges(read("edges")), read("dist")

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        """For ``foreachBatch``: batch has ``(src, dst, w)`` and maybe ``op``."""
        if batch_id <= self.done:
            return
        op = F.coalesce("op", F.lit("insert")) if "op" in batch.columns else F.lit("insert")
        batch = self.stages.write(batch.select("src", "dst", "w", op.alias("op")), "batch")[0]
        graph, dist = self.graph, self.dist
        for kind, change in (("remove", repair.remove_edges), ("insert", repair.insert_edges)):
            rows = batch.where(F.col("op") == kind)
            if rows.take(1):
                graph, out = change(graph, rows.select("src", "dst", "w"), dist, self.source)
                dist = self.stages.write(out.dist.select("id", "dist"), "dist")[0]
                self.relaxations += out.metrics.relaxations
        self._keep(batch_id, graph, dist)
        self._load()

    def follow(self, edges: DataFrame, checkpoint: str):
        """Start a query over a stream of edges; one batch at a time, until what is there now is read."""
        return edges.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def edge_stream(spark: SparkSession, path: str, schema: str = "src long, dst long, w long", files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def rate_edges(spark: SparkSession, vertices: int, rows_per_second: int = 100) -> DataFrame:
    """An endless stream of generated edges among so many vertices, for load tests."""
    made = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    pick = lambda seed: F.pmod(F.xxhash64("value", F.lit(seed)), F.lit(vertices))
    return made.select(pick(1).alias("src"), pick(2).alias("dst"), (F.pmod(F.xxhash64("value", F.lit(3)), F.lit(256)) + 1).alias("w"), F.col("timestamp").alias("ts"))


def late_rows(query) -> int:
    """Rows that a query has dropped so far as later than its watermark."""
    return sum(s["numRowsDroppedByWatermark"] for p in query.recentProgress for s in p["stateOperators"])


def windowed_edges(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str | None = None) -> DataFrame:
    """Activity of a user and an event type in each tumbling (or sliding) window, as weights 100 / count.

    Works on a stream and on a table alike; ``late``: how long a window waits for stragglers.
    """
    if late:
        events = events.withWatermark("ts", late)
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    counts = events.groupBy(w.alias("window"), "user_id", "event_type").agg(F.count("*").alias("n"))
    return counts.select(F.col("window.start").alias("window_start"), "user_id", "event_type", "n", F.greatest(F.expr("(100L + n div 2) div n"), F.lit(1).cast("long")).alias("w"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """Sessions of each user: events with less than ``gap`` between them."""
    if late:
        events = events.withWatermark("ts", late)
    return events.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n")).select(F.col("s.start").alias("session_start"), F.col("s.end").alias("session_end"), "user_id", "n")


def followed(events: DataFrame, seconds: int, late: str | None = None) -> DataFrame:
    """Stream-stream interval join: pairs of events of one user at most ``seconds`` apart, as edges."""
    a = events.select(F.col("event_id").alias("src"), "user_id", F.col("ts").alias("t1"))
    b = events.select(F.col("event_id").alias("dst"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    if late:
        a, b = a.withWatermark("t1", late), b.withWatermark("t2", late)
    near = (F.col("user_id") == F.col("u2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return a.join(b, near).select("src", "dst", ((F.unix_micros(F.col("t2").cast("timestamp")) - F.unix_micros(F.col("t1").cast("timestamp"))) / 1_000_000).cast("long").alias("w"))


def distinct_edges(edges: DataFrame, time: str, late: str) -> DataFrame:
    """Repeated edges of a stream once within ``late``."""
    return edges.withWatermark(time, late).dropDuplicatesWithinWatermark(["src", "dst"])


def live_degrees(edges: DataFrame, hub: int) -> DataFrame:
    """Stateful: ``(id, degree, is_hub)`` of each vertex after each batch that touches it."""

    def step(key, batches, state: GroupState):
        import pandas as pd

        n = state.get[0] if state.exists else 0
        for b in batches:
            n += len(b)
        state.update((n,))
        yield pd.DataFrame({"id": [key[0]], "degree": [n], "is_hub": [n > hub]})

    ends = edges.select(F.explode(F.array("src", "dst")).alias("id"))
    return ends.groupBy("id").applyInPandasWithState(step, "id long, degree long, is_hub boolean", "n long", "update", GroupStateTimeout.NoTimeout)
