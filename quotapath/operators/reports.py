"""Run tables, quantiles and frames, and the forms of join and function that users of the measures ask for."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from ..graph import WeightedGraph
from ..plans.stages import Stages


def bucketed(df: DataFrame, key: str, buckets: int, name: str) -> DataFrame:
    """``df`` as a table bucketed and sorted by ``key`` in the shared folder: joins on the key of two tables with as many
    buckets exchange neither."""
    stages, table = Stages(df.sparkSession, name), f"{name}_{uuid.uuid4().hex[:12]}"
    df.write.bucketBy(buckets, key).sortBy(key).option("path", f"{stages.base}/{name}").saveAsTable(table)
    return df.sparkSession.table(table)


def hinted_join(left: DataFrame, right: DataFrame, on: str, how: str = "shuffle_hash") -> DataFrame:
    """Equi-join by a stated physical form: shuffle_hash, merge or shuffle_replicate_nl; the optimiser picks where none is given."""
    return left.join(right.hint(how) if how else right, on)


def by_method(runs: DataFrame, methods: list[str]) -> DataFrame:
    """A row for each graph, a column for each of the methods: exchanges, in the shape of a printed table."""
    return runs.groupBy("graph").pivot("method", methods).agg(F.sum("syncs"))


def grouping_sets(runs: DataFrame) -> DataFrame:
    """Runs counted by graph, by method and over all."""
    return runs.groupingSets([["graph"], ["method"], []], "graph", "method").agg(F.grouping_id().alias("level"), F.count("*").alias("runs"), F.sum("relaxations").alias("relaxations"))


def cube(runs: DataFrame) -> DataFrame:
    return runs.cube("graph", "method").agg(F.count("*").alias("runs"), F.sum("relaxations").alias("relaxations"))


def quantiles(df: DataFrame, column: str, shares: tuple[float, ...] = (0.5, 0.9, 0.99), exact: bool = True) -> DataFrame:
    """One row: quantiles of a column, exact or within a ten-thousandth of the rank, and its distinct values, counted or sketched."""
    take = F.percentile if exact else (lambda c, q: F.percentile_approx(c, q, 10_000))
    many = F.countDistinct(column) if exact else F.approx_count_distinct(column, 0.02)
    return df.agg(*(take(F.col(column), F.lit(q)).alias(f"q{round(100 * q)}") for q in shares), many.alias("distinct"), F.bool_and(F.col(column) >= 0).alias("none_negative"), F.bool_or(F.col(column) == 0).alias("some_zero"))


def ranks(df: DataFrame, by: str, column: str, tiles: int = 4) -> DataFrame:
    """Place of each row among those of the same ``by``: cumulative share, percent rank and tile."""
    w = Window.partitionBy(by).orderBy(column)
    return df.select("*", F.cume_dist().over(w).alias("cume"), F.percent_rank().over(w).alias("percent"), F.ntile(tiles).over(w.orderBy(column, "id")).alias("tile"))


def recent(events: DataFrame, by: str, time: str, seconds: int) -> DataFrame:
    """For each event how many of the same ``by`` happened in the ``seconds`` up to it (ties and itself included)."""
    w = Window.partitionBy(by).orderBy(F.unix_micros(F.col(time).cast("timestamp"))).rangeBetween(-seconds * 1_000_000, 0)
    return events.withColumn("recent", F.count("*").over(w))


def only_in(left: DataFrame, right: DataFrame) -> DataFrame:
    """Rows of ``left`` that ``right`` has not, as often as they are left over."""
    return left.exceptAll(right)


def profile(events: DataFrame, by: str, kind: str) -> DataFrame:
    """``(by, counts map<string, long>, text)``: events of each kind in a map, and the map as text in key order."""
    counted = events.where(F.col(kind).isNotNull()).groupBy(by, kind).agg(F.count("*").alias("n"))
    held = counted.groupBy(by).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct(kind, "n")))).alias("counts"))
    pairs = F.transform(F.array_sort(F.map_entries("counts")), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))
    return held.withColumn("text", F.array_join(pairs, ","))


def json_weight(events: DataFrame, column: str, field: str) -> DataFrame:
    """``events`` with ``w``, one and more, from a number in a JSON column; null where there is none."""
    return events.withColumn("w", F.get_json_object(column, f"$.{field}").cast("long") + 1)


def neighbours(graph: WeightedGraph, ids: DataFrame, most: int) -> DataFrame:
    """``(id, place, dst, w)``: the nearest ``most`` neighbours of each of ``ids``, through arrays and a lateral view."""
    lists = graph.edges.groupBy(F.col("src").alias("id")).agg(F.slice(F.sort_array(F.collect_list(F.struct("w", "dst"))), 1, most).alias("near"))
    return lists.join(ids, "id", "left_semi").select("id", F.posexplode("near").alias("place", "e")).select("id", "place", "e.dst", "e.w")


def walk_sql(tree: DataFrame, target: int) -> DataFrame:
    """``(step, id, dist)`` from the source to ``target`` by recursive SQL over parents.

    A level a hop: the session's limit on recursion levels bounds the depth; ``tree.path_to`` has no such bound.
    """
    view = f"tree_{uuid.uuid4().hex[:12]}"
    tree.createOrReplaceTempView(view)
    return tree.sparkSession.sql(
        f"""WITH RECURSIVE way(id, dist, hops, parent) AS (
          SELECT id, dist, hops, parent FROM {view} WHERE id = {int(target)}
          UNION ALL SELECT t.id, t.dist, t.hops, t.parent FROM way JOIN {view} t ON t.id = way.parent)
        SELECT hops AS step, id, dist FROM way"""
    )


@F.udtf(returnType="step int, id long")
class WalkPath:
    """Table function: the vertices of a path in order, from the array that ``tree.paths`` gives."""

    def eval(self, path: list) -> Iterator[tuple]:
        yield from enumerate(path or ())


def register_walk(spark) -> None:
    spark.udtf.register("walk_path", WalkPath)


def log_sum(values: pd.Series) -> float:
    """Grouped aggregate: log of the sum of exponentials, without overflow."""
    top = values.max()
    return float(top + np.log(np.exp(values - top).sum())) if len(values) else None


def log_sums(df: DataFrame, by: str, column: str) -> DataFrame:
    return df.groupBy(by).agg(F.pandas_udf(log_sum, "double")(F.col(column).cast("double")).alias("log_sum"))


def portable_weight(low: int = 1, high: int = 256):
    """The uniform hashed weight as an Arrow function of (src, dst), for engines without the built-in digest."""
    import hashlib

    def weigh(src: pa.Array, dst: pa.Array) -> pa.Array:
        digest = lambda a, b: int(hashlib.md5(f"{min(a, b)}-{max(a, b)}".encode()).hexdigest()[:8], 16)
        return pa.array([digest(a, b) % (high - low + 1) + low for a, b in zip(src.to_pylist(), dst.to_pylist(), strict=True)], pa.int64())

    return F.arrow_udf(weigh, LongType())


def with_cost(graph: WeightedGraph, cost) -> WeightedGraph:
    """The same edges with a weight of the user's own: a column expression over src, dst and w."""
    return graph.with_edges(graph.edges.withColumn("w", cost), f"{graph.name}-cost")
