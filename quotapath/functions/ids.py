"""Dense numbers and balanced chunks without a window over everything."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.stages import Stages


def running(df: DataFrame, order: list[str], size: str, name: str, partitions: int | None = None) -> DataFrame:
    """Add ``name``: the sum of ``size`` over all rows up to and with this one, in ``order`` (a total order).

    Two passes: sums within range partitions, then each range's offset.  The driver sees one
    total for each range.
    """
    stages = Stages(df.sparkSession, "running")
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged, _ = stages.write(df.repartitionByRange(n, *order).withColumn("_range", F.spark_partition_id()), "ranges")
    totals = sorted((r["_range"], r["total"]) for r in ranged.groupBy("_range").agg(F.sum(size).alias("total")).collect())
    offsets, held = [], 0
    for k, total in totals:
        offsets.append((k, held))
        held += total
    inner = F.sum(size).over(Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow))
    table = df.sparkSession.createDataFrame(offsets, "_range int, _offset long") if offsets else df.sparkSession.createDataFrame([], "_range int, _offset long")
    return ranged.withColumn(name, inner).join(F.broadcast(table), "_range").withColumn(name, (F.col(name) + F.col("_offset")).cast("long")).drop("_range", "_offset")


def dense_rank(df: DataFrame, column: str, name: str = "rank") -> DataFrame:
    """Distinct values of ``column`` with their numbers from 1 in order."""
    values = df.select(column).distinct().withColumn("_one", F.lit(1).cast("long"))
    return running(values, [column], "_one", name).drop("_one")
