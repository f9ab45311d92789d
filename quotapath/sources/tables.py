"""Edge lists from tables and files, and their sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import WeightedGraph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", columns: tuple[str, str, str] = ("src", "dst", "w"), **options) -> DataFrame:
    """``(src, dst, w)`` from parquet, orc, json, csv, or text lines ``a src dst weight`` (others are skipped)."""
    if fmt == "text":
        part = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where(F.col("value").rlike(r"^\s*a\s+\S+\s+\S+\s+\S+"))
        return lines.select(part[1].cast("long").alias("src"), part[2].cast("long").alias("dst"), part[3].cast("long").alias("w"))
    reader = spark.read.format(fmt).options(**options)
    if fmt == "csv":
        reader = reader.option("header", options.get("header", "true")).schema(", ".join(f"{c} {t}" for c, t in zip(columns, ("long", "long", "double"), strict=True)))
    a, b, w = columns
    return reader.load(path).select(F.col(a).cast("long").alias("src"), F.col(b).cast("long").alias("dst"), F.col(w).alias("w"))


def save_layout(edges: DataFrame, name: str, buckets: int) -> None:
    """Adjacency as a table bucketed and sorted by source: joins on it need no exchange of it."""
    edges.write.bucketBy(buckets, "src").sortBy("src", "w").mode("overwrite").saveAsTable(name)


def save_by_weight(edges: DataFrame, path: str, bands: list[int]) -> None:
    """Adjacency in weight bands, lightest first: a light core is read without the other bands."""
    band = F.lit(len(bands))
    for k, top in reversed(list(enumerate(bands))):
        band = F.when(F.col("w") < top, k).otherwise(band)
    edges.withColumn("band", band).sortWithinPartitions("w").write.partitionBy("band").mode("overwrite").parquet(path)


def save_result(df: DataFrame, path: str, mode: str = "overwrite", fmt: str = "parquet") -> None:
    df.write.format(fmt).mode(mode).save(path)


def sssp_view(spark: SparkSession, edges_view: str, source: int, result_view: str = "sssp", method: str = "quota", **options) -> DataFrame:
    """SQL surface: shortest paths over a view of edges, as another view."""
    from ..plans.pipeline import METHODS

    out = METHODS[method](WeightedGraph.from_edges(spark.table(edges_view)), source, **options).dist
    out.createOrReplaceTempView(result_view)
    return out
