"""Joins that the measures and workloads need: as-of, interval and range joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, value: str, strict: bool = False) -> DataFrame:
    """``left`` with the ``value`` of the last row of ``right`` of the same key at or before (``strict``: before) its time.

    Both sides go through one shuffle and one sort by key and time; nothing is joined.
    """
    a = left.select(F.struct(*left.columns).alias("_l"), F.col(on).alias("_k"), F.col(left_time).alias("_t"), F.lit(0 if strict else 1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    b = right.select(F.lit(None).cast(a.schema["_l"].dataType).alias("_l"), F.col(on).alias("_k"), F.col(right_time).alias("_t"), F.lit(1 if strict else 0).alias("_side"), F.col(value).alias("_v"))
    w = Window.partitionBy("_k").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.union(b).withColumn(value, F.last("_v", True).over(w)).where("_l is not null").select("_l.*", F.col(value).alias(f"asof_{value}"))


def interval_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, seconds: int, right_prefix: str = "r_") -> DataFrame:
    """Pairs of the same key whose times differ by 0 to ``seconds``, right side later.

    Rows meet in bins of that width, so a key's rows are compared with those of two bins only.
    """
    r = right.select(*(F.col(c).alias(f"{right_prefix}{c}") for c in right.columns))
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    bin_of = lambda c: F.floor(micros(c) / (seconds * 1_000_000))
    a = left.withColumn("_bin", bin_of(F.col(left_time)))
    b = r.withColumn("_at", bin_of(F.col(f"{right_prefix}{right_time}"))).withColumn("_bin", F.explode(F.array(F.col("_at"), F.col("_at") - 1)))
    gap = micros(F.col(f"{right_prefix}{right_time}")) - micros(F.col(left_time))
    return a.join(b, (F.col(on) == F.col(f"{right_prefix}{on}")) & (a["_bin"] == b["_bin"])).where(gap.between(0, seconds * 1_000_000)).drop("_bin", "_at")


def range_join(values: DataFrame, ranges: DataFrame, column: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of ``values`` with the ranges [low, high) that hold them; ranges are cut into bins of ``width``."""
    v = values.withColumn("_bin", F.floor(F.col(column) / width))
    r = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width)))).where(F.col(low) < F.col(high))
    return v.join(r, "_bin").where((F.col(column) >= F.col(low)) & (F.col(column) < F.col(high))).drop("_bin")


def salted_join(big: DataFrame, small: DataFrame, on: str, salts: int = 8) -> DataFrame:
    """Equi-join with a hot key dealt out: the big side gets a salt, the small one a copy for each."""
    b = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    s = small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return b.join(s, [on, "_salt"]).drop("_salt")
