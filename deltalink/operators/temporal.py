"""Joins over time and number ranges that linkage workloads need."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, values: list[str]) -> DataFrame:
    """Each left row with the right values of the same key in force at its time, by one union and one window.

    A right row at the same time counts. Without an earlier one the values are null.
    """
    l = left.select(key, time, F.struct(*left.columns).alias("__row"), F.lit(1).alias("__side"), *[F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values])  # noqa: E741
    r = right.select(key, time, F.lit(None).cast(l.schema["__row"].dataType).alias("__row"), F.lit(0).alias("__side"), *[F.col(v).alias(f"__{v}") for v in values])
    w = Window.partitionBy(key).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    filled = l.unionByName(r).select("__row", "__side", *[F.last(f"__{v}", ignorenulls=True).over(w).alias(f"as_of_{v}") for v in values])
    return filled.where("__side = 1").select("__row.*", *[f"as_of_{v}" for v in values])


def band_pairs(records: DataFrame, value: str, epsilon: float, id_col: str = "record_id") -> DataFrame:
    """(src, dst): records whose values differ by ``epsilon`` at most: buckets of that width, joined with their next ones."""
    own = records.where(F.col(value).isNotNull()).select(F.col(id_col).alias("id"), F.col(value).alias("v"), F.floor(F.col(value) / epsilon).alias("bucket"))
    a = own.select(F.col("id").alias("x"), F.col("v").alias("vx"), F.explode(F.array(F.col("bucket"), F.col("bucket") + 1)).alias("bucket"), F.col("bucket").alias("home"))
    b = own.select(F.col("id").alias("y"), F.col("v").alias("vy"), "bucket")
    met = a.join(b, "bucket").where((F.abs(F.col("vx") - F.col("vy")) <= epsilon) & ((F.col("bucket") != F.col("home")) | (F.col("x") < F.col("y"))))
    return met.where("x <> y").select(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst")).distinct()


def alive_at(intervals: DataFrame, points: DataFrame, start: str, end: str, point: str, width: int) -> DataFrame:
    """Interval rows by the points that they hold (start <= point < end): intervals spread over buckets of ``width``."""
    spread = intervals.withColumn("__b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width)))).where(F.col(start) < F.col(end))
    at = points.select(point).distinct().withColumn("__b", F.floor(F.col(point) / width))
    return spread.join(at, "__b").where((F.col(point) >= F.col(start)) & (F.col(point) < F.col(end))).drop("__b")
