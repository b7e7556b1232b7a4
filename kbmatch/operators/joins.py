"""Joins that Spark has no operator of its own for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float, also: Column | None = None) -> DataFrame:
    """Points in [low, high] of ranges, through equal buckets of the value axis instead of a nested loop.

    A range stands in every bucket it touches, a point in one, so no pair comes twice.
    """
    a = points.withColumn("_bucket", F.floor(F.col(point) / width))
    b = ranges.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    inside = (F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))
    return a.join(b, "_bucket").where(inside if also is None else inside & also).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """Each left row with the newest right value at or before its time: one sort of the union, no pairs."""
    rows = left.select(key, time, F.struct(*left.columns).alias("_l"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side")).unionByName(
        right.select(key, time, F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("_l"), F.col(value).alias("_v"), F.lit(0).alias("_side"))
    )
    w = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select("_l.*", F.col("_last").alias(value))
