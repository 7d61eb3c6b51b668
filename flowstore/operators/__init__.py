"""Operators around the methods that the engine has no single call for: as-of and interval joins, bins, samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def interval_join(points: DataFrame, spans: DataFrame, keys: list[str], at: str, start: str, end: str, bin_us: int) -> DataFrame:
    """Points inside the closed intervals of the same key: an equi-join on (key, time bin), then the exact test.  Intervals
    are repeated for the bins they cover, so ``bin_us`` should be near their usual length."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    left = points.withColumn("_bin", F.floor(micros(at) / bin_us))
    right = spans.withColumn("_bin", F.explode(F.sequence(F.floor(micros(start) / bin_us), F.floor(micros(end) / bin_us))))
    return left.join(right, [*keys, "_bin"]).filter((F.col(at) >= F.col(start)) & (F.col(at) <= F.col(end))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, keys: list[str], at: str, value: str) -> DataFrame:
    """left + the last ``value`` of ``right`` with the same key at or before ``at``: one union, one window, no range join."""
    both = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1)).withColumn("_row", F.struct(*left.columns))
    events = right.select(*keys, at, F.col(value).alias("_v"), F.lit(0).alias("_side"))
    rows = both.select(*keys, at, "_v", "_side", "_row").unionByName(events.withColumn("_row", F.lit(None).cast(both.schema["_row"].dataType)))
    w = Window.partitionBy(*keys).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn(value, F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").select("_row.*", value)


def range_join(values: DataFrame, ranges: DataFrame, value: str, low: str, high: str, bin_size: int) -> DataFrame:
    """Values inside numeric ranges, by bins."""
    left = values.withColumn("_bin", F.floor(F.col(value) / bin_size))
    right = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / bin_size), F.floor(F.col(high) / bin_size))))
    return left.join(right, "_bin").filter(F.col(value).between(F.col(low), F.col(high))).drop("_bin")


def top_per_group(rows: DataFrame, keys: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark prunes by group and task before it shuffles."""
    w = Window.partitionBy(*keys).orderBy(*order)
    return rows.withColumn("_k", F.row_number().over(w)).filter(F.col("_k") <= k).drop("_k")
