"""Two-stage index: intervals and filters of dump files, then sorted arrays of tuple values inside them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bloom import unpivot_fields


def dump_intervals(meta: DataFrame) -> DataFrame:
    """The catalog of dump files: arrival of the first and last packet, flows, bytes."""
    return meta.groupBy("shard", "dump_id").agg(F.min("start_ts").alias("first_ts"), F.max("end_ts").alias("last_ts"), F.count("*").alias("n_flows"), F.sum("n_bytes").cast("long").alias("n_bytes"))


def unsorted_entries(meta: DataFrame) -> DataFrame:
    """The first step: entries (field, value, ptr) as flows end, not sorted."""
    return unpivot_fields(meta.withColumn("ptr", F.col("flow_id")), ["shard", "dump_id", "ptr"])


def sorted_arrays(entries: DataFrame) -> DataFrame:
    """The second step, once a dump is full: entries of a dump side by side, by field and value."""
    return entries.repartition("shard", "dump_id").sortWithinPartitions("shard", "dump_id", "field", "value", "ptr")


def with_rank(entries: DataFrame) -> DataFrame:
    """Place of each entry in its array, from 1."""
    return entries.withColumn("rank", F.row_number().over(Window.partitionBy("shard", "dump_id", "field").orderBy("value", "ptr")))


def packed_arrays(entries: DataFrame) -> DataFrame:
    """One row for each array; for dumps of bounded size (a dump holds at most dump_bytes of flows)."""
    return entries.groupBy("shard", "dump_id", "field").agg(F.array_sort(F.collect_list(F.struct("value", "ptr"))).alias("entries"))


def array_bounds(entries: DataFrame) -> DataFrame:
    """Both ends of each array: a zone map that answers ranges without reading it."""
    return entries.groupBy("shard", "dump_id", "field").agg(F.min("value").alias("low"), F.max("value").alias("high"), F.count("*").alias("n"))


@F.pandas_udf(T.StructType([T.StructField("first", T.IntegerType()), T.StructField("count", T.IntegerType()), T.StructField("probes", T.IntegerType())]))
def binary_search(values: pd.Series, low: pd.Series, high: pd.Series) -> pd.DataFrame:
    """Place and number of the entries in [low, high] of a sorted array, and the probes a binary search takes."""
    first = [int(np.searchsorted(v, a, side="left")) for v, a in zip(values, low)]
    last = [int(np.searchsorted(v, b, side="right")) for v, b in zip(values, high)]
    return pd.DataFrame({"first": first, "count": [b - a for a, b in zip(first, last)], "probes": [int(np.ceil(np.log2(len(v) + 1))) for v in values]})


def search_packed(packed: DataFrame, field: str, low: int, high: int) -> DataFrame:
    """shard, dump_id, ptr, probes from packed arrays by explicit binary search."""
    values = F.transform("entries", lambda e: e["value"])
    rows = packed.filter(F.col("field") == field).withColumn("hit", binary_search(values, F.lit(low), F.lit(high)))
    rows = rows.select("shard", "dump_id", F.col("hit.probes").alias("probes"), F.slice("entries", F.col("hit.first") + 1, F.greatest(F.col("hit.count"), F.lit(0))).alias("found"))
    return rows.select("shard", "dump_id", "probes", F.explode("found").alias("e")).select("shard", "dump_id", F.col("e.ptr").alias("ptr"), "probes")


def seal_dump(entries: DataFrame, closed: DataFrame) -> DataFrame:
    """Sorted arrays of the dumps in ``closed`` (shard, dump_id) only."""
    return sorted_arrays(entries.join(closed.select("shard", "dump_id"), ["shard", "dump_id"], "left_semi"))
