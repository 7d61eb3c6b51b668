"""Workload generators: packets of one size at a rate, replay at a speed, repetition with planted flows."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..balance import connection_key
from ..flows import micros
from ..hashing import bounded
from ..schema import ACK
from .adapters import plus_micros

NEEDLE_NET = (203 << 24) + (113 << 8)
ABSENT_ADDRESS = NEEDLE_NET + 254
#: the header bytes, the gap and the preamble that a frame takes on the line
FRAME_OVERHEAD = 24


def synthetic(spark: SparkSession, packet_len: int, rate_gbps: int, n: int, flows: int = 1000) -> DataFrame:
    """``n`` packets of one size, paced so that size and overhead offer ``rate_gbps`` whatever the size."""
    return paced(spark.range(n), packet_len, rate_gbps, flows)


def synthetic_of(rows: DataFrame, key: str, packet_len: int, rate_gbps: int, flows: int = 1000) -> DataFrame:
    """A packet for every row, in the order of ``key``: ``key`` and the columns of ``synthetic``."""
    return paced(numbered(rows, key), packet_len, rate_gbps, flows, (key,))


def numbered(rows: DataFrame, key: str) -> DataFrame:
    """rows + id: places from 0 by an integer ``key``, then by the other columns; nulls come last.

    Two levels, so that no task holds the table: rows of each slice of 65,536 keys are counted first and run over the
    slices, inside blocks of 2^24 of them; inside a slice the window runs over its rows only.
    """
    first, rest = F.col(key), [c for c in rows.columns if c != key]
    rows = rows.withColumn("_slice", F.coalesce(F.shiftright(first.cast("long"), 16), F.lit(1 << 47)))
    slices = rows.groupBy("_slice").agg(F.count("*").alias("_n")).withColumn("_block", F.shiftright("_slice", 24))
    blocks = slices.groupBy("_block").agg(F.sum("_n").alias("_n"))
    before = lambda w: F.coalesce(F.sum("_n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = blocks.select("_block", before(Window.orderBy("_block")).alias("_base"))
    slices = slices.join(blocks, "_block").select("_slice", (F.col("_base") + before(Window.partitionBy("_block").orderBy("_slice"))).alias("_base"))
    inside = Window.partitionBy("_slice").orderBy(first.asc_nulls_last(), *[F.col(c).asc_nulls_last() for c in rest])
    rows = rows.join(slices, "_slice")
    return rows.withColumn("id", F.col("_base") + F.row_number().over(inside) - 1).drop("_slice", "_base")


def synthetic_stream(spark: SparkSession, packet_len: int, rate_gbps: int, per_batch: int, flows: int = 1000) -> DataFrame:
    """The same packets without end, ``per_batch`` of them a micro-batch."""
    ticks = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", per_batch).load()
    return paced(ticks.select(F.col("value").alias("id")), packet_len, rate_gbps, flows)


def paced(rows: DataFrame, packet_len: int, rate_gbps: int, flows: int, keep: tuple[str, ...] = ()) -> DataFrame:
    nanos = F.floor(F.col("id") * (packet_len + FRAME_OVERHEAD) * 8 / rate_gbps).cast("long")
    flow = F.pmod("id", F.lit(flows))
    return rows.select(
        *keep, F.lit("synthetic").alias("trace"), flow.alias("flow_id"), plus_micros(F.to_timestamp_ntz(F.lit("2024-03-01 00:00:00")), F.floor(nanos / 1000)).alias("ts"), F.lit("U").alias("dir"),
        (F.lit(11 << 24) + flow).cast("long").alias("src_ip"), F.lit(5000).alias("src_port"), F.lit(12 << 24).cast("long").alias("dst_ip"), F.lit(80).alias("dst_port"), F.lit(ACK).alias("flags"),
        (F.floor(F.col("id") / flows) * (packet_len - 54)).cast("long").alias("seq"), F.lit(packet_len - 54).alias("payload_len"), F.lit(packet_len).alias("wire_len"), F.lit(None).cast("binary").alias("payload"), F.col("id").alias("pkt_no"), nanos.alias("at_ns"),
    )


def stretch(packets: DataFrame, factor: int) -> DataFrame:
    """The packets of each flow ``factor`` times as far apart, from its first one on."""
    if factor == 1:
        return packets
    first = F.min("ts").over(Window.partitionBy("trace", "flow_id"))
    return packets.withColumn("ts", plus_micros(first, (micros(F.col("ts")) - micros(first)) * factor))


def replay(packets: DataFrame, speedup: int, n_ports: int) -> DataFrame:
    """packets + at_us (offset in the replay) + port: order inside a flow is kept and a flow stays on one port."""
    start = packets.agg(F.min(F.unix_micros(F.col("ts").cast("timestamp"))).alias("_t0"))
    rows = packets.crossJoin(F.broadcast(start))  # one row
    at = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - F.col("_t0")) / speedup).cast("long")
    return rows.withColumn("at_us", at).withColumn("port", bounded(connection_key(), n_ports)).drop("_t0")


def needles(spark: SparkSession, at: dt.datetime, count: int = 1) -> DataFrame:
    """Small flows between reserved addresses, four packets each."""
    rows = spark.range(count).select(F.col("id"), F.explode(F.sequence(F.lit(1), F.lit(4))).alias("k"))
    return rows.select(
        F.lit("needle").alias("trace"), (F.lit(1 << 40) + F.col("id")).alias("flow_id"), plus_micros(F.lit(at).cast("timestamp_ntz"), (F.col("id") * 1000 + F.col("k")) * 1000).alias("ts"),
        F.when(F.col("k") % 2 == 1, "U").otherwise("D").alias("dir"), (F.lit(NEEDLE_NET + 1) + F.col("id")).cast("long").alias("src_ip"), F.lit(33333).alias("src_port"),
        F.lit(NEEDLE_NET + 200).cast("long").alias("dst_ip"), F.lit(80).alias("dst_port"), F.when(F.col("k") == 1, 2).when(F.col("k") == 4, 1).otherwise(24).cast("int").alias("flags"),
        F.lit(0).cast("long").alias("seq"), F.lit(621).alias("payload_len"), F.lit(675).alias("wire_len"), F.lit(None).cast("binary").alias("payload"), F.col("k").cast("long").alias("pkt_no"),
    )


def fill(packets: DataFrame, repeats: int, planted: DataFrame | None = None, shift_days: int = 3000) -> DataFrame:
    """The trace ``repeats`` times with shifted times and flow ids, and planted flows."""
    spark = packets.sparkSession
    turns = spark.range(repeats).withColumnRenamed("id", "_turn")
    rows = packets.crossJoin(F.broadcast(turns))  # ``repeats`` rows
    rows = rows.withColumn("ts", F.col("ts") + F.make_dt_interval((F.col("_turn") * shift_days).cast("int"))).withColumn("flow_id", F.col("flow_id") + F.col("_turn") * (1 << 32)).drop("_turn")
    return rows if planted is None else rows.unionByName(planted)
