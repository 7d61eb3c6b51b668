"""Flow assembly: assignment of packets to flows, reassembly, flow buffers, metadata, packet-level reconstruction."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .schema import FIN, RST, SYN

CONNECTION = ("trace", "src_ip", "src_port", "dst_ip", "dst_port")


def route_non_tcp(packets: DataFrame, is_tcp: Column) -> tuple[DataFrame, DataFrame]:
    """(packets to be managed by flow, packets stored as they arrive)."""
    return packets.filter(is_tcp), packets.filter(~is_tcp)


def micros(ts: Column) -> Column:
    return F.unix_micros(ts.cast("timestamp"))


def assign_flows(packets: DataFrame, idle_timeout_us: int, end_on_fin: bool = True) -> DataFrame:
    """packets + ``flow_seq`` (flows of a connection, from 1) + ``closed_by`` of the packet's flow.

    A packet starts a flow if it is the connection's first, follows a gap beyond the timeout, or is a SYN after FIN or RST.
    """
    keys = [*(["shard"] if "shard" in packets.columns else []), *CONNECTION]
    order = Window.partitionBy(*keys).orderBy("ts", "flow_id", "pkt_no")
    gap = micros(F.col("ts")) - F.lag(micros(F.col("ts"))).over(order)
    was_last = F.coalesce(F.lag("flags").over(order).bitwiseAND(F.lit(FIN | RST)) != 0, F.lit(False))
    idle = F.coalesce(gap > idle_timeout_us, F.lit(False))
    reuse = was_last & (F.col("flags").bitwiseAND(F.lit(SYN)) != 0) if end_on_fin else F.lit(False)
    rows = packets.withColumn("_new", (gap.isNull() | idle | reuse).cast("int")).withColumn("_idle", idle)
    rows = rows.withColumn("flow_seq", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, 0)).cast("int"))
    next_idle, is_last = F.lead("_idle").over(order), F.coalesce(F.lead("_new").over(order) == 1, F.lit(True))
    fin = F.col("flags").bitwiseAND(F.lit(FIN | RST)) != 0
    how = F.when(is_last, F.when(fin & F.lit(end_on_fin), "fin").when(F.coalesce(next_idle, F.lit(False)), "timeout").when(F.lead("_new").over(order) == 1, "reuse").otherwise("open"))
    rows = rows.withColumn("_how", how)
    return rows.withColumn("closed_by", F.max("_how").over(Window.partitionBy(*keys, "flow_seq"))).drop("_new", "_idle", "_how")


def reassemble(packets: DataFrame, on_gap: str = "skip", limit: int | None = None, overlap: str = "first") -> DataFrame:
    """trace, flow_id, dir, content, complete: the bytes of each direction in sequence order.

    The first arrival of a byte wins (``overlap='last'``: the last); a segment below what is there adds nothing.
    ``on_gap='stop'`` keeps the prefix before the first gap.  ``limit`` bounds the bytes of a direction.
    """
    arrival = ["ts", "pkt_no"] if overlap == "first" else [F.col("ts").desc(), F.col("pkt_no").desc()]
    keys = ["trace", "flow_id", "dir"]
    earlier = Window.partitionBy(*keys).orderBy("seq", *arrival).rowsBetween(Window.unboundedPreceding, -1)
    end = F.col("seq") + F.length("payload")
    rows = packets.filter(F.length("payload") > 0).withColumn("expected", F.coalesce(F.max(end).over(earlier), F.lit(0).cast("long")))
    rows = rows.withColumn("gap", F.col("seq") > F.col("expected")).filter(end > F.col("expected"))
    rows = rows.withColumn("broken", F.max(F.col("gap")).over(Window.partitionBy(*keys).orderBy("seq", *arrival).rowsBetween(Window.unboundedPreceding, 0)))
    piece = F.struct(F.greatest("seq", "expected").alias("at"), F.expr("substring(payload, cast(greatest(expected - seq, 0) as int) + 1)").alias("piece"))
    kept = F.when(~F.col("broken"), piece) if on_gap == "stop" else piece
    out = rows.groupBy(*keys).agg(F.array_sort(F.collect_list(kept)).alias("pieces"), F.max("gap").alias("holed"))
    joined = F.unhex(F.array_join(F.transform("pieces", lambda x: F.hex(x["piece"])), ""))  # one pass over the bytes
    content = joined if limit is None else F.substring(joined, F.lit(1), F.lit(limit))
    return out.select(*keys, content.alias("content"), (~F.col("holed")).alias("complete"))


def flow_buffers(packets: DataFrame) -> DataFrame:
    """One row a flow: header entries in arrival order, upstream bytes, downstream bytes."""
    headers = packets.groupBy("trace", "flow_id").agg(F.array_sort(F.collect_list(F.struct("ts", "pkt_no", "flags", "seq", F.col("payload_len").alias("len"), "dir"))).alias("hdr"))
    sides = reassemble(packets).groupBy("trace", "flow_id").agg(
        F.max(F.when(F.col("dir") == "U", F.col("content"))).alias("up"), F.max(F.when(F.col("dir") == "D", F.col("content"))).alias("down"), F.min("complete").alias("complete")
    )
    return headers.join(sides, ["trace", "flow_id"], "left")


def flow_metadata(packets: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    """One row a flow, by a single partial aggregation: interval, 4-tuple, packets, bytes, flags seen."""
    seq = [c for c in ("flow_seq",) if c in packets.columns]
    out = packets.groupBy("trace", "flow_id", *seq, "src_ip", "src_port", "dst_ip", "dst_port", *extra).agg(
        F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"), F.count("*").alias("n_packets"), F.sum("wire_len").cast("long").alias("n_bytes"), F.bit_or("flags").cast("int").alias("flags")
    )
    return out if seq else out.withColumn("flow_seq", F.lit(1))


def packet_anomalies(packets: DataFrame) -> DataFrame:
    """packets + retransmission, out_of_order (by sequence number within a direction), delay_us since the packet before."""
    by_seq = Window.partitionBy("trace", "flow_id", "dir", "seq").orderBy("ts", "pkt_no")
    by_dir = Window.partitionBy("trace", "flow_id", "dir").orderBy("ts", "pkt_no").rowsBetween(Window.unboundedPreceding, -1)
    by_flow = Window.partitionBy("trace", "flow_id").orderBy("ts", "pkt_no")
    rows = packets.withColumn("retransmission", F.row_number().over(by_seq) > 1)
    rows = rows.withColumn("out_of_order", ~F.col("retransmission") & F.coalesce(F.col("seq") < F.max("seq").over(by_dir), F.lit(False)))
    return rows.withColumn("delay_us", micros(F.col("ts")) - F.lag(micros(F.col("ts"))).over(by_flow))

