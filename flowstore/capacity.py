"""Capacity models: packets served in order by an engine at a finite rate; buffers; memory pools.

Everything here is *modelled*: there is no network card to measure drops on.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .flows import micros


def hash_nanos(kind: str, per_byte: int) -> Column:
    """Hash cost of a packet: ``none``, ``amortised`` (its own bytes), ``burst`` (all bytes of the flow at its last packet)."""
    if kind == "none":
        return F.lit(0).cast("long")
    if kind == "amortised":
        return (F.col("payload_len") * per_byte).cast("long")
    flow = Window.partitionBy("trace", "flow_id")
    last = F.col("pkt_no") == F.max("pkt_no").over(flow)
    return F.when(last, F.sum("payload_len").over(flow) * per_byte).otherwise(0).cast("long")


def work(packets: DataFrame, ns_per_byte: int, per_packet_ns: int, hash_cost: str = "none", hash_ns_per_byte: int = 0) -> DataFrame:
    """packets + work_ns, all whole numbers."""
    cost = F.col("wire_len") * ns_per_byte + per_packet_ns
    return packets.withColumn("work_ns", (cost + hash_nanos(hash_cost, hash_ns_per_byte)).cast("long"))


def _stretches(speedups: list[int]):
    """Packets sorted by (shard, time): for each speed and each run of one shard in the task, what the packets before it
    need to know: work, packets, largest A, least B, largest backlog inside (A and B as in ``backlog``)."""

    def summarise(batches):
        held: dict[int, list] = {}
        order: dict[int, tuple] = {}
        for batch in batches:
            shards, at, work, *key = (batch.column(k).to_numpy() for k in range(5))
            for shard in np.unique(shards):
                mine = shards == shard
                t, w = at[mine], work[mine]
                if shard not in order:
                    order[int(shard)] = (int(t[0]), int(key[0][mine][0]), int(key[1][mine][0]))
                state = held.setdefault(int(shard), [[0, 0, None, None, None] for _ in speedups])
                total = np.cumsum(w)
                for k, speed in enumerate(speedups):
                    done, n, most, least, inside = state[k]
                    a = done + total - (t * 1000) // speed
                    low = np.minimum.accumulate(a - w)
                    if least is not None:
                        low = np.minimum(low, least)
                    here = int((a - low).max())
                    state[k] = [done + int(total[-1]), n + len(w), int(a.max()) if most is None else max(most, int(a.max())), int(low[-1]), here if inside is None else max(inside, here)]
        rows = [(shard, *order[shard], speed, *state) for shard, states in held.items() for speed, state in zip(speedups, states)]
        if rows:
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), *[pa.int64()] * 5]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], ["shard", "at", "flow_id", "pkt_no", "speedup", "work", "n", "most", "least", "inside"])

    return summarise


def backlog(worked: DataFrame, speedups: list[int]) -> DataFrame:
    """speedup, shard, max_backlog_ns, packets: a grid of replay speeds in one job.

    With A_i the work up to and with packet i less its arrival, and B_i the same without its own work, the backlog after
    packet i is A_i - min over j <= i of B_j.  Packets are range-partitioned by engine and time, so that no task holds an
    engine; a task sums its stretch up for all speeds, and windows run over the stretches, one a task and engine.
    """
    start = worked.groupBy("shard").agg(F.min(micros(F.col("ts"))).alias("t0"))
    rows = worked.select("shard", "ts", "flow_id", "pkt_no", "work_ns").join(F.broadcast(start), "shard")  # a row an engine
    rows = rows.select(F.col("shard").cast("int").alias("shard"), (micros(F.col("ts")) - F.col("t0")).alias("at"), "work_ns", F.col("flow_id").cast("long").alias("flow_id"), F.col("pkt_no").cast("long").alias("pkt_no"))
    order = ("shard", "at", "flow_id", "pkt_no")
    parts = rows.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(_stretches([int(s) for s in speedups]), "shard int, at long, flow_id long, pkt_no long, speedup int, work long, n long, most long, least long, inside long")
    before = Window.partitionBy("shard", "speedup").orderBy("at", "flow_id", "pkt_no").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("base", F.coalesce(F.sum("work").over(before), F.lit(0)))
    parts = parts.withColumn("earlier", F.min(F.col("base") + F.col("least")).over(before))
    worst = F.greatest("inside", F.col("base") + F.col("most") - F.col("earlier"))  # null of the first stretch is skipped
    return parts.groupBy("speedup", "shard").agg(F.max(worst).alias("max_backlog_ns"), F.sum("n").alias("packets"))


def zero_drop(grid: DataFrame, buffer_ns: int) -> DataFrame:
    """speedup, max_backlog_ns, zero_drop: no engine's backlog exceeds the buffer."""
    return grid.groupBy("speedup").agg(F.max("max_backlog_ns").alias("max_backlog_ns")).withColumn("zero_drop", F.col("max_backlog_ns") <= buffer_ns)


def finite_queue(worked: DataFrame, speedup: int, buffer_ns: int) -> DataFrame:
    """shard, packets, dropped: exact drops of a finite buffer.  Sequential in an engine, one task each."""

    def serve(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["at", "flow_id", "pkt_no"])
        at = ((rows["at"] - rows["at"].min()).to_numpy() * 1000) // speedup
        waiting, before, dropped = 0, 0, 0
        for t, w in zip(at, rows["work_ns"].to_numpy()):
            waiting = max(0, waiting - int(t - before))
            before = t
            if waiting + w > buffer_ns:
                dropped += 1
            else:
                waiting += int(w)
        return pd.DataFrame({"shard": [rows["shard"].iloc[0]], "packets": [len(rows)], "dropped": [dropped]})

    rows = worked.select("shard", micros(F.col("ts")).alias("at"), "flow_id", "pkt_no", "work_ns")
    return rows.groupBy("shard").applyInPandas(serve, "shard int, packets long, dropped long")


def pool_demand(flows: DataFrame, chunk_bytes: int, buffers: tuple[str, ...] = ("up_bytes", "down_bytes", "hdr_bytes")) -> DataFrame:
    """flows + chunks, waste: at least one chunk a buffer, linked ones as it grows."""
    need = [F.greatest(F.ceil(F.col(b) / chunk_bytes), F.lit(1)).cast("long") for b in buffers]
    rows = flows.withColumn("chunks", sum(need[1:], need[0]))
    used = sum([F.col(b) for b in buffers[1:]], F.col(buffers[0]))
    return rows.withColumn("waste", (F.col("chunks") * chunk_bytes - used).cast("long"))


def peak(flows: DataFrame, weight: str, keys: tuple[str, ...] = ("shard",)) -> DataFrame:
    """keys, peak: largest sum of ``weight`` over flows that are open at once; what ends is released after what starts."""
    ends = flows.select(*keys, F.explode(F.array(F.struct(F.col("start_ts").alias("t"), F.lit(0).alias("o"), F.col(weight).alias("d")), F.struct(F.col("end_ts").alias("t"), F.lit(1).alias("o"), (-F.col(weight)).alias("d")))).alias("e")).select(*keys, "e.*")
    ends = ends.groupBy(*keys, "t", "o").agg(F.sum("d").alias("d"))
    w = Window.partitionBy(*keys).orderBy("t", "o").rowsBetween(Window.unboundedPreceding, 0)
    return ends.withColumn("level", F.sum("d").over(w)).groupBy(*keys).agg(F.max("level").cast("long").alias("peak"))


def queue_reference(arrivals: np.ndarray, works: np.ndarray) -> np.ndarray:
    """Backlog after each packet, step by step: what tests compare with."""
    out, waiting, before = [], 0, arrivals[0] if len(arrivals) else 0
    for t, w in zip(arrivals, works):
        waiting = max(0, waiting - (t - before)) + w
        before = t
        out.append(waiting)
    return np.array(out)
