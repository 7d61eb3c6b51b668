"""Live capture: flows tracked with state, index entries appended as flows end, dumps sealed later."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import StructType

from ..schema import FIN, RST

#: the process that starts a stateful processor doesn't see shipped packages, so the class travels with the query
cloudpickle.register_pickle_by_value(sys.modules[__name__])

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
FLOW_SCHEMA = "src_ip long, src_port int, dst_ip long, dst_port int, flow_seq int, start_us long, end_us long, n_packets long, n_bytes long, flags int, closed_by string"
STATE_SCHEMA = "flow_seq int, start_us long, end_us long, n_packets long, n_bytes long, flags int"
CONNECTION = ("src_ip", "src_port", "dst_ip", "dst_port")


class FlowTracker(StatefulProcessor):
    """State of one connection: the open flow's numbers, a few tens of bytes.  A flow closes with FIN or RST, with a packet
    after the idle timeout, or when an event-time timer at its last packet plus the timeout fires."""

    def __init__(self, idle_us: int, end_on_fin: bool):
        self.idle_us, self.end_on_fin = idle_us, end_on_fin

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.flow = handle.getValueState("flow", STATE_SCHEMA)

    def _emit(self, key, state, how: str) -> tuple:
        return (*key, *state, how)

    def _arm(self, end_us: int) -> None:
        for timer in list(self.handle.listTimers()):
            self.handle.deleteTimer(timer)
        self.handle.registerTimer((end_us + self.idle_us) // 1000 + 1)

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        packets = pd.concat(list(rows)).sort_values(["at_us", "pkt_no"])
        state = list(self.flow.get()) if self.flow.exists() else None
        out = []
        for at, size, flags in zip(packets["at_us"].tolist(), packets["wire_len"].tolist(), packets["flags"].tolist()):
            closed = state is not None and state[3] == 0
            if state is not None and not closed and at - state[2] > self.idle_us:
                out.append(self._emit(key, state, "timeout"))
                closed = True
            if state is None or closed:
                state = [(state[0] if state else 0) + 1, at, at, 0, 0, 0]
            state = [state[0], min(state[1], at), max(state[2], at), state[3] + 1, state[4] + size, state[5] | flags]
            if self.end_on_fin and flags & (FIN | RST):
                out.append(self._emit(key, state, "fin"))
                state = [state[0], at, at, 0, 0, 0]  # remembers the count only
        self.flow.update(tuple(state))
        if state[3]:
            self._arm(state[2])
        yield pd.DataFrame(out, columns=FLOW_COLUMNS)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        state = self.flow.get() if self.flow.exists() else None
        out = []
        if state is not None and state[3]:
            out.append(self._emit(key, state, "timeout"))
            self.flow.update((state[0], state[1], state[2], 0, 0, 0))
        yield pd.DataFrame(out, columns=FLOW_COLUMNS)

    def close(self) -> None:
        pass


FLOW_COLUMNS = [*CONNECTION, "flow_seq", "start_us", "end_us", "n_packets", "n_bytes", "flags", "closed_by"]


HASH_SCHEMA = "flow_id long, dir string, chunk_no int, hash string, length long"


class ContentHasher(StatefulProcessor):
    """Chunk hashes of a direction while it arrives.  State: the next expected byte, at most a write buffer of bytes in
    order, and segments that are ahead of it.  Full write buffers are hashed at once, the rest when the flow is idle, so
    the cost is spread over the packets.  A hash object can't be kept in state; the bytes of one chunk can."""

    def __init__(self, wbuf_bytes: int, idle_us: int):
        self.wbuf_bytes, self.idle_us = wbuf_bytes, idle_us

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.head = handle.getValueState("head", "next_seq long, chunk_no int, tail binary, last_us long")
        self.ahead = handle.getListState("ahead", "seq long, payload binary")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        packets = pd.concat(list(rows))
        next_seq, chunk_no, tail, last = self.head.get() if self.head.exists() else (0, 0, b"", 0)
        tail, last, out = bytes(tail), max(last, int(packets["at_us"].max())), []
        waiting = [(int(s), bytes(p)) for s, p in self.ahead.get()] if self.ahead.exists() else []
        waiting += [(s, bytes(p)) for s, p in zip(packets["seq"].tolist(), packets["payload"].tolist()) if p]
        later = []
        for seq, payload in sorted(waiting, key=lambda x: x[0]):
            if seq > next_seq:
                later.append((seq, payload))
            elif seq + len(payload) > next_seq:
                tail += payload[next_seq - seq :]
                next_seq = seq + len(payload)
                while len(tail) >= self.wbuf_bytes:
                    out.append(self._row(key, chunk_no, tail[: self.wbuf_bytes]))
                    tail, chunk_no = tail[self.wbuf_bytes :], chunk_no + 1
        self.head.update((next_seq, chunk_no, tail, last))
        if later:
            self.ahead.put(later)
        else:
            self.ahead.clear()
        for timer in list(self.handle.listTimers()):
            self.handle.deleteTimer(timer)
        self.handle.registerTimer((last + self.idle_us) // 1000 + 1)
        yield pd.DataFrame(out, columns=HASH_COLUMNS)

    def _row(self, key, chunk_no: int, piece: bytes) -> tuple:
        import hashlib

        return (*key, chunk_no, hashlib.sha1(piece).hexdigest(), len(piece))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        out = []
        if self.head.exists():
            _, chunk_no, tail, _ = self.head.get()
            if tail:
                out.append(self._row(key, chunk_no, bytes(tail)))
            self.head.clear()
            self.ahead.clear()
        yield pd.DataFrame(out, columns=HASH_COLUMNS)

    def close(self) -> None:
        pass


HASH_COLUMNS = ["flow_id", "dir", "chunk_no", "hash", "length"]


def hash_content(packets: DataFrame, wbuf_bytes: int, idle_us: int, late: str = "1 hour") -> DataFrame:
    """Chunk hashes of a live stream of packets with payload."""
    packets.sparkSession.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKSDB)
    rows = live(packets, late).select("flow_id", "dir", "event_time", "at_us", "seq", "payload")
    return rows.groupBy("flow_id", "dir").transformWithStateInPandas(ContentHasher(wbuf_bytes, idle_us), StructType.fromDDL(HASH_SCHEMA), "Append", "EventTime")


def live(packets: DataFrame, late: str = "1 hour") -> DataFrame:
    """Event time as a zoned timestamp (a watermark needs one), with a watermark."""
    return packets.withColumn("event_time", F.col("ts").cast("timestamp")).withWatermark("event_time", late).withColumn("at_us", F.unix_micros("event_time"))


def track_flows(packets: DataFrame, idle_us: int, end_on_fin: bool = True, late: str = "1 hour") -> DataFrame:
    """Closed flows of a live stream of packets."""
    packets.sparkSession.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKSDB)
    rows = live(packets, late).select(*CONNECTION, "event_time", "at_us", "pkt_no", "wire_len", "flags")
    return rows.groupBy(*CONNECTION).transformWithStateInPandas(FlowTracker(idle_us, end_on_fin), StructType.fromDDL(FLOW_SCHEMA), "Append", "EventTime")


def sessions(packets: DataFrame, gap: str = "24 hours", late: str = "1 hour") -> DataFrame:
    """The same by built-in session windows, for connections that end by idle time only."""
    rows = live(packets, late)
    out = rows.groupBy(*CONNECTION, F.session_window("event_time", gap).alias("w")).agg(F.min("at_us").alias("start_us"), F.max("at_us").alias("end_us"), F.count("*").alias("n_packets"), F.sum("wire_len").cast("long").alias("n_bytes"))
    return out.drop("w")


def source(spark: SparkSession, schema: StructType, path: str, max_per_batch: int = 1, pattern: str = "*.parquet") -> DataFrame:
    """Files as a stream, at most ``max_per_batch`` of them a round: bounded work keeps latency even."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_per_batch).option("pathGlobFilter", pattern).parquet(path)


class IndexWriter:
    """Two-step index: ``append`` adds unsorted entries of closed flows, ``seal`` sorts those of a full dump.

    Every batch writes its own directory named by its number, so that a batch that is run again replaces itself.
    """

    def __init__(self, path: str, n_disks: int, dump_bytes: int):
        self.path, self.n_disks, self.dump_bytes = path.rstrip("/"), n_disks, dump_bytes

    def append(self, flows: DataFrame, batch: int) -> None:
        from pyspark.sql import Window

        from ..hashing import bounded

        spark = flows.sparkSession
        key = F.concat_ws(":", *[F.col(c).cast("string") for c in CONNECTION])
        rows = flows.withColumn("shard", bounded(key, self.n_disks)).withColumn("flow_id", F.xxhash64(*CONNECTION, "flow_seq"))
        done = self.offsets(spark, batch)  # one row a disk
        w = Window.partitionBy("shard").orderBy("end_us", "flow_id").rowsBetween(Window.unboundedPreceding, -1)
        rows = rows.join(F.broadcast(done), "shard", "left").withColumn("offset", F.coalesce("used", F.lit(0)) + F.coalesce(F.sum("n_bytes").over(w), F.lit(0)))
        rows = rows.withColumn("dump_id", F.floor(F.col("offset") / self.dump_bytes).cast("long")).drop("used")
        rows.write.mode("overwrite").parquet(f"{self.path}/meta/batch={batch}")
        written = spark.read.parquet(f"{self.path}/meta/batch={batch}")
        ends = written.groupBy("shard").agg(F.max(F.col("offset") + F.col("n_bytes")).alias("here"))
        total = done.join(ends, "shard", "full").select("shard", F.greatest(F.coalesce("used", F.lit(0)), F.coalesce("here", F.lit(0))).cast("long").alias("used"))
        total.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/offsets/batch={batch}")

    def offsets(self, spark: SparkSession, batch: int) -> DataFrame:
        """Bytes used on each disk before ``batch``."""
        empty = spark.createDataFrame([], "shard int, used long")
        try:
            rows = spark.read.parquet(f"{self.path}/offsets")
        except Exception as e:  # nothing written yet
            if "PATH_NOT_FOUND" not in str(e):
                raise
            return empty
        return rows.filter(F.col("batch") < batch).groupBy("shard").agg(F.max("used").alias("used"))

    def meta(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(f"{self.path}/meta").drop("batch")

    def seal(self, spark: SparkSession) -> DataFrame:
        """Sorted entries of the dumps that a later flow has followed; a job of its own, away from the engines."""
        from ..index import seal_dump, unsorted_entries

        meta = self.meta(spark)
        newest = meta.groupBy("shard").agg(F.max("dump_id").alias("newest"))
        closed = meta.select("shard", "dump_id").distinct().join(newest, "shard").filter("dump_id < newest")
        return seal_dump(unsorted_entries(meta), closed)
