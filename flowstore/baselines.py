"""What the store is compared with: full scan, packet index on a time-ordered log, single readers, chunked dedup."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import bloom as blooms
from .layout import cut_chunks, place
from .query import FlowQuery
from .schema import StoreConfig

PACKET_DIGEST_BYTES = 32


def full_scan(meta: DataFrame, q: FlowQuery) -> DataFrame:
    """No index: every flow is read."""
    return meta.filter(q.matches() & q.overlaps("start_ts", "end_ts"))


def filter_all(packets: DataFrame, q: FlowQuery, predicate) -> DataFrame:
    return packets.filter(q.matches() & predicate)


def time_layout(packets: DataFrame, config: StoreConfig) -> DataFrame:
    """Packets in arrival order on each disk; the units are packets."""
    return place(packets, config, ("ts", "flow_id", "pkt_no"), "wire_len", "ts")


def packet_dump(packets: DataFrame, config: StoreConfig, index: bool = True) -> tuple[DataFrame, DataFrame | None]:
    """(time-ordered packets, filters of their dump files or None)."""
    log = time_layout(packets, config)
    return log, blooms.build(log, config.bloom_bits, config.bloom_k) if index else None


def packet_candidates(log: DataFrame, bloom: DataFrame, q: FlowQuery, config: StoreConfig) -> DataFrame:
    """Dump files that pass interval and filters."""
    dumps = log.groupBy("shard", "dump_id").agg(F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"), F.count("*").alias("n_packets")).filter(q.overlaps("first_ts", "last_ts"))
    for field, (low, high) in q.fields().items():
        if low == high:
            dumps = dumps.join(blooms.probe(bloom, field, low, config.bloom_bits, config.bloom_k), ["shard", "dump_id"], "left_semi")
    return dumps


def packet_index_search(log: DataFrame, bloom: DataFrame, q: FlowQuery, config: StoreConfig) -> DataFrame:
    """Packets of the tuple fields: filters skip dumps, digests of the others are searched one by one."""
    return log.join(packet_candidates(log, bloom, q, config).select("shard", "dump_id"), ["shard", "dump_id"], "left_semi").filter(q.matches())


def linear_probe_count(log: DataFrame, bloom: DataFrame, q: FlowQuery, config: StoreConfig) -> DataFrame:
    return packet_candidates(log, bloom, q, config).agg(F.count("*").alias("dumps"), F.coalesce(F.sum("n_packets"), F.lit(0)).alias("probes"))


def single_reader_dump(packets: DataFrame, ports: int = 4) -> DataFrame:
    """One reader and one log a port, in arrival order, nothing indexed."""
    return packets.withColumn("port", F.pmod("flow_id", F.lit(ports)).cast("int")).repartition(ports, "port")


def fixed_chunk_dedup(buffers: DataFrame, chunk: int, content: str = "content") -> DataFrame:
    """bytes, saved: fixed-size chunks against an unbounded table; hashes are counted with partial aggregation."""
    rows = cut_chunks(buffers, chunk, content).select(F.sha1("payload").alias("hash"), "length")
    return rows.groupBy("hash", "length").agg(F.count("*").alias("n")).agg(F.sum(F.col("n") * F.col("length")).cast("long").alias("bytes"), F.sum((F.col("n") - 1) * F.col("length")).cast("long").alias("saved"))


def content_chunks(buffers: DataFrame, average: int = 256, content: str = "content") -> DataFrame:
    """bytes, saved: content-defined chunks, cut where a rolling sum of 16 bytes has a remainder of 0."""

    def cut(batches):
        import hashlib

        import numpy as np

        for rows in batches:
            digests, sizes = [], []
            for data in rows["content"]:
                x = np.frombuffer(data, np.uint8).astype(np.uint64)
                if len(x) >= 16:
                    weights = (np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)
                    run = np.concatenate(([0], np.cumsum(weights[x.astype(np.int64)])))
                    marks = np.flatnonzero((run[16:] - run[:-16]) % average == 0) + 16
                else:
                    marks = []
                edges = [0, *[int(m) for m in marks if m < len(data)], len(data)]
                for a, b in zip(edges, edges[1:]):
                    digests.append(hashlib.sha1(data[a:b]).hexdigest())
                    sizes.append(b - a)
            yield pd.DataFrame({"hash": digests, "length": sizes})

    rows = buffers.select(F.col(content).alias("content")).filter(F.length("content") > 0).mapInPandas(cut, "hash string, length long")
    return rows.groupBy("hash", "length").agg(F.count("*").alias("n")).agg(F.sum(F.col("n") * F.col("length")).cast("long").alias("bytes"), F.sum((F.col("n") - 1) * F.col("length")).cast("long").alias("saved"))


def touched_runs(rows: DataFrame, length: str) -> DataFrame:
    """Contiguous runs of the touched bytes of each disk: a seek begins each."""
    w = Window.partitionBy("shard").orderBy("offset")
    before = F.lag(F.col("offset") + F.col(length)).over(w)
    return rows.withColumn("seek", (before.isNull() | (before != F.col("offset"))).cast("int"))

