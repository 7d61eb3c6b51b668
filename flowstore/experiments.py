"""The experiments, one tidy row a setting.  Columns that depend on the clock are measured in ``bench.py``, never here."""

from __future__ import annotations

import datetime as dt
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import balance, baselines, capacity, dedup, flows, metrics, query
from .plans.common import build_store, placed_meta, sharded, store, trade
from .query import FlowQuery
from .schema import CONFIG
from .sources import adapters, generator

Frames = list[DataFrame]


def _rows(frames: Frames) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def w1_buffer_sweep(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = tuple(4096 << k for k in range(0, 11, 2))) -> DataFrame:
    """Write-buffer size against buffers written and their fill."""
    meta = placed_meta(trade(spark, sf_dir)).groupBy("shard").agg(F.sum("n_bytes").cast("long").alias("bytes"))
    grid = spark.createDataFrame([(s,) for s in sizes], "wbuf_bytes long")
    rows = meta.crossJoin(F.broadcast(grid)).withColumn("n", F.ceil(F.col("bytes") / F.col("wbuf_bytes")))  # disks x settings
    return rows.groupBy("wbuf_bytes").agg(F.sum("n").cast("long").alias("buffers"), F.sum("bytes").cast("long").alias("bytes")).withColumn("fill_ppm", F.floor(F.col("bytes") * 1_000_000 / (F.col("buffers") * F.col("wbuf_bytes"))).cast("long"))


def buffer_sweep(spark: SparkSession, sf_dir: str, folder: str, mode: str = "direct", sizes: tuple[int, ...] = (64 << 10, 512 << 10, 4 << 20)) -> list[dict]:
    """Measured: packets written with row groups of each size (``direct``), or of Parquet's own (``buffered``), rows a
    second of wall time.  For reports, not for registered queries."""
    import time

    rows, out = trade(spark, sf_dir).persist(), []
    total = rows.agg(F.sum("wire_len"), F.count("*")).first()
    for size in sizes:
        writer = rows.write.mode("overwrite")
        began = time.perf_counter()
        (writer.option("parquet.block.size", str(size)) if mode == "direct" else writer).parquet(f"{folder}/{mode}-{size}")
        seconds = time.perf_counter() - began
        out.append({"mode": mode, "wbuf_bytes": size, "seconds": seconds, "gbps": metrics.throughput_gbps(total[0], seconds), "packets": total[1]})
    rows.unpersist()
    return out


#: modelled cost of a packet in nanoseconds: (of each byte x 1000, of each packet); capture systems differ in the second
SYSTEMS = {"store": (200, 0), "packet_index": (205, 0), "single_reader": (250, 1600), "single_reader_fast": (250, 1100)}


def w2_fixed_size(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (64, 128, 256, 512, 1024, 1500), rate: int = 40) -> DataFrame:
    """Packets of one size at 40 Gbps, a frame for each line item, through balancing and flow metadata: frames, flows and
    bytes captured, arrival of the last frame, and the modelled rate of each system."""
    n, frames = adapters.table(spark, sf_dir, "lineitem").count(), []
    for size in sizes:
        packets = balance.symmetric_shard(generator.synthetic(spark, size, rate, n), CONFIG.n_disks)
        meta = flows.flow_metadata(packets.withColumn("flow_seq", F.lit(1)))
        row = meta.agg(F.sum("n_packets").alias("frames"), F.count("*").alias("flows"), F.sum("n_bytes").cast("long").alias("bytes"))
        frames.append(row.crossJoin(packets.agg(F.max("at_ns").alias("last_ns"))).withColumn("packet_len", F.lit(size)))  # single rows
    offered = lambda size: rate * 10**9 // (8 * (size + metrics.FRAME_OVERHEAD))
    rates = [(size, name, min(offered(size), 10**12 // (per_byte * size + per_packet * 1000)) * size * 8 // 10**6) for size in sizes for name, (per_byte, per_packet) in SYSTEMS.items()]
    return _rows(frames).join(F.broadcast(spark.createDataFrame(rates, "packet_len int, system string, modelled_mbps long")), "packet_len")


#: modelled nanoseconds for a packet of the replayed trace, by configuration
REPLAY = {"capture": 800_000, "flows": 900_000, "flows_index": 1_000_000, "packet_capture": 800_000, "packet_index": 1_500_000}


def w3_replay(spark: SparkSession, sf_dir: str, speeds: tuple[int, ...] = (10_000, 30_000, 60_000, 100_000)) -> DataFrame:
    """Replay of the trade trace at several speeds by configuration: modelled backlog and whether nothing is dropped."""
    packets, frames = sharded(spark, sf_dir), []
    for name, nanos in REPLAY.items():
        z = capacity.zero_drop(capacity.backlog(capacity.work(packets, 40_000, nanos), list(speeds)), 2_000_000_000)
        frames.append(z.withColumn("configuration", F.lit(name)))
    return _rows(frames).select("configuration", "speedup", "max_backlog_ns", "zero_drop")


#: levels of aggregation and how many pairs of each
PAIR_LEVELS = (("customer", "server", 3), ("nation", "server", 3), ("region", "server", 2), ("region", "cluster", 2))


def pair_counts(spark: SparkSession, sf_dir: str, src: str, dst: str, take: int) -> DataFrame:
    """The pairs with most flows at a level, by rank: src_ip, dst_ip, flows."""
    by = trade(spark, sf_dir, src, dst).groupBy("src_ip", "dst_ip").agg(F.count_distinct("flow_id").alias("flows"))
    return by.orderBy(F.desc("flows"), "src_ip", "dst_ip").limit(take)


#: packets of a trade flow lie within a second; so much apart, a flow lasts most of a day and flows interleave
STRETCH = 86_400


def w4_pair_queries(spark: SparkSession, sf_dir: str, stretch: int = 1) -> DataFrame:
    """All flows between two addresses, ten pairs from few to many matches: seeks and bytes of the flow store and of the
    packet log.  ``stretch`` spaces the packets of each flow, so that flows interleave."""
    frames = []
    for src, dst, take in PAIR_LEVELS:
        packets = generator.stretch(sharded(spark, sf_dir, src, dst), stretch)
        pairs = F.broadcast(pair_counts(spark, sf_dir, src, dst, take))  # ``take`` rows
        meta = placed_meta(packets.drop("shard")).join(pairs, ["src_ip", "dst_ip"])
        log = baselines.time_layout(packets, CONFIG).join(pairs, ["src_ip", "dst_ip"])

        def seeks(rows: DataFrame, size: str, name: str) -> DataFrame:
            from pyspark.sql import Window

            before = F.lag(F.col("offset") + F.col(size)).over(Window.partitionBy("src_ip", "dst_ip", "shard").orderBy("offset"))
            return rows.withColumn("s", (before.isNull() | (before != F.col("offset"))).cast("long")).groupBy("src_ip", "dst_ip").agg(F.sum("s").alias(name), F.sum(size).cast("long").alias("bytes"), F.max("flows").alias("flows"))

        both = seeks(meta, "n_bytes", "flow_seeks").join(seeks(log, "wire_len", "packet_seeks").drop("bytes", "flows"), ["src_ip", "dst_ip"])
        frames.append(both.select(F.lit(f"{src}-{dst}").alias("level"), "src_ip", "dst_ip", "flows", "bytes", "flow_seeks", "packet_seeks"))
    return _rows(frames)


NEEDLE_AT = dt.datetime(1997, 6, 1, 12, 0, 0)
FILL_REPEATS = 2
Q_TYPES = {
    "q1": FlowQuery.parse(src_ip=generator.ABSENT_ADDRESS),
    "q2": FlowQuery.parse(src_ip=generator.NEEDLE_NET + 1),
    "q3": FlowQuery(src_ip=(generator.NEEDLE_NET + 240, generator.NEEDLE_NET + 255)),
    "q4": FlowQuery(src_ip=(generator.NEEDLE_NET, generator.NEEDLE_NET + 199)),
}


def filled_store(spark: SparkSession, sf_dir: str, repeats: int = FILL_REPEATS):
    return build_store(generator.fill(trade(spark, sf_dir), repeats, generator.needles(spark, NEEDLE_AT)))


def w5_query_type(spark: SparkSession, sf_dir: str, kind: str, repeats: int = FILL_REPEATS) -> DataFrame:
    """One of the four query types over the whole period of a filled store: dumps left by the filters, flows, bytes."""
    s, q = filled_store(spark, sf_dir, repeats), Q_TYPES[kind]
    left = query.candidate_dumps(s, q).agg(F.count("*").alias("candidates"))
    found = query.search(s, q).agg(F.count("*").alias("flows"), F.coalesce(F.sum("n_bytes"), F.lit(0)).cast("long").alias("bytes"))
    return s.catalog.agg(F.count("*").alias("dumps")).crossJoin(left).crossJoin(found)  # single rows


def w7_capacity_sweep(spark: SparkSession, sf_dir: str, capacities: tuple[int, ...] = (16, 64, 256, 1024)) -> DataFrame:
    """Dedup rate by size of the FIFO table, with its memory."""
    from .plans.content import sequence

    rows, frames = sequence(spark, sf_dir), []
    for c in capacities:
        frames.append(metrics.dedup_rate(dedup.run(rows, "fifo", c)).withColumn("capacity", F.lit(c)))
    return _rows(frames).withColumn("table_bytes", F.col("capacity") * 44).select("capacity", "bytes", "saved", "rate_ppm", "table_bytes")


def w8_dedup_capacity(spark: SparkSession, sf_dir: str, speeds: tuple[int, ...] = (10_000, 30_000, 100_000, 300_000, 1_000_000)) -> DataFrame:
    """Zero-drop speed with and without hashing of contents (modelled)."""
    frames = []
    for kind in ("none", "amortised", "burst"):
        z = capacity.zero_drop(capacity.backlog(capacity.work(sharded(spark, sf_dir), 40_000, 1_000_000, kind, 80_000), list(speeds)), 2_000_000_000)
        frames.append(z.select(F.lit(kind).alias("hash_cost"), "speedup", "zero_drop"))
    return _rows(frames)


def w9_balance(spark: SparkSession, sf_dir: str, counts: tuple[int, ...] = (2, 4, 8, 16, 32, 64)) -> DataFrame:
    """Spread of packets over engines under the symmetric hash."""
    return _rows([metrics.imbalance(sharded(spark, sf_dir, n=n)) for n in counts])


def w10_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index space at published sizes and at this store's."""
    paper = metrics.index_space(72_000, 72_000 * 32_768, 1 << 20, 72e12)
    one = spark.createDataFrame([("published", int(paper["bloom"]), int(paper["arrays"]), int(paper["metadata"]), 72 * 10**12)], "scale string, bloom long, arrays long, metadata long, data long")
    t = store(spark, sf_dir).catalog.agg(F.count("*").alias("d"), F.sum("n_flows").alias("f"), F.sum("n_bytes").cast("long").alias("data"))
    own = t.select(F.lit("tables").alias("scale"), (F.col("d") * 4 * (CONFIG.bloom_bits // 8)).alias("bloom"), (F.col("f") * 32).alias("arrays"), (F.col("f") * 32).alias("metadata"), "data")
    return one.unionByName(own)


def w11_stream_batch_equal(spark: SparkSession, sf_dir: str, idle_us: int = 86_400_000_000) -> DataFrame:
    """Events as a stream of files through the flow tracker, against the batch assignment: flows in both, in one only.

    The stream is closed by a packet far ahead, so that every session ends before the last watermark.
    """
    import uuid

    from . import streaming
    from .scratch import scratch_dir

    folder = f"{scratch_dir(spark)}/stream-{uuid.uuid4().hex}"
    packets = adapters.event_packets(spark, sf_dir)
    packets.repartitionByRange(4, "ts").write.parquet(f"{folder}/in")
    closing = packets.limit(1).withColumn("ts", F.to_timestamp_ntz(F.lit("2030-01-01 00:00:00"))).withColumn("src_ip", F.lit(0).cast("long"))
    closing.write.parquet(f"{folder}/end")
    spark.read.schema(packets.schema).parquet(f"{folder}/end").write.mode("append").parquet(f"{folder}/in")
    live = streaming.track_flows(streaming.source(spark, packets.schema, f"{folder}/in", 100), idle_us, end_on_fin=False)
    name = f"flows_{uuid.uuid4().hex}"
    run = live.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/checkpoint").queryName(name).trigger(availableNow=True).start()
    run.awaitTermination()
    tracked = spark.read.parquet(f"{folder}/out").filter("src_ip <> 0").select("src_ip", "dst_ip", "start_us", "end_us", "n_packets", "n_bytes")
    batch = flows.assign_flows(packets, idle_us, end_on_fin=False).groupBy("src_ip", "dst_ip", "flow_seq").agg(
        F.min(flows.micros(F.col("ts"))).alias("start_us"), F.max(flows.micros(F.col("ts"))).alias("end_us"), F.count("*").alias("n_packets"), F.sum("wire_len").cast("long").alias("n_bytes")
    ).drop("flow_seq")
    count = lambda df, name: df.agg(F.count("*").alias(name))
    return count(tracked.intersectAll(batch), "both").crossJoin(count(tracked.exceptAll(batch), "stream_only")).crossJoin(count(batch.exceptAll(tracked), "batch_only"))  # single rows


def w12_alert_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flows of alerts by server: labels mark toxic documents."""
    marks = adapters.table(spark, sf_dir, "labels").filter("toxic = 1").select(F.col("doc_id").cast("long").alias("flow_id")).distinct()
    meta = flows.flow_metadata(adapters.web_packets(spark, sf_dir)).join(marks, "flow_id", "left_semi")
    return meta.groupBy("dst_ip").agg(F.count("*").alias("flows"), F.sum("n_bytes").cast("long").alias("bytes"))


def w12_signature(spark: SparkSession, sf_dir: str) -> DataFrame:
    """flow_id, item_id: flows whose body holds a whole benchmark passage.

    Bodies and passages, split at spaces after line feeds became spaces, meet on the passage's first whole tokens,
    hashed: those behind its first space and before its last, six at most, which any body that holds it has as whole
    tokens too.  Only then is the body searched.  Passages without such a token are searched for in every body.
    """
    spaced = lambda c: F.regexp_replace(c, "\n", " ")
    key = lambda w, at, size: F.xxhash64(F.array_join(F.slice(w, at, size), " "))
    items = adapters.table(spark, sf_dir, "benchmark").select("item_id", spaced("text").alias("passage")).filter("passage IS NOT NULL")
    w = F.split("passage", " ")
    items = items.withColumn("width", F.least(F.greatest(F.size(w) - 2, F.lit(0)), F.lit(6)))
    docs = adapters.table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("flow_id"), spaced("text").alias("body")).filter("body IS NOT NULL")
    widths = sorted(r["width"] for r in items.select("width").distinct().collect())  # seven values at most
    frames = []
    for width in widths:
        some = items.filter(F.col("width") == width)
        if not width:
            frames.append(docs.join(some, F.contains("body", "passage")).select("flow_id", "item_id"))
            continue
        some = some.select("item_id", "passage", key(w, 2, width).alias("key"))
        toks = docs.withColumn("w", F.split("body", " "))
        places = F.when(F.size("w") >= width, F.sequence(F.lit(1), F.size("w") - width + 1))
        keys = toks.select("flow_id", F.explode(F.array_distinct(F.transform(places, lambda i: key(F.col("w"), i, width)))).alias("key"))  # noqa: B023
        candidates = keys.join(some.select("key", "item_id"), "key").select("flow_id", "item_id").distinct()
        frames.append(candidates.join(some.drop("key"), "item_id").join(docs, "flow_id").filter(F.contains("body", "passage")).select("flow_id", "item_id"))
    return _rows(frames) if frames else docs.select("flow_id").limit(0).crossJoin(items.select("item_id"))


def w12_retrans_hot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Servers by retransmitted packets."""
    rows = flows.packet_anomalies(trade(spark, sf_dir)).groupBy("dst_ip").agg(F.count(F.when(F.col("retransmission"), 1)).alias("retransmissions"), F.count("*").alias("packets"))
    return rows.orderBy(F.desc("retransmissions"), "dst_ip").limit(5)

