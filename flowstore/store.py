"""A store on disk: the frames of ``query.FlowStore`` as Parquet, laid out for the three query steps.

meta: a directory a disk, sorted by dump; index: a directory a field, sorted by (disk, dump, value), so that a value range
reads few row groups; bloom: a directory a field and bucket, so that a probe reads the buckets of its positions only;
headers: packet headers of a flow side by side in the order of the log; chunks and maps: contents and where they lie.
Files hold SPAN_DUMPS dumps of a disk each, so that their number grows with the data and an answer reads the spans of its
dumps only (directories ``shard`` and ``span``).
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import balance, bloom, dedup, flows, index, layout
from .query import FlowStore
from .schema import StoreConfig
from .scratch import discard, materialise

#: small pages and row groups, so that sorted arrays can be searched by their statistics
INDEX_OPTIONS = {"parquet.page.size": str(64 << 10), "parquet.block.size": str(8 << 20)}
#: dumps of a disk in one file
SPAN_DUMPS = 64
FRAMES = ("meta", "catalog", "bloom", "index", "headers", "chunks", "maps")


def span_of(dump_id: str = "dump_id") -> Column:
    return F.floor(F.col(dump_id) / SPAN_DUMPS).cast("long")


def _write(frame: DataFrame, path: str, order: tuple[str, ...], by: tuple[str, ...] = ("shard", "span"), **options: str) -> DataFrame:
    """A file for each value of ``by``, sorted inside; the frame as it is on disk."""
    frame = frame.withColumn("span", span_of())
    frame.repartition(*dict.fromkeys((*by, "shard", "span"))).sortWithinPartitions(*by, *order).write.options(**options).partitionBy(*by).parquet(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


def assembled(packets: DataFrame, config: StoreConfig) -> DataFrame:
    """Packets whose flows are found here: by connection, idle time, FIN and RST.  ``flow_id`` becomes a hash of the
    connection and the number of the flow in it, whatever the source called it."""
    rows = flows.assign_flows(balance.symmetric_shard(packets, config.n_disks), config.idle_timeout_us).drop("closed_by")
    return rows.withColumn("flow_id", F.xxhash64(*flows.CONNECTION, "flow_seq"))


def contents(packets: DataFrame, home: DataFrame, config: StoreConfig, policy: str | None) -> tuple[DataFrame, DataFrame]:
    """(chunks, maps) of the reassembled directions: chunks of a write buffer at most, in the order of the log.  With
    ``policy`` (``unbounded``) only first copies are kept and maps point to them."""
    sides = flows.reassemble(packets).withColumn("part", F.when(F.col("dir") == "U", "up").otherwise("down")).drop("dir", "complete")
    rows = layout.cut_chunks(sides.join(home.select("flow_id", "shard", "end_ts"), "flow_id"), config.wbuf_bytes)
    rows = layout.place(rows, config, ("end_ts", "flow_id", "part", "chunk_no"), "length").drop("trace", "end_ts", "wbuf_id")
    if policy is None:
        return rows, layout.flow_map(rows)
    # the order of arrival at the table: by disk and place in its log
    rows = materialise(rows.withColumn("hash", F.sha1("payload")).withColumn("seq", F.col("offset") * config.n_disks + F.col("shard")), "chunks")
    decided = dedup.run(rows.select("seq", "hash", "length"), policy)
    kept = rows.join(decided.filter(~F.col("is_dup")).select("seq"), "seq", "left_semi").drop("seq", "hash")
    return kept, layout.flow_map(dedup.rewrite_map(rows, decided))


def create(packets: DataFrame, path: str, config: StoreConfig = StoreConfig(), assemble: bool = False, dedup_policy: str | None = None) -> FlowStore:
    """Ingest a trace: flows, their metadata and placement first, then from the written metadata catalog, filters and
    sorted arrays, packet headers and contents contiguous by flow.

    ``assemble`` finds the flows instead of trusting ``flow_id``; ``dedup_policy`` stores repeated contents once.
    """
    path, spark = path.rstrip("/"), packets.sparkSession
    rows = materialise(assembled(packets, config), "assembled") if assemble else packets
    meta = flows.flow_metadata(rows).withColumn("dir", F.lit("U"))
    meta = layout.place(balance.symmetric_shard(meta, config.n_disks).drop("dir"), config)
    written = _write(meta, f"{path}/meta", ("dump_id", "offset"))
    catalog, filters = index.dump_intervals(written), build_filters(written, config)
    catalog.repartition("shard").sortWithinPartitions("shard", "dump_id").write.parquet(f"{path}/catalog")
    filters.write.partitionBy("field", "bucket").parquet(f"{path}/bloom")
    entries = _write(index.unsorted_entries(written), f"{path}/index", ("shard", "dump_id", "value", "ptr"), ("field",), **INDEX_OPTIONS)
    home = written.select("trace", "flow_id", "flow_seq", "shard", "dump_id", "offset", "end_ts")
    keys = ["trace", "flow_id", *(["flow_seq"] if "flow_seq" in rows.columns else [])]
    headers = rows.drop("payload", "shard").join(home.select(*keys, "shard", "dump_id", F.col("offset").alias("flow_offset")), keys)
    headers = _write(headers, f"{path}/headers", ("dump_id", "flow_offset", "ts", "pkt_no"), **INDEX_OPTIONS)
    pieces, maps = contents(rows, home, config, dedup_policy)
    pieces = _write(pieces, f"{path}/chunks", ("dump_id", "offset"))
    maps = _write(maps.join(home.select("flow_id", "shard", "dump_id"), "flow_id"), f"{path}/maps", ("dump_id", "flow_id"))
    # beside the frames, since a trace without contents leaves no file to read a schema from
    kept = [(name, frame.schema.json()) for name, frame in zip(FRAMES, (written, catalog, filters, entries, headers, pieces, maps))]
    spark.createDataFrame(kept, "name string, schema string").coalesce(1).write.parquet(f"{path}/schemas")
    if assemble:
        discard(rows)
    return open_store(spark, path, config)


def build_filters(meta: DataFrame, config: StoreConfig) -> DataFrame:
    return bloom.build(meta, config.bloom_bits, config.bloom_k).repartition("field", "bucket").sortWithinPartitions("field", "bucket", "shard", "dump_id")


def open_store(spark: SparkSession, path: str, config: StoreConfig = StoreConfig()) -> FlowStore:
    path = path.rstrip("/")
    kept = dict(map(tuple, spark.read.schema("name string, schema string").parquet(f"{path}/schemas").collect()))  # seven rows
    meta, catalog, filters, entries, headers, pieces, maps = (spark.read.schema(T.StructType.fromJson(json.loads(kept[name]))).parquet(f"{path}/{name}") for name in FRAMES)
    return FlowStore(config, meta.drop("span"), catalog, filters, entries.drop("span"), headers, pieces, maps)
