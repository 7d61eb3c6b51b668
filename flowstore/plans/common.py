"""Frames that many queries start from."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from .. import balance, bloom, flows, index, layout
from .. import store as disk
from ..query import FlowStore
from ..schema import CONFIG, StoreConfig
from ..scratch import scratch_dir
from ..sources import adapters

META = ("flow_id", "flow_seq", "src_ip", "src_port", "dst_ip", "dst_port", "start_ts", "end_ts", "n_packets", "n_bytes", "shard", "dump_id")


def trade(spark: SparkSession, sf_dir: str, src: str = "customer", dst: str = "server") -> DataFrame:
    return adapters.trade_packets(spark, sf_dir, src, dst)


def sharded(spark: SparkSession, sf_dir: str, src: str = "customer", dst: str = "server", n: int = CONFIG.n_disks) -> DataFrame:
    return balance.symmetric_shard(trade(spark, sf_dir, src, dst), n)


def placed_meta(packets: DataFrame, config: StoreConfig = CONFIG) -> DataFrame:
    """Flow metadata with shard and placement; the shard is computed on flows, after aggregation."""
    meta = flows.flow_metadata(packets).withColumn("dir", _up())
    return layout.place(balance.symmetric_shard(meta, config.n_disks).drop("dir"), config)


def _up():
    from pyspark.sql import functions as F

    return F.lit("U")


def build_store(packets: DataFrame, config: StoreConfig = CONFIG) -> FlowStore:
    meta = placed_meta(packets, config)
    return FlowStore(config, meta, index.dump_intervals(meta), bloom.build(meta, config.bloom_bits, config.bloom_k), index.unsorted_entries(meta), packets)


_written: dict[tuple, str] = {}


def written(spark: SparkSession, name: str, sf_dir: str, make) -> str:
    """Path of a store in the shared folder, made by ``make(path)`` once an application and table folder."""
    key = (spark.sparkContext.applicationId, name, sf_dir)
    if key not in _written:
        path = f"{scratch_dir(spark)}/store-{name}-{uuid.uuid4().hex}"
        make(path)
        _written[key] = path
    return _written[key]


def stored(spark: SparkSession, sf_dir: str, src: str = "customer", dst: str = "server") -> FlowStore:
    """The trade trace as a store on disk, ingested once."""
    return disk.open_store(spark, written(spark, f"{src}-{dst}", sf_dir, lambda path: disk.create(trade(spark, sf_dir, src, dst), path, CONFIG)), CONFIG)


def store(spark: SparkSession, sf_dir: str, src: str = "customer", dst: str = "server", config: StoreConfig = CONFIG) -> FlowStore:
    return build_store(trade(spark, sf_dir, src, dst), config)
