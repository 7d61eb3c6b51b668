"""Flow-aware load balancing: which engine handles a packet."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hashing import bounded


def _text(ip1: Column, port1: Column, ip2: Column, port2: Column) -> Column:
    return F.concat_ws(":", *(c.cast("string") for c in (ip1, port1, ip2, port2)))


def connection_key() -> Column:
    """Direction-free key: both endpoints as (ip, port), the smaller one first."""
    a, b = F.struct(F.col("src_ip").alias("ip"), F.col("src_port").alias("port")), F.struct(F.col("dst_ip").alias("ip"), F.col("dst_port").alias("port"))
    low, high = F.least(a, b), F.greatest(a, b)
    return _text(low["ip"], low["port"], high["ip"], high["port"])


def wire_key() -> Column:
    """Key in the direction of the packet; the two directions of a connection differ."""
    up = F.col("dir") == "U"
    pick = lambda a, b: F.when(up, F.col(a)).otherwise(F.col(b))
    return _text(pick("src_ip", "dst_ip"), pick("src_port", "dst_port"), pick("dst_ip", "src_ip"), pick("dst_port", "src_port"))


def symmetric_shard(packets: DataFrame, n_shards: int, hash: str = "portable") -> DataFrame:
    """Both directions of a connection go to one engine.  A narrow projection: the shuffle comes with the first window."""
    return packets.withColumn("shard", bounded(connection_key(), n_shards, hash))


def directional_shard(packets: DataFrame, n_shards: int, hash: str = "portable") -> DataFrame:
    """The control: hashed as the packet comes, so that directions of a connection may split."""
    return packets.withColumn("shard", bounded(wire_key(), n_shards, hash))
