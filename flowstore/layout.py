"""Contiguous placement: one log a disk, write buffers, dump files, maps from flows to their bytes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .schema import StoreConfig


def place(units: DataFrame, config: StoreConfig, order: tuple[str, ...] = ("end_ts", "flow_id"), length: str = "n_bytes", bin_ts: str = "end_ts") -> DataFrame:
    """units + offset, wbuf_id, dump_id: running bytes of a shard in closing order.

    Two levels, so that no task holds a disk's whole log: bytes of each (shard, minute) are summed first and run over
    the minutes, 0.5 million a year; inside a minute the window runs over that minute's units only.
    """
    rows = units.withColumn("_minute", F.date_trunc("minute", F.col(bin_ts).cast("timestamp")))
    minutes = rows.groupBy("shard", "_minute").agg(F.sum(length).alias("_bytes"))
    before = Window.partitionBy("shard").orderBy("_minute").rowsBetween(Window.unboundedPreceding, -1)
    minutes = minutes.withColumn("_base", F.coalesce(F.sum("_bytes").over(before), F.lit(0))).select("shard", "_minute", "_base")
    inside = Window.partitionBy("shard", "_minute").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.join(minutes, ["shard", "_minute"])
    rows = rows.withColumn("offset", (F.col("_base") + F.coalesce(F.sum(length).over(inside), F.lit(0))).cast("long"))
    return locate(rows.drop("_minute", "_base"), config)


def locate(rows: DataFrame, config: StoreConfig) -> DataFrame:
    return rows.withColumn("wbuf_id", F.floor(F.col("offset") / config.wbuf_bytes).cast("long")).withColumn("dump_id", F.floor(F.col("offset") / config.dump_bytes).cast("long"))


def cut_chunks(buffers: DataFrame, wbuf_bytes: int, content: str = "content") -> DataFrame:
    """A buffer as chunks of at most a write buffer: columns + chunk_no, length, payload; an empty buffer has none."""
    n = F.ceil(F.length(content) / wbuf_bytes).cast("int")
    rows = buffers.filter(F.length(content) > 0).withColumn("chunk_no", F.explode(F.sequence(F.lit(0), n - 1)))
    piece = F.substring(F.col(content), F.col("chunk_no") * wbuf_bytes + 1, F.lit(wbuf_bytes))
    return rows.withColumn("payload", piece).withColumn("length", F.length("payload").cast("long")).drop(content)


ENTRY = ("part", "chunk_no", "shard", "dump_id", "offset", "length", "shared")


def flow_map(chunks: DataFrame) -> DataFrame:
    """The ordered array of (location, length) of each flow's pieces."""
    rows = chunks if "shared" in chunks.columns else chunks.withColumn("shared", F.lit(False))
    return rows.groupBy("flow_id").agg(F.array_sort(F.collect_list(F.struct(*ENTRY))).alias("entries"))


def flow_pieces(maps: DataFrame, chunks: DataFrame) -> DataFrame:
    """flow_id, part, content, pieces: bytes of the flows, by their maps, from any dump and any older copy."""
    at = maps.select("flow_id", F.explode("entries").alias("e")).select("flow_id", "e.*")
    rows = at.join(chunks.select("shard", "dump_id", "offset", "payload"), ["shard", "dump_id", "offset"])
    out = rows.groupBy("flow_id", "part").agg(F.array_sort(F.collect_list(F.struct("chunk_no", "payload"))).alias("list"))
    return out.select("flow_id", "part", F.unhex(F.array_join(F.transform("list", lambda x: F.hex(x["payload"])), "")).alias("content"), F.size("list").alias("pieces"))


def check_map(maps: DataFrame, chunks: DataFrame) -> DataFrame:
    """Map entries whose target is not there (after a dump was retired, say)."""
    at = maps.select("flow_id", F.explode("entries").alias("e")).select("flow_id", "e.*")
    return at.join(chunks.select("shard", "dump_id", "offset"), ["shard", "dump_id", "offset"], "left_anti")


def write_store(chunks: DataFrame, path: str) -> None:
    """One file for each dump, sorted by offset, in a directory for each shard."""
    chunks.repartition("shard", "dump_id").sortWithinPartitions("shard", "dump_id", "offset").write.partitionBy("shard").mode("overwrite").parquet(path)
