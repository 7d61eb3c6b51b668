"""Measures of cost and accuracy, over flows, dumps, chunks and packets."""

from __future__ import annotations

import os
import time
from pathlib import Path

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import bloom as blooms
from .baselines import touched_runs

FRAME_OVERHEAD = 24
METADATA_BYTES = 32
ENTRY_BYTES = 8


def line_rate_bytes(wire_len: Column, include_overhead: bool = True) -> Column:
    return wire_len + (FRAME_OVERHEAD if include_overhead else 0)


def throughput_gbps(n_bytes: Column | float, seconds: Column | float) -> Column | float:
    return n_bytes * 8 / seconds / 1e9


def imbalance(packets: DataFrame) -> DataFrame:
    """n_shards, least, most, spread: (most - least) / mean of packets by engine."""
    by = packets.groupBy("shard").agg(F.count("*").alias("n"))
    out = by.agg(F.count("*").alias("n_shards"), F.min("n").alias("least"), F.max("n").alias("most"), F.sum("n").alias("total"))
    return out.withColumn("spread", F.round((F.col("most") - F.col("least")) * F.col("n_shards") / F.col("total"), 6))


def skip_report(store, q) -> DataFrame:
    """dumps, by_interval, by_bloom, left: dump files that each stage skips."""
    from .query import candidate_dumps

    one = lambda df, name: df.agg(F.count("*").alias(name))
    inside, left = candidate_dumps(store, q, ("interval",)), candidate_dumps(store, q)
    counts = one(store.catalog, "dumps").crossJoin(one(inside, "inside")).crossJoin(one(left, "left"))  # three single rows
    return counts.select("dumps", (F.col("dumps") - F.col("inside")).alias("by_interval"), (F.col("inside") - F.col("left")).alias("by_bloom"), "left")


def observed_fpr(store, field: str, values: list[int]) -> DataFrame:
    """value, absent, false_hits: over dumps that lack a value, how many pass its filter."""
    truth = store.entries.filter(F.col("field") == field).select("shard", "dump_id", "value").distinct()
    out = None
    for v in values:
        lacking = store.catalog.select("shard", "dump_id").join(truth.filter(F.col("value") == v), ["shard", "dump_id"], "left_anti")
        passing = blooms.probe(store.bloom, field, v, store.config.bloom_bits, store.config.bloom_k).withColumn("hit", F.lit(1))
        row = lacking.join(passing, ["shard", "dump_id"], "left").agg(F.lit(v).cast("long").alias("value"), F.count("*").alias("absent"), F.count("hit").alias("false_hits"))
        out = row if out is None else out.unionByName(row)
    return out


def lookup_steps(n: Column) -> Column:
    """Probes of a binary search in an array of n."""
    return F.ceil(F.log2(n + 1)).cast("int")


def index_space(dumps: float, flows: float, bloom_bits: int, data_bytes: float) -> dict[str, float]:
    bloom, arrays, meta = dumps * 4 * bloom_bits / 8, flows * 4 * ENTRY_BYTES, flows * METADATA_BYTES
    return {"bloom": bloom, "arrays": arrays, "metadata": meta, "ratio": (bloom + arrays + meta) / data_bytes}


def seeks(rows: DataFrame, length: str = "n_bytes") -> DataFrame:
    """seeks, bytes_read over touched rows (shard, offset, length)."""
    return touched_runs(rows, length).agg(F.coalesce(F.sum("seek"), F.lit(0)).cast("long").alias("seeks"), F.coalesce(F.sum(length), F.lit(0)).cast("long").alias("bytes_read"))


def dedup_rate(decided: DataFrame) -> DataFrame:
    """bytes, saved, rate_ppm."""
    out = decided.agg(F.sum("length").cast("long").alias("bytes"), F.coalesce(F.sum(F.when(F.col("is_dup"), F.col("length"))), F.lit(0)).cast("long").alias("saved"))
    return out.withColumn("rate_ppm", F.floor(F.col("saved") * 1_000_000 / F.col("bytes")).cast("long"))


def dedup_curve(decided: DataFrame, bin_size: int) -> DataFrame:
    """bin, bytes, saved, cum_bytes, cum_saved by position; only bins are ordered globally."""
    by = decided.groupBy(F.floor(F.col("seq") / bin_size).cast("long").alias("bin")).agg(F.sum("length").cast("long").alias("bytes"), F.coalesce(F.sum(F.when(F.col("is_dup"), F.col("length"))), F.lit(0)).cast("long").alias("saved"))
    w = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    return by.withColumn("cum_bytes", F.sum("bytes").over(w)).withColumn("cum_saved", F.sum("saved").over(w))


def dedup_entries(contents: DataFrame, pieces: tuple[int, ...], content: str = "content") -> DataFrame:
    """piece_bytes, entries, content_bytes: distinct contents, cut in pieces of each size (0: whole), that a table without
    bound holds, and their bytes; an empty content has none."""

    def cut(size: int) -> Column:
        n = F.length(content)
        entry = lambda data, length: F.struct(F.lit(size).alias("piece_bytes"), F.sha1(data).alias("hash"), length.cast("long").alias("length"))
        if not size:
            return F.array(entry(F.col(content), n))
        return F.transform(F.sequence(F.lit(0), F.ceil(n / size).cast("int") - 1), lambda i: entry(F.substring(F.col(content), i * size + 1, F.lit(size)), F.least(n - i * size, F.lit(size))))

    entries = contents.filter(F.length(content) > 0).select(F.explode(F.flatten(F.array(*map(cut, pieces)))).alias("e")).select("e.*").distinct()
    return entries.groupBy("piece_bytes").agg(F.count("*").alias("entries"), F.sum("length").cast("long").alias("content_bytes"))


def dedup_footprint(entries: Column, entry_bytes: int = 44) -> Column:
    return entries * entry_bytes


def retention_hours(disk_bytes: Column | float, gbps: Column | float, saving: Column | float = 0.0) -> Column | float:
    return disk_bytes * 8 / (gbps * 1e9 * (1 - saving)) / 3600


def seal_period(dump_bytes: Column | float, disk_bytes_per_second: Column | float) -> Column | float:
    return dump_bytes / disk_bytes_per_second


def packet_index_bytes(packets: DataFrame, entry: int = 32) -> DataFrame:
    return packets.agg((F.count("*") * entry).alias("bytes"))


def speedup(baseline_seconds: float, seconds: float) -> float:
    return baseline_seconds / seconds


def cpu_share(cpu_nanos: float, run_millis: float) -> float:
    """Busy share of tasks, from their CPU and run time as Spark's listeners report them."""
    return cpu_nanos / 1e6 / run_millis if run_millis else 0.0


class CpuMeter:
    """CPU seconds of this process and all below it (JVM, Python workers) since the meter was made, from /proc."""

    def __init__(self) -> None:
        self.began, self.before = time.perf_counter(), self.used()

    @staticmethod
    def used() -> float:
        ticks, below = os.sysconf("SC_CLK_TCK"), {}
        for stat in Path("/proc").glob("[0-9]*/stat"):
            try:
                fields = stat.read_text().rsplit(") ", 1)[1].split()
            except OSError:  # ended meanwhile
                continue
            below[int(stat.parent.name)] = (int(fields[1]), sum(map(int, fields[11:15])))
        own, total, grew = {os.getpid()}, 0, True
        while grew:
            more = {p for p, (parent, _) in below.items() if parent in own} - own
            own, grew = own | more, bool(more)
        total = sum(below[p][1] for p in own if p in below)
        return total / ticks

    def share(self, cores: int) -> float:
        busy, wall = self.used() - self.before, time.perf_counter() - self.began
        return cpu_share(busy * 1e9, wall * 1e3 * cores)


class StageTimer:
    """Seconds by stage, each ended by a materialised result."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    def run(self, name: str, frame: DataFrame) -> list:
        began = time.perf_counter()
        rows = frame.collect()  # the answer of a stage, bounded by its query
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began
        return rows

    def shares(self) -> dict[str, float]:
        total = sum(self.seconds.values()) or 1.0
        return {k: v / total for k, v in self.seconds.items()}
