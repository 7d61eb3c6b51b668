"""Flow-level deduplication: content hashes, tables with and without bound, pointers instead of bytes."""

from __future__ import annotations

from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .layout import cut_chunks
from .scratch import materialise


def content_hash(buffers: DataFrame, granularity: str = "direction", chunk_bytes: int | None = None) -> DataFrame:
    """flow_id, part, chunk_no, hash, length.  ``buffers`` holds up and down, and for ``http_body`` down_head, down_body.

    ``direction``: upstream and downstream; ``http_body``: upstream, response header, response body; ``flow``: both
    directions as one.  A part longer than ``chunk_bytes`` (a write buffer) is hashed by chunk.
    """
    parts = {"direction": ("up", "down"), "http_body": ("up", "down_head", "down_body"), "flow": ("whole",)}[granularity]
    rows = buffers.withColumn("whole", F.concat(F.coalesce("up", F.unhex(F.lit(""))), F.coalesce("down", F.unhex(F.lit(""))))) if granularity == "flow" else buffers
    pairs = F.array(*[F.struct(F.lit(p).alias("part"), F.col(p).alias("content")) for p in parts])
    rows = rows.select("flow_id", F.explode(pairs).alias("e")).select("flow_id", "e.part", "e.content").filter(F.length("content") > 0)
    if chunk_bytes:
        rows = cut_chunks(rows, chunk_bytes).withColumnRenamed("payload", "content").drop("length")
    else:
        rows = rows.withColumn("chunk_no", F.lit(0))
    return rows.select("flow_id", "part", "chunk_no", F.sha1("content").alias("hash"), F.length("content").cast("long").alias("length"))


def unbounded(hashes: DataFrame) -> DataFrame:
    """seq, hash, length -> + is_dup, src_seq: the first copy is stored, later ones point to it."""
    w = Window.partitionBy("hash", "length").orderBy("seq")
    return hashes.withColumn("src_seq", F.min("seq").over(w)).withColumn("is_dup", F.col("src_seq") < F.col("seq"))


def _simulate(policy: str, capacity: int):
    """Rows (table_no, seq, hash, length) sorted by the first two -> + is_dup, src_seq.  They stream through; what is held
    is a table of ``capacity`` entries."""

    def simulate(batches):
        current, table = None, OrderedDict()
        for batch in batches:
            dup, src = [], []
            for part, seq, digest, length in zip(*(c.to_pylist() for c in batch.columns)):
                if part != current:
                    current, table = part, OrderedDict()
                key = (digest, length)
                hit = key in table
                dup.append(hit)
                src.append(table[key] if hit else seq)
                if hit and policy == "lru":
                    table.move_to_end(key)
                elif not hit:
                    table[key] = seq
                    if len(table) > capacity:
                        table.popitem(last=False)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(dup, pa.bool_()), pa.array(src, pa.int64())], [*batch.schema.names, "is_dup", "src_seq"])

    return simulate


def in_tables(rows: DataFrame, part: Column, policy: str, capacity: int) -> DataFrame:
    """seq, hash, length, table_no, is_dup, src_seq: each table is served in order, one task at a time."""
    rows = rows.select(part.cast("int").alias("table_no"), F.col("seq").cast("long").alias("seq"), "hash", F.col("length").cast("long").alias("length"))
    return rows.repartition("table_no").sortWithinPartitions("table_no", "seq").mapInArrow(_simulate(policy, capacity), "table_no int, seq long, hash string, length long, is_dup boolean, src_seq long")


def run(hashes: DataFrame, policy: str = "fifo", capacity: int = 1024, n_tables: int = 1) -> DataFrame:
    """seq, hash, length, is_dup, src_seq under a bounded table.

    ``unbounded`` needs no order.  ``fifo`` and ``lru`` are sequential in a table: with one table the whole sequence is one
    task, exact, through which rows stream; ``n_tables`` splits the hashes by their first digits and the capacity evenly, which scales out and
    differs slightly from one global table.
    """
    if policy == "unbounded":
        return unbounded(hashes)
    part = F.pmod(F.conv(F.substring("hash", 1, 6), 16, 10).cast("long"), F.lit(n_tables)).cast("int")
    return in_tables(hashes, part, policy, max(1, capacity // n_tables))


def lru(hashes: DataFrame, capacity: int) -> DataFrame:
    """LRU without a sequential task: a hit is a re-use with fewer than ``capacity`` distinct hashes since the last use.

    Distinct hashes in between = uses in between that are their hash's last use before now; counted by a self-join on
    the interval, bucketed by position, for tables of bounded capacity.
    """
    w = Window.partitionBy("hash", "length").orderBy("seq")
    rows = hashes.withColumn("prev", F.lag("seq").over(w)).withColumn("next", F.lead("seq").over(w))
    probe = rows.filter("prev IS NOT NULL").select("seq", "prev")
    # uses u with prev < u < seq whose next use is not before seq are the distinct hashes
    uses = rows.select(F.col("seq").alias("u"), F.coalesce("next", F.lit(1 << 62)).alias("u_next"))
    span = 4096
    uses = uses.withColumn("bin", F.floor(F.col("u") / span))
    probe = probe.withColumn("bin", F.explode(F.sequence(F.floor(F.col("prev") / span), F.floor(F.col("seq") / span))))
    depth = probe.join(uses, "bin").filter((F.col("u") > F.col("prev")) & (F.col("u") < F.col("seq")) & (F.col("u_next") >= F.col("seq"))).groupBy("seq").agg(F.count("*").alias("depth"))
    out = rows.join(depth, "seq", "left").withColumn("is_dup", F.col("prev").isNotNull() & (F.coalesce("depth", F.lit(0)) < capacity))
    return out.select("seq", "hash", "length", "is_dup")


def fifo_fixpoint(hashes: DataFrame, capacity: int, rounds: int = 100) -> tuple[DataFrame, int]:
    """Exact FIFO by fixed point: guess which uses miss, rank the misses, decide anew, until nothing changes.

    A use hits iff the last insertion of its hash lies fewer than ``capacity`` insertions back.  Ranks come from a
    two-level running count (bins of 4096), so no task sees the whole sequence.  Returns the frame and the rounds used.
    """
    span = 4096
    w_bin = Window.partitionBy("bin").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    w_key = Window.partitionBy("hash", "length").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    rows = hashes.select("seq", "hash", "length", F.floor(F.col("seq") / span).alias("bin"))
    first = Window.partitionBy("hash", "length").orderBy("seq")
    state = materialise(rows.withColumn("miss", F.row_number().over(first) == 1), "fifo-0")
    for turn in range(1, rounds + 1):
        totals = state.groupBy("bin").agg(F.sum(F.col("miss").cast("long")).alias("n"))
        totals = totals.withColumn("base", F.coalesce(F.sum("n").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("bin", "base")
        ranked = state.join(totals, "bin").withColumn("rank", F.col("base") + F.coalesce(F.sum(F.col("miss").cast("long")).over(w_bin), F.lit(0)))
        last = F.last(F.when(F.col("miss"), F.col("rank")), ignorenulls=True).over(w_key)
        new = ranked.withColumn("now", last.isNull() | (F.col("rank") - last > capacity)).select("seq", "hash", "length", "bin", "miss", "now")
        new = materialise(new, f"fifo-{turn}")
        changed = new.filter(F.col("miss") != F.col("now")).count()
        state = new.select("seq", "hash", "length", "bin", F.col("now").alias("miss"))
        if not changed:
            break
    else:
        raise RuntimeError(f"no fixed point after {rounds} rounds: {changed} uses still change")
    return state.select("seq", "hash", "length", (~F.col("miss")).alias("is_dup")), turn


def rewrite_map(chunks: DataFrame, decided: DataFrame) -> DataFrame:
    """chunks (seq, flow_id, part, chunk_no, shard, dump_id, offset, length) and decisions (seq, is_dup, src_seq) ->
    entries whose location is that of the copy kept."""
    kept = chunks.select(F.col("seq").alias("src_seq"), "shard", "dump_id", "offset")
    rows = chunks.select("seq", "flow_id", "part", "chunk_no", "length").join(decided.select("seq", "is_dup", "src_seq"), "seq")
    return rows.join(kept, "src_seq").select("flow_id", "part", "chunk_no", "shard", "dump_id", "offset", "length", F.col("is_dup").alias("shared"))
