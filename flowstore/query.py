"""Flow queries: fields, and the three steps dump filtering, flow filtering, packet filtering."""

from __future__ import annotations

import datetime as dt
import ipaddress
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bloom as blooms
from . import pktfilter
from .schema import TUPLE_FIELDS, StoreConfig

#: So many candidate dumps may come to the driver and become literals; beyond, they stay a frame for a semi-join.
LITERAL_DUMPS = 10_000


def value_range(text: str | int | None, is_ip: bool) -> tuple[int, int] | None:
    """``a.b.c.d``, ``a.b.c.d/len`` (host bits are dropped), ``x-y``, a number; ``*`` or None: any (None)."""
    if text is None or text == "*":
        return None
    if isinstance(text, int):
        return text, text
    number = lambda s: int(ipaddress.IPv4Address(s.strip())) if is_ip and "." in s else int(s)
    if "/" in text:
        net = ipaddress.IPv4Network(text.strip(), strict=False)
        return int(net.network_address), int(net.broadcast_address)
    low, dash, high = text.partition("-")
    return (number(low), number(high)) if dash else (number(low), number(low))


def _time(value: str | dt.datetime | None) -> dt.datetime | None:
    return dt.datetime.fromisoformat(value) if isinstance(value, str) else value


@dataclass(frozen=True)
class FlowQuery:
    """A conjunction of at most six fields; a field that is None matches everything."""

    t_from: dt.datetime | None = None
    t_to: dt.datetime | None = None
    src_ip: tuple[int, int] | None = None
    dst_ip: tuple[int, int] | None = None
    src_port: tuple[int, int] | None = None
    dst_port: tuple[int, int] | None = None
    packet_filter: str | None = None

    @classmethod
    def parse(cls, t_from=None, t_to=None, src_ip=None, dst_ip=None, src_port=None, dst_port=None, packet_filter=None) -> FlowQuery:
        return cls(_time(t_from), _time(t_to), value_range(src_ip, True), value_range(dst_ip, True), value_range(src_port, False), value_range(dst_port, False), packet_filter)

    def fields(self) -> dict[str, tuple[int, int]]:
        return {f: getattr(self, f) for f in TUPLE_FIELDS if getattr(self, f) is not None}

    def mirrored(self) -> FlowQuery:
        """The same with client and server exchanged."""
        return replace(self, src_ip=self.dst_ip, dst_ip=self.src_ip, src_port=self.dst_port, dst_port=self.src_port)

    def overlaps(self, start: str, end: str) -> Column:
        """Closed intervals; an absent bound is open."""
        tests = [F.lit(True)]
        if self.t_to is not None:
            tests.append(F.col(start) <= F.lit(self.t_to).cast("timestamp_ntz"))
        if self.t_from is not None:
            tests.append(F.col(end) >= F.lit(self.t_from).cast("timestamp_ntz"))
        return reduce(Column.__and__, tests)

    def matches(self) -> Column:
        """The tuple fields as a plain predicate."""
        return reduce(Column.__and__, [F.col(f).between(*r) for f, r in self.fields().items()], F.lit(True))


@dataclass
class FlowStore:
    """Frames of a store: flow metadata, catalog and filters of dump files, index entries, packets, chunks and maps."""

    config: StoreConfig
    meta: DataFrame
    catalog: DataFrame
    bloom: DataFrame
    entries: DataFrame
    packets: DataFrame | None = None
    chunks: DataFrame | None = None
    maps: DataFrame | None = None
    open_entries: DataFrame | None = None

    def register(self, prefix: str = "") -> None:
        """The frames as views for SQL users."""
        for name, frame in (("packets", self.packets), ("flow_meta", self.meta), ("dump_catalog", self.catalog), ("dump_bloom", self.bloom), ("flow_index", self.entries), ("flow_chunks", self.chunks), ("flow_map", self.maps)):
            if frame is not None:
                frame.createOrReplaceTempView(prefix + name)


def candidate_dumps(store: FlowStore, q: FlowQuery, stages: tuple[str, ...] = ("interval", "bloom"), range_probe_limit: int = 0) -> DataFrame:
    """Step 1: dumps whose interval overlaps and whose filters may hold every single value.  Ranges pass, unless they
    hold at most ``range_probe_limit`` values, which are then probed one by one."""
    out = store.catalog.select("shard", "dump_id", "first_ts", "last_ts")
    if "interval" in stages:
        out = out.filter(q.overlaps("first_ts", "last_ts"))
    out = out.select("shard", "dump_id")
    if "bloom" in stages:
        for field, (low, high) in q.fields().items():
            if high - low + 1 <= max(1, range_probe_limit) and low <= high:
                hits = [blooms.probe(store.bloom, field, v, store.config.bloom_bits, store.config.bloom_k) for v in range(low, high + 1)]
                out = out.join(reduce(DataFrame.unionByName, hits).distinct(), ["shard", "dump_id"], "left_semi")
    return out


def small_candidates(dumps: DataFrame) -> DataFrame | None:
    """The candidates as a broadcast table if they are at most LITERAL_DUMPS, so that the index is joined where it lies;
    None if there are none, and then no index is touched.  More candidates stay a frame for a shuffle join."""
    rows = dumps.limit(LITERAL_DUMPS + 1).collect()
    if not rows:
        return None
    return F.broadcast(dumps.sparkSession.createDataFrame(rows, dumps.schema)) if len(rows) <= LITERAL_DUMPS else dumps


def lookup(entries: DataFrame, dumps: DataFrame, q: FlowQuery, mode: str = "group") -> DataFrame:
    """Step 2: (shard, dump_id, ptr) in the index of the candidate dumps whose values lie in all constrained fields.

    ``group`` reads each needed array once and gathers a bit for each field by pointer, in one shuffle; ``semi`` chains semi-joins;
    ``intersect`` uses set intersection.  All three give the same rows.
    """
    rows = entries.join(dumps, ["shard", "dump_id"], "left_semi")
    fields, key = q.fields(), ["shard", "dump_id", "ptr"]
    if not fields:
        return rows.filter(F.col("field") == TUPLE_FIELDS[0]).select(*key).distinct()
    hit = lambda f: (F.col("field") == f) & F.col("value").between(*fields[f])
    if mode == "group":
        bit = reduce(lambda c, kf: c.when(F.col("field") == kf[1], F.lit(1 << kf[0])), list(enumerate(fields))[1:], F.when(F.col("field") == next(iter(fields)), F.lit(1)))
        seen = rows.filter(reduce(Column.__or__, map(hit, fields))).groupBy(*key).agg(F.bit_or(bit).alias("seen"))
        return seen.filter(F.col("seen") == (1 << len(fields)) - 1).select(*key)
    each = [rows.filter(hit(f)).select(*key).distinct() for f in fields]
    if mode == "semi":
        return reduce(lambda a, b: a.join(b, key, "left_semi"), each)
    return reduce(DataFrame.intersect, each)


def search(store: FlowStore, q: FlowQuery, stages: tuple[str, ...] = ("interval", "bloom", "array"), lookup_mode: str = "group", metadata: str = "lazy", include_open: bool = True, round_trip: bool = False) -> DataFrame:
    """Flow metadata of the matching flows.

    ``stages`` leaves steps out for ablation (without ``array`` the metadata are filtered directly).  ``metadata``:
    ``lazy`` reads metadata only of pointers found; ``eager`` carries them along from the start, as rows of the index.
    ``round_trip`` brings the candidate dumps to the driver first (see ``small_candidates``), for stores on disk.
    """
    dumps = candidate_dumps(store, q, tuple(s for s in stages if s != "array"))
    if round_trip:
        dumps = small_candidates(dumps)
        if dumps is None:
            return store.meta.limit(0)
    recheck = q.overlaps("start_ts", "end_ts")
    if "array" not in stages:
        return store.meta.join(dumps, ["shard", "dump_id"], "left_semi").filter(q.matches() & recheck)
    entries = store.entries
    if include_open and store.open_entries is not None:  # not sealed yet: answered by a scan of the unsorted tail
        entries = entries.unionByName(store.open_entries)
    if metadata == "eager":
        both = store.meta.join(dumps, ["shard", "dump_id"], "left_semi")
        found = lookup(entries, dumps, q, lookup_mode)
        return both.join(found.withColumnRenamed("ptr", "flow_id"), ["shard", "dump_id", "flow_id"], "left_semi").filter(recheck)
    found = lookup(entries, dumps, q, lookup_mode).withColumnRenamed("ptr", "flow_id")
    return store.meta.join(found, ["shard", "dump_id", "flow_id"], "left_semi").filter(recheck)


def timed_search(store: FlowStore, q: FlowQuery, timer) -> list:
    """A search whose steps end in results of their own, for ``timer`` (``metrics.StageTimer``): catalog and filters,
    sorted arrays, metadata.  Every answer comes to the driver, so only for queries with few candidates and flows."""
    spark = store.meta.sparkSession
    dumps = timer.run("filters", candidate_dumps(store, q))
    if not dumps:
        return []
    found = timer.run("arrays", lookup(store.entries, F.broadcast(spark.createDataFrame(dumps, "shard int, dump_id long")), q))
    if not found:
        return []
    keys = spark.createDataFrame(found, "shard int, dump_id long, flow_id long")
    return timer.run("flows", in_dumps(store.meta, keys).join(F.broadcast(keys), ["shard", "dump_id", "flow_id"], "left_semi").filter(q.overlaps("start_ts", "end_ts")))


def in_dumps(frame: DataFrame, dumps: DataFrame) -> DataFrame:
    """Rows of a stored frame that lie in ``dumps`` (shard, dump_id).  Up to LITERAL_DUMPS they become literals, so that
    only their directories and row groups are read; beyond, a semi-join."""
    rows = dumps.distinct().limit(LITERAL_DUMPS + 1).collect()
    if len(rows) > LITERAL_DUMPS:
        return frame.join(dumps.distinct(), ["shard", "dump_id"], "left_semi")
    if "span" in frame.columns:
        from .store import SPAN_DUMPS

        frame = frame.filter(F.col("span").isin(sorted({r["dump_id"] // SPAN_DUMPS for r in rows})))
    return frame.filter(F.col("shard").isin(sorted({r["shard"] for r in rows})) & F.col("dump_id").isin(sorted({r["dump_id"] for r in rows})))


def search_packets(store: FlowStore, q: FlowQuery, round_trip: bool = False) -> DataFrame:
    """Step 3: packets of the matching flows that fulfil the predicate.  In a store on disk only the dumps of these flows
    are read."""
    stored, predicate = "dump_id" in store.packets.columns, pktfilter.compile(q.packet_filter)
    keys = ["shard", "dump_id", "flow_id"] if stored else ["flow_id"]
    flows = search(store, q, round_trip=round_trip).select(*keys)
    packets = in_dumps(store.packets, flows.select("shard", "dump_id")).drop("span") if stored else store.packets
    return packets.join(flows, keys, "left_semi").filter(predicate)


def fetch(store: FlowStore, flows: DataFrame) -> DataFrame:
    """flow_id, part, content, pieces: the bytes of flows by their maps, wherever an entry points.  ``flows`` with shard
    and dump_id read only the maps and chunks of their dumps."""
    from .layout import flow_pieces

    maps, chunks = store.maps, store.chunks
    if "span" in maps.columns and {"shard", "dump_id"} <= set(flows.columns):
        maps = in_dumps(maps, flows.select("shard", "dump_id"))
    maps = maps.join(flows.select("flow_id"), "flow_id", "left_semi").select("flow_id", "entries")
    if "span" in chunks.columns:
        chunks = in_dumps(chunks, maps.select(F.explode("entries").alias("e")).select("e.shard", "e.dump_id"))
    return flow_pieces(maps, chunks)


def search_many(store: FlowStore, queries: list[tuple[str, FlowQuery]]) -> DataFrame:
    """Several queries in one job: (query_id, flow metadata).

    The queries and their constrained fields are small tables that are broadcast: to the catalog by time, to the filters
    by field and bucket of the positions of single values, to the sorted arrays by field and value.  Only pointers that
    have all fields of a query reach the metadata.
    """
    spark, config = store.meta.sparkSession, store.config
    times = [(name, q.t_from or dt.datetime(1, 1, 2), q.t_to or dt.datetime(9999, 12, 30), (1 << len(q.fields())) - 1, sum(a == b for a, b in q.fields().values())) for name, q in queries]
    table = F.broadcast(spark.createDataFrame(times, "query_id string, t_from timestamp_ntz, t_to timestamp_ntz, mask int, singles int"))
    rows = [(name, f, a, b, 1 << k) for name, q in queries for k, (f, (a, b)) in enumerate(q.fields().items())]
    fields = F.broadcast(spark.createDataFrame(rows, "query_id string, field string, low long, high long, bit int"))
    dumps = store.catalog.join(table, (F.col("first_ts") <= F.col("t_to")) & (F.col("last_ts") >= F.col("t_from"))).select("query_id", "shard", "dump_id", "mask", "singles", "t_from", "t_to")
    pos = F.array_distinct(blooms.positions(F.col("low"), config.bloom_bits, config.bloom_k))
    probes = fields.filter("low = high").withColumn("need", F.size(pos)).withColumn("pos", F.explode(pos)).withColumn("bucket", F.bitmap_bucket_number(F.col("pos") + 1).cast("int"))
    hits = store.bloom.join(F.broadcast(probes.select("query_id", "field", "need", "pos", "bucket")), ["field", "bucket"]).filter(blooms.bit_set(F.col("bits"), F.col("pos")))
    passed = hits.groupBy("query_id", "field", "shard", "dump_id").agg(F.count("*").alias("hit"), F.max("need").alias("need")).filter("hit = need").groupBy("query_id", "shard", "dump_id").agg(F.count("*").alias("passed"))
    left = dumps.join(passed, ["query_id", "shard", "dump_id"], "left").filter(F.coalesce("passed", F.lit(0)) == F.col("singles"))
    left = left.select("query_id", "shard", "dump_id", "mask", "t_from", "t_to")
    inside = store.entries.join(fields, (store.entries["field"] == fields["field"]) & F.col("value").between(F.col("low"), F.col("high"))).select("query_id", "shard", "dump_id", "ptr", "bit")
    found = inside.join(left, ["query_id", "shard", "dump_id"]).groupBy("query_id", "shard", "dump_id", F.col("ptr").alias("flow_id"), "mask", "t_from", "t_to").agg(F.bit_or("bit").alias("seen"))
    found = found.filter("seen = mask").drop("seen", "mask")
    answer = store.meta.join(found, ["shard", "dump_id", "flow_id"]).unionByName(store.meta.join(left.filter("mask = 0").drop("mask"), ["shard", "dump_id"]))
    return answer.filter((F.col("start_ts") <= F.col("t_to")) & (F.col("end_ts") >= F.col("t_from"))).select("query_id", *store.meta.columns)
