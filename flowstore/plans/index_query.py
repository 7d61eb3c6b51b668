"""Index, its stages, flow queries, packet predicates."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from .. import bloom, index, pktfilter, query
from .. import store as disk
from ..query import FlowQuery
from ..schema import CONFIG
from ..sources import adapters
from . import sql
from .common import META, placed_meta, store, stored, trade, written
from .registry import register


@register("m9_dump_intervals", f"WITH {sql.placed()}, {sql.CATALOG} SELECT * FROM cat")
def m9(spark, sf_dir):
    return index.dump_intervals(placed_meta(trade(spark, sf_dir)))


@register("m10_bloom_bits", f"WITH {sql.placed()}, {sql.ENTRIES}, {sql.BLOOM} SELECT shard, dump_id, field, count(*) AS bits_set FROM bp GROUP BY shard, dump_id, field")
def m10(spark, sf_dir):
    built = bloom.build(placed_meta(trade(spark, sf_dir)), CONFIG.bloom_bits, CONFIG.bloom_k)
    return built.groupBy("shard", "dump_id", "field").agg(F.sum(F.bitmap_count("bits")).cast("long").alias("bits_set"))


CLIENT = 167772160
PROBED = "(SELECT min(src_ip) FROM fl)"


def _probe_sql(field: str, value: str) -> str:
    positions = sql.bloom_positions("v")
    return f"""WITH {sql.placed()}, {sql.ENTRIES}, {sql.BLOOM},
q AS (SELECT {value} AS v), qp AS (SELECT DISTINCT unnest({positions}) AS pos FROM q)
SELECT shard, dump_id FROM bp JOIN qp USING (pos) WHERE field = '{field}' GROUP BY shard, dump_id HAVING count(*) = (SELECT count(*) FROM qp)"""


@register("m10a_bloom_probe", _probe_sql("src_port", "1124"))
def m10a(spark, sf_dir):
    return bloom.probe(store(spark, sf_dir).bloom, "src_port", 1124, CONFIG.bloom_bits, CONFIG.bloom_k)


HASHES = (1, 3, 5, 7, 9)


@register(
    "m10b_fpr_table",
    f"""WITH {sql.placed()}, {sql.ENTRIES}, d AS (SELECT shard, dump_id, field, count(DISTINCT value) AS n FROM en WHERE dump_id IS NOT NULL GROUP BY shard, dump_id, field)
SELECT shard, dump_id, field, n, CAST({CONFIG.bloom_bits} AS BIGINT) AS m, k, CAST(round(pow(1 - exp(-k::DOUBLE * n / {CONFIG.bloom_bits}), k) * 1e9) AS BIGINT) AS fpr_e9 FROM d, (SELECT unnest({list(HASHES)})::INT AS k)""",
)
def m10b(spark, sf_dir):
    """Expected rate of each filter of the trade trace's dumps, from the values in it, by number of hashes."""
    entries = bloom.unpivot_fields(placed_meta(trade(spark, sf_dir)).filter("n_bytes IS NOT NULL"), ["shard", "dump_id"])
    filters = entries.groupBy("shard", "dump_id", "field").agg(F.count_distinct("value").alias("n"))
    grid = filters.select("*", F.lit(CONFIG.bloom_bits).cast("long").alias("m"), F.explode(F.array(*map(F.lit, HASHES))).alias("k"))
    return grid.withColumn("fpr_e9", F.round(bloom.expected_fpr(F.col("n").cast("double"), F.col("m").cast("double"), F.col("k").cast("double")) * 1e9).cast("long"))


@register(
    "m10c_rollup",
    f"""WITH {sql.placed()}, {sql.ENTRIES}, {sql.BLOOM}, r AS (SELECT DISTINCT shard, dump_id // 8 AS parent_id, field, pos FROM bp)
SELECT shard, CAST(parent_id AS BIGINT) AS parent_id, field, count(*) AS bits_set FROM r GROUP BY shard, parent_id, field""",
)
def m10c(spark, sf_dir):
    up = bloom.roll_up(store(spark, sf_dir).bloom, 8)
    return up.groupBy("shard", "parent_id", "field").agg(F.sum(F.bitmap_count("bits")).cast("long").alias("bits_set"))


_RANK = f"WITH {sql.placed()}, {sql.ENTRIES} SELECT shard, dump_id, field, value, ptr, row_number() OVER (PARTITION BY shard, dump_id, field ORDER BY value, ptr) AS rank FROM en"


@register("m11_sorted_arrays", _RANK)
def m11(spark, sf_dir):
    return index.with_rank(index.sorted_arrays(store(spark, sf_dir).entries))


@register("m11a_packed", f"WITH {sql.placed()}, {sql.ENTRIES} SELECT shard, dump_id, field, count(*) AS n, min(value) AS low, arg_min(ptr, (value, ptr)) AS first_ptr FROM en GROUP BY shard, dump_id, field")
def m11a(spark, sf_dir):
    rows = index.packed_arrays(store(spark, sf_dir).entries)
    return rows.select("shard", "dump_id", "field", F.size("entries").cast("long").alias("n"), F.col("entries")[0]["value"].alias("low"), F.col("entries")[0]["ptr"].alias("first_ptr"))


@register("m12_seal_equals_batch", _RANK + " QUALIFY dump_id < max(dump_id) OVER (PARTITION BY shard)")
def m12(spark, sf_dir):
    s = store(spark, sf_dir)
    newest = s.meta.groupBy("shard").agg(F.max("dump_id").alias("newest"))
    closed = s.catalog.join(newest, "shard").filter("dump_id < newest")
    return index.with_rank(index.seal_dump(s.entries, closed))


def _where(q: FlowQuery, start: str = "start_ts", end: str = "end_ts") -> str:
    tests = [f"{f} BETWEEN {a} AND {b}" for f, (a, b) in q.fields().items()]
    if q.t_to is not None:
        tests.append(f"{start} <= TIMESTAMP '{q.t_to}'")
    if q.t_from is not None:
        tests.append(f"{end} >= TIMESTAMP '{q.t_from}'")
    return " AND ".join(tests) or "true"


def flows_sql(q: FlowQuery, src: str = "customer", dst: str = "server") -> str:
    return f"WITH {sql.placed(src, dst)} SELECT {sql.META} FROM fm WHERE {_where(q)}"


WEEK = {"t_from": "1997-08-20", "t_to": "1997-08-26 23:59:59"}
SINGLE = FlowQuery.parse(dst_ip="192.168.1.3", dst_port=80, **WEEK)
PREFIX = FlowQuery.parse(src_ip="10.7.0.0/16", dst_ip="192.168.0.77/24", **WEEK)
RANGE = FlowQuery.parse(src_port="2000-9000", dst_port="80-443", **WEEK)
WILD = FlowQuery.parse(src_ip="*", dst_port="*", t_from="1997-08-23", t_to="1997-08-23 12:00:00")


def _search(name: str, q: FlowQuery, **how) -> None:
    @register(name, flows_sql(q))
    def run(spark, sf_dir):
        return query.search(stored(spark, sf_dir), q, round_trip=True, **how).select(*META)


_search("m13_singleton", SINGLE)
_search("m13_prefix", PREFIX)
_search("m13_range", RANGE)
_search("m13_wildcard", WILD)
_search("m15_lookup_group", RANGE, lookup_mode="group")
_search("m15_lookup_semi", RANGE, lookup_mode="semi")
_search("m15_lookup_intersect", RANGE, lookup_mode="intersect")
_search("m15c_lazy_metadata", PREFIX, metadata="lazy")
_search("m15c_eager_metadata", PREFIX, metadata="eager")
_search("m18_search", FlowQuery.parse(src_ip="10.0.0.0/12", dst_ip="192.168.1.3"))
_search("m17a_whole_flow", FlowQuery.parse(dst_port=22, src_port="1024-6000", **WEEK))
for _name, _stages in (("b11_interval_only", ("interval",)), ("b11_bloom_only", ("bloom",)), ("b11_array_only", ("array",))):
    _search(_name, SINGLE, stages=_stages)


@register("m13a_mirrored", flows_sql(SINGLE))
def m13a(spark, sf_dir):
    s, q = stored(spark, sf_dir), SINGLE.mirrored()  # given the wrong way round; the mirror finds the flows
    return query.search(s, q).unionByName(query.search(s, q.mirrored())).dropDuplicates(["flow_id", "flow_seq"]).select(*META)


BLOOMED = FlowQuery.parse(src_port=1124, dst_port=80, t_from="1995-01-01", t_to="2001-01-01")


def _candidates_sql(q: FlowQuery) -> str:
    ctes, tests = [], [_where(FlowQuery(q.t_from, q.t_to), "first_ts", "last_ts")]
    for f, (a, b) in q.fields().items():
        hits = []
        for v in range(a, b + 1):
            ctes.append(f"q_{f}_{v} AS (SELECT DISTINCT unnest({sql.bloom_positions(str(v))}) AS pos)")
            hits.append(f"SELECT shard, dump_id FROM bp JOIN q_{f}_{v} USING (pos) WHERE field = '{f}' GROUP BY shard, dump_id HAVING count(*) = (SELECT count(*) FROM q_{f}_{v})")
        tests.append(f"(shard, dump_id) IN ({' UNION '.join(hits)})")
    return f"WITH {sql.placed()}, {sql.ENTRIES}, {sql.BLOOM}, {sql.CATALOG}, {', '.join(ctes)} SELECT shard, dump_id FROM cat WHERE {' AND '.join(tests)}"


@register("m14_candidate_dumps", _candidates_sql(BLOOMED))
def m14(spark, sf_dir):
    return query.candidate_dumps(store(spark, sf_dir), BLOOMED)


NARROW = FlowQuery.parse(src_port="1124-1126")


@register("m14a_range_probe", _candidates_sql(NARROW))
def m14a(spark, sf_dir):
    return query.candidate_dumps(store(spark, sf_dir), NARROW, range_probe_limit=8)


@register("m15a_array_bounds", f"WITH {sql.placed()}, {sql.ENTRIES} SELECT shard, dump_id, field, min(value) AS low, max(value) AS high, count(*) AS n FROM en GROUP BY shard, dump_id, field")
def m15a(spark, sf_dir):
    return index.array_bounds(store(spark, sf_dir).entries)


@register(
    "m15b_probe_counts",
    f"""WITH {sql.placed()}, {sql.ENTRIES}, n AS (SELECT shard, dump_id, count(*) AS n FROM fm GROUP BY shard, dump_id)
SELECT en.shard, en.dump_id, ptr, CAST(ceil(log2(n + 1)) AS INT) AS probes FROM en JOIN n ON en.shard = n.shard AND en.dump_id = n.dump_id WHERE field = 'dst_port' AND value BETWEEN 80 AND 443""",
)
def m15b(spark, sf_dir):
    return index.search_packed(index.packed_arrays(store(spark, sf_dir).entries), "dst_port", 80, 443)


@register("m12a_open_dump", flows_sql(RANGE))
def m12a(spark, sf_dir):
    s = store(spark, sf_dir)
    newest = s.meta.groupBy("shard").agg(F.max("dump_id").alias("newest"))
    tagged = s.entries.join(newest, "shard")
    s.entries, s.open_entries = tagged.filter("dump_id < newest").drop("newest"), tagged.filter("dump_id >= newest").drop("newest")
    return query.search(s, RANGE).select(*META)


MANY = [("one", SINGLE), ("prefix", PREFIX), ("range", RANGE), ("none", FlowQuery.parse(src_ip="203.0.113.254")), ("wild", WILD)]


@register("m18a_search_many", f"WITH {sql.placed()} " + " UNION ALL ".join(f"SELECT '{n}' AS query_id, {sql.META} FROM fm WHERE {_where(q)}" for n, q in MANY))
def m18a(spark, sf_dir):
    return query.search_many(stored(spark, sf_dir), MANY).select("query_id", *META)


# fixed predicates and what they mean in SQL
WIRE = {"src_ip": "CASE WHEN dir = 'U' THEN src_ip ELSE dst_ip END", "dst_ip": "CASE WHEN dir = 'U' THEN dst_ip ELSE src_ip END", "src_port": "CASE WHEN dir = 'U' THEN src_port ELSE dst_port END", "dst_port": "CASE WHEN dir = 'U' THEN dst_port ELSE src_port END"}
PREDICATES = {
    "m17_syn_only": ("tcp[tcpflags] & (tcp-syn|tcp-fin) == tcp-syn", "(flags & 3) = 2"),
    "m17_ports": ("dst port 80 or src portrange 440-450", f"({WIRE['dst_port']} = 80) OR ({WIRE['src_port']} BETWEEN 440 AND 450)"),
    "m17_len": ("greater 900 and not less 950", "wire_len >= 900 AND NOT wire_len <= 950"),
    "m17_and_or_not": ("(dst net 192.168.1.9/24 and not port 53) or host 192.168.0.1 and tcp[tcpflags] & tcp-fin != 0", f"(({WIRE['dst_ip']} BETWEEN 3232235776 AND 3232236031) AND NOT (src_port = 53 OR dst_port = 53)) OR ((src_ip = 3232235521 OR dst_ip = 3232235521) AND (flags & 1) != 0)"),
}


def _predicate(name: str) -> None:
    text, meaning = PREDICATES[name]

    @register(name, f"WITH {sql.packets()} SELECT flow_id, pkt_no, dir, wire_len FROM pk WHERE {meaning}")
    def run(spark, sf_dir):
        return trade(spark, sf_dir).filter(pktfilter.compile(text)).select("flow_id", "pkt_no", "dir", "wire_len")


for _name in PREDICATES:
    _predicate(_name)
FORENSIC = FlowQuery.parse(t_from="1997-08-23", t_to="1997-08-23 23:59:59", src_ip="10.0.0.0/9", dst_ip="192.168.1.77/24", src_port="1024-30000", dst_port=80, packet_filter="tcp[tcpflags] & tcp-syn != 0")


@register("w6_forensic_query", f"WITH {sql.placed()} SELECT pk.flow_id, pkt_no, ts, pk.flags FROM pk JOIN fm ON pk.flow_id = fm.flow_id WHERE {_where(FORENSIC, 'fm.start_ts', 'fm.end_ts').replace('src_', 'fm.src_').replace('dst_', 'fm.dst_')} AND (pk.flags & 2) != 0")
def w6(spark, sf_dir):
    return query.search_packets(stored(spark, sf_dir), FORENSIC, round_trip=True).select("flow_id", "pkt_no", "ts", "flags")


@register("m26_export_rows", f"WITH {sql.placed()} SELECT pk.flow_id, pkt_no, ts, dir, seq, wire_len FROM pk JOIN fm ON pk.flow_id = fm.flow_id WHERE {_where(SINGLE).replace('dst_', 'fm.dst_')}")
def m26(spark, sf_dir):
    """Packets of whole flows in arrival order, as they go to the pcap sink."""
    return query.search_packets(stored(spark, sf_dir), SINGLE, round_trip=True).select("flow_id", "pkt_no", "ts", "dir", "seq", "wire_len")


@register("catalog_views", f"WITH {sql.placed()} SELECT shard, count(DISTINCT dump_id) AS dumps, count(*) AS flows, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM fm GROUP BY shard")
def catalog_views(spark, sf_dir):
    """The store's frames as views, for SQL users."""
    stored(spark, sf_dir).register("opened_")
    return spark.sql("SELECT m.shard, count(DISTINCT c.dump_id) AS dumps, count(*) AS flows, CAST(sum(m.n_bytes) AS BIGINT) AS bytes FROM opened_flow_meta m JOIN opened_dump_catalog c ON m.shard = c.shard AND m.dump_id = c.dump_id GROUP BY m.shard")


@register("plan_hints", f"WITH {sql.placed()} SELECT shard, count(*) AS flows FROM fm GROUP BY shard")
def plan_hints(spark, sf_dir):
    """The join of flows with their dumps under hints that choose its strategy; the rows are the same."""
    s = stored(spark, sf_dir)
    dumps = s.catalog.select("shard", "dump_id")
    ways = [s.meta.join(dumps.hint(h), ["shard", "dump_id"]).groupBy("shard").agg(F.count("*").alias("flows")) for h in ("broadcast", "merge", "shuffle_hash")]
    return ways[0].intersect(ways[1]).intersect(ways[2])


# a store whose flows are found at ingest
EVENT_IDLE = 86_400_000_000


@register(
    "m2_store_assembled",
    f"""WITH ev AS (SELECT user_id, event_type, event_id, ts, lag(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS pts FROM events),
es AS (SELECT *, sum(CASE WHEN pts IS NULL OR epoch_us(ts) - epoch_us(pts) > {EVENT_IDLE} THEN 1 ELSE 0 END) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS s FROM ev)
SELECT user_id, min(ts) AS start_ts, max(ts) AS end_ts, count(*) AS n_packets FROM es GROUP BY user_id, event_type, s""",
)
def m2_store(spark, sf_dir):
    """Events as they arrive, ingested with assembly; sessions found by a search without bounds."""
    config = replace(CONFIG, idle_timeout_us=EVENT_IDLE)
    path = written(spark, "events", sf_dir, lambda path: disk.create(adapters.event_packets(spark, sf_dir), path, config, assemble=True))
    found = query.search(disk.open_store(spark, path, config), FlowQuery())
    return found.select((F.col("src_ip") - (adapters.CLIENT_NET + 65536)).alias("user_id"), "start_ts", "end_ts", "n_packets")
