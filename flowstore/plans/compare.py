"""Baselines and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import balance, baselines, capacity, index, metrics, query
from ..flows import micros
from ..query import FlowQuery
from ..schema import CONFIG
from ..sources import adapters, generator
from . import sql
from .common import META, placed_meta, sharded, store, trade
from .content import bodies
from .core import TIME_LAYOUT
from .index_query import SINGLE, _candidates_sql, _where, flows_sql
from .registry import register


@register("b1_full_scan", flows_sql(SINGLE))
def b1(spark, sf_dir):
    return baselines.full_scan(placed_meta(trade(spark, sf_dir)), SINGLE).select(*META)


PACKETS_OF = FlowQuery.parse(src_port=1124, dst_ip="192.168.0.0/16")


@register("b2_packet_index", f"WITH {sql.packets()} SELECT flow_id, pkt_no, wire_len FROM pk WHERE {_where(PACKETS_OF)}")
def b2(spark, sf_dir):
    log, filters = baselines.packet_dump(sharded(spark, sf_dir), CONFIG)
    return baselines.packet_index_search(log, filters, PACKETS_OF, CONFIG).select("flow_id", "pkt_no", "wire_len")


@register(
    "b2b_linear_probes",
    f"""WITH {TIME_LAYOUT}, d AS (SELECT shard, dump_id, count(*) AS n FROM tl GROUP BY shard, dump_id),
bp AS (SELECT DISTINCT shard, dump_id, unnest({sql.bloom_positions('src_port')}) AS pos FROM tl), q AS (SELECT DISTINCT unnest({sql.bloom_positions('1124')}) AS pos),
h AS (SELECT shard, dump_id FROM bp JOIN q USING (pos) GROUP BY shard, dump_id HAVING count(*) = (SELECT count(*) FROM q))
SELECT count(*) AS dumps, CAST(coalesce(sum(n), 0) AS BIGINT) AS probes FROM d JOIN h USING (shard, dump_id)""",
)
def b2b(spark, sf_dir):
    log, filters = baselines.packet_dump(sharded(spark, sf_dir), CONFIG)
    return baselines.linear_probe_count(log, filters, PACKETS_OF, CONFIG)


@register("b2a_capture_only", f"""WITH {TIME_LAYOUT} SELECT shard, count(DISTINCT dump_id) AS dumps, count(*) AS packets, CAST(sum(wire_len) AS BIGINT) AS bytes FROM tl GROUP BY shard""")
def b2a(spark, sf_dir):
    log, _ = baselines.packet_dump(sharded(spark, sf_dir), CONFIG, index=False)
    return log.groupBy("shard").agg(F.count_distinct("dump_id").alias("dumps"), F.count("*").alias("packets"), F.sum("wire_len").cast("long").alias("bytes"))


@register("b3_port_partition", f"WITH {sql.packets()} SELECT CAST(flow_id % 4 AS INT) AS port, count(*) AS packets, CAST(sum(wire_len) AS BIGINT) AS bytes FROM pk GROUP BY 1")
def b3(spark, sf_dir):
    return baselines.single_reader_dump(trade(spark, sf_dir)).groupBy("port").agg(F.count("*").alias("packets"), F.sum("wire_len").cast("long").alias("bytes"))


@register("b9_packet_index_bytes", f"WITH {sql.packets()} SELECT count(*) * 32 AS bytes FROM pk")
def b9(spark, sf_dir):
    return metrics.packet_index_bytes(trade(spark, sf_dir))


@register("b10_filter_all", f"WITH {sql.packets()} SELECT flow_id, pkt_no FROM pk WHERE dst_port = 80 AND (flags & 2) != 0")
def b10(spark, sf_dir):
    return baselines.filter_all(trade(spark, sf_dir), FlowQuery.parse(dst_port=80), F.col("flags").bitwiseAND(F.lit(2)) != 0).select("flow_id", "pkt_no")


@register("c4_line_bytes", f"WITH {sql.packets()} SELECT CAST(sum(wire_len) AS BIGINT) AS stored, CAST(sum(wire_len + 24) AS BIGINT) AS line FROM pk")
def c4(spark, sf_dir):
    size = metrics.line_rate_bytes
    return trade(spark, sf_dir).agg(F.sum(size(F.col("wire_len"), False)).cast("long").alias("stored"), F.sum(size(F.col("wire_len"))).cast("long").alias("line"))


@register("c5_imbalance", f"WITH {sql.packets()}, s AS (SELECT {sql.shard()} AS shard, count(*) AS n FROM pk GROUP BY 1) SELECT count(*) AS n_shards, min(n) AS least, max(n) AS most, CAST(sum(n) AS BIGINT) AS total, round((max(n) - min(n)) * count(*) / sum(n), 6) AS spread FROM s")
def c5(spark, sf_dir):
    return metrics.imbalance(sharded(spark, sf_dir))


@register("c7_response_bytes", f"WITH {sql.placed()} SELECT count(*) AS flows, CAST(coalesce(sum(n_bytes), 0) AS BIGINT) AS bytes FROM fm WHERE {_where(SINGLE)}")
def c7(spark, sf_dir):
    return query.search(store(spark, sf_dir), SINGLE).agg(F.count("*").alias("flows"), F.coalesce(F.sum("n_bytes"), F.lit(0)).cast("long").alias("bytes"))


SKIP = FlowQuery.parse(src_port=1124, dst_port=80, t_from="1992-01-01", t_to="1999-06-30")
_LEFT = _candidates_sql(SKIP)


@register("c8_skip_report", f"{_LEFT.split(' SELECT shard, dump_id FROM cat')[0]}, l AS (SELECT shard, dump_id FROM cat{_LEFT.split(' SELECT shard, dump_id FROM cat')[1]}), i AS (SELECT count(*) AS n FROM cat WHERE {_where(FlowQuery(SKIP.t_from, SKIP.t_to), 'first_ts', 'last_ts')}) SELECT (SELECT count(*) FROM cat) AS dumps, (SELECT count(*) FROM cat) - n AS by_interval, n - (SELECT count(*) FROM l) AS by_bloom, (SELECT count(*) FROM l) AS \"left\" FROM i")
def c8(spark, sf_dir):
    return metrics.skip_report(store(spark, sf_dir), SKIP)


VALUES = (1024, 1124, 1500, 2000, 9000, 64000)


@register(
    "c9_observed_fpr",
    f"""WITH {sql.placed()}, {sql.ENTRIES}, {sql.BLOOM}, {sql.CATALOG}, v AS (SELECT unnest({list(VALUES)})::BIGINT AS value),
vp AS (SELECT value, unnest(list_distinct({sql.bloom_positions()})) AS pos FROM v),
hit AS (SELECT value, shard, dump_id FROM bp JOIN vp USING (pos) WHERE field = 'src_port' GROUP BY value, shard, dump_id HAVING count(*) = (SELECT count(*) FROM vp x WHERE x.value = vp.value)),
has AS (SELECT DISTINCT value, shard, dump_id FROM en WHERE field = 'src_port')
SELECT v.value, count(*) AS absent, count(hit.value) AS false_hits FROM v CROSS JOIN cat LEFT JOIN hit ON hit.value = v.value AND hit.shard = cat.shard AND hit.dump_id = cat.dump_id
WHERE NOT EXISTS (SELECT 1 FROM has WHERE has.value = v.value AND has.shard = cat.shard AND has.dump_id = cat.dump_id) GROUP BY v.value""",
)
def c9(spark, sf_dir):
    return metrics.observed_fpr(store(spark, sf_dir), "src_port", list(VALUES))


@register("c10_lookup_steps", f"WITH {sql.placed()}, {sql.CATALOG} SELECT shard, dump_id, CAST(ceil(log2(n_flows + 1)) AS INT) AS steps, CAST(4 * ceil(log2(n_flows + 1)) AS INT) AS all_steps FROM cat")
def c10(spark, sf_dir):
    cat = store(spark, sf_dir).catalog.withColumn("steps", metrics.lookup_steps(F.col("n_flows")))
    return cat.select("shard", "dump_id", "steps", (F.col("steps") * 4).alias("all_steps"))


@register(
    "c11_index_space",
    f"""WITH {sql.placed()}, {sql.CATALOG}, t AS (SELECT count(*) AS dumps, sum(n_flows) AS flows, sum(n_bytes) AS bytes FROM cat)
SELECT CAST(dumps * 4 * {CONFIG.bloom_bits // 8} AS BIGINT) AS bloom, CAST(flows * 32 AS BIGINT) AS arrays, CAST(flows * 32 AS BIGINT) AS metadata, CAST(bytes AS BIGINT) AS data FROM t""",
)
def c11(spark, sf_dir):
    t = store(spark, sf_dir).catalog.agg(F.count("*").alias("dumps"), F.sum("n_flows").alias("flows"), F.sum("n_bytes").cast("long").alias("data"))
    return t.select((F.col("dumps") * 4 * (CONFIG.bloom_bits // 8)).alias("bloom"), (F.col("flows") * 4 * metrics.ENTRY_BYTES).alias("arrays"), (F.col("flows") * metrics.METADATA_BYTES).alias("metadata"), "data")


PAIR = FlowQuery.parse(src_ip="10.7.0.0/16", dst_ip="192.168.1.3")
_SEEKS = """
r AS (SELECT {size} AS size, lag("offset" + {size}) OVER (PARTITION BY shard ORDER BY "offset") AS prev, "offset" FROM {rows} WHERE {where})
SELECT CAST(coalesce(sum(CASE WHEN prev IS NULL OR prev != "offset" THEN 1 ELSE 0 END), 0) AS BIGINT) AS seeks, CAST(coalesce(sum(size), 0) AS BIGINT) AS bytes_read FROM r"""


@register("c12_seeks_flow", f"WITH {sql.placed()}, {_SEEKS.format(size='n_bytes', rows='fm', where=_where(PAIR))}")
def c12a(spark, sf_dir):
    return metrics.seeks(query.search(store(spark, sf_dir), PAIR))


@register("c12_seeks_packet", f"WITH {TIME_LAYOUT}, {_SEEKS.format(size='wire_len', rows='tl', where=_where(PAIR))}")
def c12b(spark, sf_dir):
    log, filters = baselines.packet_dump(sharded(spark, sf_dir), CONFIG)
    return metrics.seeks(baselines.packet_index_search(log, filters, PAIR, CONFIG), "wire_len")


#: pieces that contents are cut in before they are hashed; 0: not at all
PIECES = (0, 4096, 32768)


@register(
    "c15_footprint",
    f"""WITH b AS (SELECT hex(encode(text)) AS x, octet_length(encode(text)) AS n FROM documents WHERE octet_length(encode(text)) > 0), s AS (SELECT unnest({list(PIECES)})::INT AS size),
w AS (SELECT size, x, n, CASE size WHEN 0 THEN n ELSE size END AS w FROM b, s),
c AS (SELECT DISTINCT size, substr(x, i * 2 * w + 1, 2 * w) AS piece FROM (SELECT size, x, w, unnest(range(0, (n + w - 1) // w)) AS i FROM w))
SELECT size AS piece_bytes, count(*) AS entries, 44 * count(*) AS field_bytes, 64 * count(*) AS reported_bytes, CAST(sum(length(piece) // 2) AS BIGINT) AS content_bytes FROM c GROUP BY size""",
)
def c15(spark, sf_dir):
    """Entries that hold every content of the documents, their memory, and the bytes they point to."""
    e = F.col("entries")
    rows = metrics.dedup_entries(bodies(spark, sf_dir), PIECES)
    return rows.select("piece_bytes", "entries", metrics.dedup_footprint(e).alias("field_bytes"), metrics.dedup_footprint(e, 64).alias("reported_bytes"), "content_bytes")


#: the published 72 TB, dealt to the disks of the store
DISK_BYTES = 72e12 / CONFIG.n_disks
SAVINGS = (0, 14, 34, 59)


@register(
    "c16_retention",
    f"""WITH {sql.packets()}, d AS (SELECT {sql.shard()} AS shard, CAST(sum(wire_len) AS BIGINT) AS bytes, CAST(max(epoch_us(ts)) - min(epoch_us(ts)) AS DOUBLE) / 1000000 AS seconds FROM pk GROUP BY 1),
r AS (SELECT shard, nullif(bytes, 0) * 8 / nullif(seconds, 0) / 1e9::DOUBLE AS gbps FROM d)
SELECT shard, s AS saving_pct, CAST(floor({DISK_BYTES}::DOUBLE * 8 / (gbps * 1e9::DOUBLE * (1 - s / 100::DOUBLE)) / 3600 * 1000) AS BIGINT) AS milli_hours FROM r, (SELECT unnest({list(SAVINGS)})::INT AS s)""",
)
def c16(spark, sf_dir):
    """How long each disk keeps the trade trace at the rate of its own flows; a disk without a span of time has no rate."""
    seconds = (F.max(micros(F.col("ts"))) - F.min(micros(F.col("ts")))).cast("double") / 1_000_000
    disks = sharded(spark, sf_dir).groupBy("shard").agg(F.sum("wire_len").cast("long").alias("bytes"), seconds.alias("seconds"))
    gbps = metrics.throughput_gbps(F.nullif("bytes", F.lit(0)), F.nullif("seconds", F.lit(0.0)))
    rows = disks.select("shard", gbps.alias("gbps"), F.explode(F.array(*map(F.lit, SAVINGS))).alias("saving_pct"))
    hours = metrics.retention_hours(F.lit(DISK_BYTES), F.col("gbps"), F.col("saving_pct") / 100)
    return rows.select("shard", "saving_pct", F.floor(hours * 1000).cast("long").alias("milli_hours"))


@register("c19_flow_stats", f"WITH {sql.flows()} SELECT dst_port, count(*) AS flows, CAST(sum(n_bytes) AS BIGINT) AS bytes, quantile_cont(n_bytes, 0.5) AS median_bytes, max(n_packets) AS most_packets FROM fl GROUP BY dst_port")
def c19(spark, sf_dir):
    rows = placed_meta(trade(spark, sf_dir)).groupBy("dst_port")
    return rows.agg(F.count("*").alias("flows"), F.sum("n_bytes").cast("long").alias("bytes"), F.expr("percentile(n_bytes, 0.5)").alias("median_bytes"), F.max("n_packets").alias("most_packets"))


DISK_RATES = (50, 100, 200)


@register(
    "c20_seal_period",
    f"WITH {sql.placed()}, {sql.CATALOG} SELECT shard, dump_id, n_bytes AS dump_bytes, r AS mb_per_second, CAST(round(n_bytes / (r * 1e6::DOUBLE) * 1e9::DOUBLE) AS BIGINT) AS nanoseconds FROM cat, (SELECT unnest({list(DISK_RATES)})::INT AS r) WHERE dump_id IS NOT NULL",
)
def c20(spark, sf_dir):
    """How long each disk takes to fill each dump of the trade trace, from its bytes; a flow of no known length is in no dump."""
    dumps = index.dump_intervals(placed_meta(trade(spark, sf_dir)).filter("n_bytes IS NOT NULL")).withColumn("mb_per_second", F.explode(F.array(*map(F.lit, DISK_RATES))))
    seconds = metrics.seal_period(F.col("n_bytes"), F.col("mb_per_second") * 1e6)
    return dumps.select("shard", "dump_id", F.col("n_bytes").alias("dump_bytes"), "mb_per_second", F.round(seconds * 1e9).cast("long").alias("nanoseconds"))


# capacity model: whole nanoseconds
NS_BYTE, NS_PACKET, NS_HASH = 40_000, 1_000_000, 80_000
SPEEDS = (1000, 10_000, 30_000, 60_000, 100_000, 300_000)


def backlog_sql(hash_cost: str = "0", speeds: tuple[int, ...] = SPEEDS) -> str:
    return f"""{sql.packets()},
wk AS (SELECT {sql.shard()} AS shard, ts, flow_id, pkt_no, wire_len * {NS_BYTE} + {NS_PACKET} + {hash_cost} AS w FROM pk),
g AS (SELECT wk.*, s AS speedup, epoch_us(ts) - min(epoch_us(ts)) OVER (PARTITION BY shard, s) AS d FROM wk CROSS JOIN (SELECT unnest({list(speeds)})::INT AS s)),
t AS (SELECT *, d * 1000 // speedup AS at_ns FROM g),
a AS (SELECT *, CAST(sum(w) OVER (PARTITION BY shard, speedup ORDER BY ts, flow_id, pkt_no ROWS UNBOUNDED PRECEDING) AS BIGINT) - at_ns AS a FROM t),
m AS (SELECT *, a - min(a - w) OVER (PARTITION BY shard, speedup ORDER BY ts, flow_id, pkt_no ROWS UNBOUNDED PRECEDING) AS b FROM a),
bl AS (SELECT speedup, shard, CAST(max(b) AS BIGINT) AS max_backlog_ns, count(*) AS packets FROM m GROUP BY speedup, shard)"""


HASH_SQL = {
    "none": "0",
    "amortised": f"payload_len * {NS_HASH}",
    "burst": f"CASE WHEN pkt_no = max(pkt_no) OVER (PARTITION BY flow_id) THEN sum(payload_len) OVER (PARTITION BY flow_id) * {NS_HASH} ELSE 0 END",
}


def grid(spark, sf_dir, kind: str = "none", speeds=SPEEDS) -> DataFrame:
    return capacity.backlog(capacity.work(sharded(spark, sf_dir), NS_BYTE, NS_PACKET, kind, NS_HASH), list(speeds))


@register("m24_backlog", f"WITH {backlog_sql()} SELECT * FROM bl")
def m24(spark, sf_dir):
    return grid(spark, sf_dir)


BUFFER_NS = 2_000_000_000


@register("m24_zero_drop_grid", f"WITH {backlog_sql()} SELECT speedup, max(max_backlog_ns) AS max_backlog_ns, max(max_backlog_ns) <= {BUFFER_NS} AS zero_drop FROM bl GROUP BY speedup")
def m24b(spark, sf_dir):
    return capacity.zero_drop(grid(spark, sf_dir), BUFFER_NS)


@register("m24a_hash_amortised", " UNION ALL ".join(f"SELECT * FROM (WITH {backlog_sql(c, (10_000,))} SELECT '{k}' AS hash_cost, shard, max_backlog_ns FROM bl)" for k, c in HASH_SQL.items()))
def m24a(spark, sf_dir):
    out = None
    for kind in HASH_SQL:
        row = grid(spark, sf_dir, kind, (10_000,)).select(F.lit(kind).alias("hash_cost"), "shard", "max_backlog_ns")
        out = row if out is None else out.unionByName(row)
    return out


@register("c2_zero_drop", f"WITH {backlog_sql()}, z AS (SELECT speedup FROM bl GROUP BY speedup HAVING max(max_backlog_ns) <= {BUFFER_NS}) SELECT max(speedup) AS best_speedup FROM z")
def c2(spark, sf_dir):
    return capacity.zero_drop(grid(spark, sf_dir), BUFFER_NS).filter("zero_drop").agg(F.max("speedup").alias("best_speedup"))


@register(
    "m24b_finite_queue",
    f"""WITH {backlog_sql("0", (300_000,))},
l AS (SELECT shard, list({{'t': at_ns, 'w': CAST(w AS BIGINT), 'q': 0::BIGINT, 'd': 0::BIGINT}} ORDER BY d, flow_id, pkt_no) AS p FROM t GROUP BY shard),
r AS (SELECT shard, len(p) AS packets, list_reduce(p, lambda acc, x: {{'t': x.t, 'w': 0::BIGINT,
        'q': greatest(0, acc.q - (x.t - acc.t)) + CASE WHEN greatest(0, acc.q - (x.t - acc.t)) + x.w > {BUFFER_NS} THEN 0 ELSE x.w END,
        'd': acc.d + CASE WHEN greatest(0, acc.q - (x.t - acc.t)) + x.w > {BUFFER_NS} THEN 1 ELSE 0 END}}, {{'t': 0::BIGINT, 'w': 0::BIGINT, 'q': 0::BIGINT, 'd': 0::BIGINT}}) AS z FROM l)
SELECT shard, packets, z.d AS dropped FROM r""",
)
def m24c(spark, sf_dir):
    return capacity.finite_queue(capacity.work(sharded(spark, sf_dir), NS_BYTE, NS_PACKET), 300_000, BUFFER_NS)


@register(
    "m25_synthetic",
    """WITH n AS (SELECT event_id, row_number() OVER (ORDER BY event_id NULLS LAST, ts NULLS LAST, user_id NULLS LAST, event_type NULLS LAST, value NULLS LAST, props NULLS LAST) - 1 AS i FROM events)
SELECT event_id, i AS pkt_no, i % 1000 AS flow_id, 512 AS wire_len, i * (512 + 24) * 8 // 40 AS at_ns FROM n""",
)
def m25(spark, sf_dir):
    """A packet of 512 bytes for every event, in the order of events, at 40 Gbps."""
    return generator.synthetic_of(adapters.table(spark, sf_dir, "events"), "event_id", 512, 40).select("event_id", "pkt_no", "flow_id", "wire_len", "at_ns")


@register("m25a_replay", f"WITH {sql.packets()} SELECT flow_id, pkt_no, (epoch_us(ts) - min(epoch_us(ts)) OVER ()) // 1000 AS at_us, {sql.shard(4)} AS port FROM pk")
def m25a(spark, sf_dir):
    return generator.replay(trade(spark, sf_dir), 1000, 4).select("flow_id", "pkt_no", "at_us", "port")


@register("m1c_directional", f"WITH {sql.packets()}, s AS (SELECT {sql.h1(sql.connection())} % 16 AS e, count(*) AS n FROM pk GROUP BY 1) SELECT CAST(e AS INT) AS shard, n FROM s")
def m1c(spark, sf_dir):
    """Load of 16 engines under the symmetric hash."""
    return balance.symmetric_shard(trade(spark, sf_dir), 16).groupBy("shard").agg(F.count("*").alias("n"))

