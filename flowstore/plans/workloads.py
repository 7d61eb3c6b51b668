"""The experiments as registered queries."""

from __future__ import annotations

from .. import experiments
from ..schema import CONFIG
from . import sql
from .compare import BUFFER_NS, HASH_SQL, NS_BYTE, NS_PACKET
from .content import _ROWS, fifo_sql
from .core import TIME_LAYOUT
from .registry import register

register(
    "w1_buffer_sweep",
    f"""WITH {sql.placed()}, d AS (SELECT shard, sum(n_bytes) AS bytes FROM fm GROUP BY shard), s AS (SELECT unnest([4096, 16384, 65536, 262144, 1048576, 4194304])::BIGINT AS w),
g AS (SELECT w, CAST(sum((bytes + w - 1) // w) AS BIGINT) AS buffers, CAST(sum(bytes) AS BIGINT) AS bytes FROM d, s GROUP BY w)
SELECT w AS wbuf_bytes, buffers, bytes, CAST(floor(bytes * 1000000.0 / (buffers * w)) AS BIGINT) AS fill_ppm FROM g""",
)(experiments.w1_buffer_sweep)

register(
    "w2_fixed_size",
    """WITH z AS (SELECT unnest([64, 128, 256, 512, 1024, 1500])::BIGINT AS size), n AS (SELECT count(*) AS frames FROM lineitem),
y AS (SELECT unnest(['store', 'packet_index', 'single_reader', 'single_reader_fast']) AS system, unnest([200, 205, 250, 250])::BIGINT AS pb, unnest([0, 0, 1600, 1100])::BIGINT AS pp),
f AS (SELECT *, (frames - 1) * (size + 24) * 8 // 40 AS last_ns, (40000000000 // (8 * (size + 24)))::BIGINT AS offered FROM z, n, y)
SELECT CAST(size AS INT) AS packet_len, system, frames, least(frames, 1000) AS flows, frames * size AS bytes, last_ns, (least(offered, 1000000000000 // (pb * size + pp * 1000)) * size * 8) // 1000000 AS modelled_mbps FROM f""",
)(experiments.w2_fixed_size)


def _model(speeds: str, per_packet: str, settings: str, hash_cost: str = "0") -> str:
    return f"""{sql.packets()},
wk AS (SELECT {sql.shard()} AS shard, ts, flow_id, pkt_no, wire_len * {NS_BYTE} + {per_packet} + {hash_cost} AS w{', name' if settings else ''} FROM pk{settings}),
g AS (SELECT wk.*, s AS speedup, epoch_us(ts) - min(epoch_us(ts)) OVER (PARTITION BY shard) AS d FROM wk CROSS JOIN (SELECT unnest({speeds})::INT AS s)),
t AS (SELECT *, d * 1000 // speedup AS at_ns FROM g),
a AS (SELECT *, CAST(sum(w) OVER p AS BIGINT) - at_ns AS a FROM t WINDOW p AS (PARTITION BY {'name, ' if settings else ''}shard, speedup ORDER BY ts, flow_id, pkt_no ROWS UNBOUNDED PRECEDING)),
m AS (SELECT *, a - min(a - w) OVER (PARTITION BY {'name, ' if settings else ''}shard, speedup ORDER BY ts, flow_id, pkt_no ROWS UNBOUNDED PRECEDING) AS b FROM a)"""


register(
    "w3_replay",
    f"""WITH {_model('[10000, 30000, 60000, 100000]', 'nanos', " CROSS JOIN (SELECT unnest(['capture', 'flows', 'flows_index', 'packet_capture', 'packet_index']) AS name, unnest([800000, 900000, 1000000, 800000, 1500000])::BIGINT AS nanos)")}
SELECT name AS configuration, speedup, CAST(max(b) AS BIGINT) AS max_backlog_ns, max(b) <= {BUFFER_NS} AS zero_drop FROM m GROUP BY name, speedup""",
)(experiments.w3_replay)


def _pairs_sql(stretch: int = 1) -> str:
    parts = []
    for src, dst, take in experiments.PAIR_LEVELS:
        parts.append(
            f"""SELECT * FROM (WITH {sql.placed(src, dst)}, {TIME_LAYOUT.split(sql.packets() + ',', 1)[1]},
pr AS (SELECT src_ip, dst_ip, count(DISTINCT flow_id) AS flows FROM pk GROUP BY 1, 2 ORDER BY flows DESC, src_ip, dst_ip LIMIT {take}),
fs AS (SELECT src_ip, dst_ip, flows, n_bytes AS size, "offset", lag("offset" + n_bytes) OVER (PARTITION BY src_ip, dst_ip, shard ORDER BY "offset") AS prev FROM fm JOIN pr USING (src_ip, dst_ip)),
ps AS (SELECT src_ip, dst_ip, "offset", lag("offset" + wire_len) OVER (PARTITION BY src_ip, dst_ip, shard ORDER BY "offset") AS prev FROM tl JOIN pr USING (src_ip, dst_ip)),
f AS (SELECT src_ip, dst_ip, max(flows) AS flows, CAST(sum(size) AS BIGINT) AS bytes, count(*) FILTER (prev IS NULL OR prev != "offset") AS flow_seeks FROM fs GROUP BY 1, 2),
p AS (SELECT src_ip, dst_ip, count(*) FILTER (prev IS NULL OR prev != "offset") AS packet_seeks FROM ps GROUP BY 1, 2)
SELECT '{src}-{dst}' AS level, src_ip, dst_ip, flows, bytes, flow_seeks, packet_seeks FROM f JOIN p USING (src_ip, dst_ip))"""
        )
    text = " UNION ALL ".join(parts)
    first = "min(ts) OVER (PARTITION BY flow_id)"
    return text if stretch == 1 else text.replace("SELECT flow_id, ts, dir", f"SELECT flow_id, {first} + (ts - {first}) * {stretch} AS ts, dir")


register("w4_pair_queries", _pairs_sql())(experiments.w4_pair_queries)
register("w4_interleaved", _pairs_sql(experiments.STRETCH))(lambda spark, sf_dir: experiments.w4_pair_queries(spark, sf_dir, experiments.STRETCH))

_SHIFT = 3000
_FILLED = f"""{sql.packets()},
fp AS (SELECT flow_id + t * 4294967296 AS flow_id, ts + to_days(CAST(t * {_SHIFT} AS INT)) AS ts, src_ip, src_port, dst_ip, dst_port, flags, wire_len FROM pk, (SELECT unnest(range(0, {experiments.FILL_REPEATS})) AS t)
  UNION ALL SELECT 1099511627776, TIMESTAMP '{experiments.NEEDLE_AT}' + to_microseconds(k * 1000), 3405803777, 33333, 3405803976, 80, CASE k WHEN 1 THEN 2 WHEN 4 THEN 1 ELSE 24 END, 675 FROM (SELECT unnest([1, 2, 3, 4]) AS k)),
fl AS (SELECT flow_id, 1 AS flow_seq, src_ip, src_port, dst_ip, dst_port, min(ts) AS start_ts, max(ts) AS end_ts, count(*) AS n_packets, CAST(sum(wire_len) AS BIGINT) AS n_bytes, {sql.shard()} AS shard FROM fp GROUP BY flow_id, src_ip, src_port, dst_ip, dst_port),
fo AS (SELECT *, CAST(sum(n_bytes) OVER (PARTITION BY shard ORDER BY end_ts, flow_id ROWS UNBOUNDED PRECEDING) - n_bytes AS BIGINT) AS "offset" FROM fl),
fm AS (SELECT *, CAST("offset" // {CONFIG.dump_bytes} AS BIGINT) AS dump_id FROM fo)"""

register("m25b_fill", f"WITH {_FILLED} SELECT flow_id, start_ts, end_ts, n_packets, n_bytes, shard, dump_id FROM fm")(
    lambda spark, sf_dir: experiments.filled_store(spark, sf_dir).meta.select("flow_id", "start_ts", "end_ts", "n_packets", "n_bytes", "shard", "dump_id")
)


def _w5(kind: str) -> None:
    low, high = experiments.Q_TYPES[kind].src_ip
    passing = "SELECT count(*) FROM (SELECT DISTINCT shard, dump_id FROM fm)"
    if low == high:
        passing = f"""SELECT count(*) FROM (SELECT shard, dump_id FROM (SELECT DISTINCT shard, dump_id, unnest({sql.bloom_positions('src_ip')}) AS pos FROM fm)
          JOIN (SELECT DISTINCT unnest({sql.bloom_positions(str(low))}) AS pos) q USING (pos) GROUP BY shard, dump_id HAVING count(*) = (SELECT count(*) FROM (SELECT DISTINCT unnest({sql.bloom_positions(str(low))}))))"""
    text = f"""WITH {_FILLED} SELECT (SELECT count(*) FROM (SELECT DISTINCT shard, dump_id FROM fm)) AS dumps, ({passing}) AS candidates,
count(*) FILTER (src_ip BETWEEN {low} AND {high}) AS flows, CAST(coalesce(sum(n_bytes) FILTER (src_ip BETWEEN {low} AND {high}), 0) AS BIGINT) AS bytes FROM fm"""
    register(f"w5_{kind}", text)(lambda spark, sf_dir: experiments.w5_query_type(spark, sf_dir, kind))


for _kind in experiments.Q_TYPES:
    _w5(_kind)

register(
    "w7_capacity_sweep",
    " UNION ALL ".join(
        f"SELECT {c} AS capacity, CAST(sum(length) AS BIGINT) AS bytes, CAST(coalesce(sum(length) FILTER (is_dup), 0) AS BIGINT) AS saved, CAST(floor(coalesce(sum(length) FILTER (is_dup), 0) * 1000000 / sum(length)) AS BIGINT) AS rate_ppm, {c * 44} AS table_bytes FROM ({fifo_sql(c, _ROWS)})"
        for c in (16, 64, 256, 1024)
    ),
)(experiments.w7_capacity_sweep)

register(
    "w8_dedup_capacity",
    " UNION ALL ".join(f"SELECT '{k}' AS hash_cost, speedup, max(b) <= {BUFFER_NS} AS zero_drop FROM (WITH {_model('[10000, 30000, 100000, 300000, 1000000]', str(NS_PACKET), '', c)} SELECT * FROM m) GROUP BY speedup" for k, c in HASH_SQL.items()),
)(experiments.w8_dedup_capacity)

register(
    "w9_balance",
    f"WITH {sql.packets()}, s AS (SELECT n, {sql.h1(sql.connection())} % n AS e, count(*) AS c FROM pk, (SELECT unnest([2, 4, 8, 16, 32, 64]) AS n) GROUP BY 1, 2) SELECT count(*) AS n_shards, min(c) AS least, max(c) AS most, CAST(sum(c) AS BIGINT) AS total, round((max(c) - min(c)) * count(*) / sum(c), 6) AS spread FROM s GROUP BY n",
)(experiments.w9_balance)

register(
    "w10_space",
    f"""WITH {sql.placed()}, {sql.CATALOG} SELECT 'tables' AS scale, CAST(count(*) * 4 * {CONFIG.bloom_bits // 8} AS BIGINT) AS bloom, CAST(sum(n_flows) * 32 AS BIGINT) AS arrays, CAST(sum(n_flows) * 32 AS BIGINT) AS metadata, CAST(sum(n_bytes) AS BIGINT) AS data FROM cat
UNION ALL SELECT 'published', 72000::BIGINT * 4 * 131072, 72000::BIGINT * 32768 * 32, 72000::BIGINT * 32768 * 32, 72000000000000""",
)(experiments.w10_space)

register(
    "w11_stream_batch_equal",
    """WITH ev AS (SELECT user_id, event_type, event_id, ts, lag(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS pts FROM events)
SELECT count(*) FILTER (pts IS NULL OR epoch_us(ts) - epoch_us(pts) > 86400000000) AS both, 0 AS stream_only, 0 AS batch_only FROM ev""",
)(experiments.w11_stream_batch_equal)

register(
    "w12_alert_flows",
    """WITH d AS (SELECT doc_id, octet_length(encode(text)) AS body, (172::BIGINT * 16777216 + 16 * 65536 + CAST(regexp_extract(source, '([0-9]+)', 1) AS BIGINT)) AS dst_ip,
  octet_length(encode('GET /doc/' || doc_id || ' HTTP/1.1' || chr(13) || chr(10) || chr(13) || chr(10))) AS req FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)),
h AS (SELECT *, body + octet_length(encode('HTTP/1.1 200 OK??Content-Type: text/plain??X-Object: doc-' || doc_id || '??Content-Length: ' || body || '????')) AS down FROM d),
s AS (SELECT *, (down + 1459) // 1460 AS pieces FROM h),
r AS (SELECT *, (SELECT coalesce(sum(least(1460, s.down - i * 1460)), 0) FROM (SELECT unnest(range(0, s.pieces)) AS i) WHERE i % 7 = 3) AS again, (SELECT count(*) FROM (SELECT unnest(range(0, s.pieces)) AS i) WHERE i % 7 = 3) AS copies FROM s)
SELECT CAST(dst_ip AS BIGINT) AS dst_ip, count(*) AS flows, CAST(sum(req + down + again + 54 * (1 + pieces + copies)) AS BIGINT) AS bytes FROM r GROUP BY dst_ip""",
)(experiments.w12_alert_flows)

register("w12_signature", "SELECT doc_id AS flow_id, item_id FROM documents JOIN benchmark ON contains(replace(documents.text, chr(10), ' '), replace(benchmark.text, chr(10), ' '))")(experiments.w12_signature)

register(
    "w12_retrans_hot",
    f"""WITH {sql.packets()}, a AS (SELECT dst_ip, row_number() OVER (PARTITION BY flow_id, dir, seq ORDER BY ts, pkt_no) > 1 AS r FROM pk)
SELECT dst_ip, count(*) FILTER (r) AS retransmissions, count(*) AS packets FROM a GROUP BY dst_ip ORDER BY retransmissions DESC, dst_ip LIMIT 5""",
)(experiments.w12_retrans_hot)
