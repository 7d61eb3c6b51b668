"""Packets, balance, flows, metadata, placement, pools."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import balance, capacity, flows
from ..schema import CONFIG
from ..sources import adapters
from . import sql
from .common import placed_meta, sharded, trade
from .registry import register

PACKET = ("flow_id", "ts", "dir", "src_ip", "src_port", "dst_ip", "dst_port", "flags", "seq", "payload_len", "wire_len", "pkt_no")


@register("packets_trade", f"WITH {sql.packets()} SELECT {', '.join(PACKET)} FROM pk")
def packets_trade(spark, sf_dir):
    return trade(spark, sf_dir).select(*PACKET)


@register("m1_symmetric_shard", f"WITH {sql.packets()} SELECT flow_id, pkt_no, {sql.shard()} AS shard FROM pk")
def m1(spark, sf_dir):
    return sharded(spark, sf_dir).select("flow_id", "pkt_no", "shard")


_WIRE = sql.h1("CASE WHEN dir = 'U' THEN src_ip || ':' || src_port || ':' || dst_ip || ':' || dst_port ELSE dst_ip || ':' || dst_port || ':' || src_ip || ':' || src_port END")


@register(
    "m1a_split_connections",
    f"""WITH {sql.packets()}, s AS (SELECT flow_id, count(DISTINCT {_WIRE} % 4) AS a, count(DISTINCT {sql.shard()}) AS b FROM pk GROUP BY flow_id)
SELECT count(*) AS flows, count(*) FILTER (a > 1) AS split_directional, count(*) FILTER (b > 1) AS split_symmetric FROM s""",
)
def m1a(spark, sf_dir):
    rows = sharded(spark, sf_dir).withColumnRenamed("shard", "sym")
    rows = balance.directional_shard(rows, CONFIG.n_disks).groupBy("flow_id").agg(F.min("shard").alias("a"), F.max("shard").alias("b"), F.min("sym").alias("c"), F.max("sym").alias("d"))
    return rows.agg(F.count("*").alias("flows"), F.count(F.when(F.col("a") < F.col("b"), 1)).alias("split_directional"), F.count(F.when(F.col("c") < F.col("d"), 1)).alias("split_symmetric"))


@register("m1b_bypass", f"WITH {sql.packets()} SELECT dst_port = 53 AS bypass, count(*) AS packets, CAST(sum(wire_len) AS BIGINT) AS bytes FROM pk GROUP BY 1")
def m1b(spark, sf_dir):
    tcp, other = flows.route_non_tcp(trade(spark, sf_dir), F.col("dst_port") != 53)
    both = tcp.withColumn("bypass", F.lit(False)).unionByName(other.withColumn("bypass", F.lit(True)))
    return both.groupBy("bypass").agg(F.count("*").alias("packets"), F.sum("wire_len").cast("long").alias("bytes"))


IDLE = 120_000


@register(
    "m2_assign_flows",
    f"""WITH {sql.packets()},
a AS (SELECT *, lag(ts) OVER w AS pts, lag(flags) OVER w AS pfl FROM pk WINDOW w AS (PARTITION BY src_ip, src_port, dst_ip, dst_port ORDER BY ts, flow_id, pkt_no)),
b AS (SELECT *, coalesce(epoch_us(ts) - epoch_us(pts) > {IDLE}, false) AS idle,
        CASE WHEN pts IS NULL OR epoch_us(ts) - epoch_us(pts) > {IDLE} OR ((pfl & 5) != 0 AND (flags & 2) != 0) THEN 1 ELSE 0 END AS fresh FROM a),
c AS (SELECT *, sum(fresh) OVER w AS flow_seq, lead(fresh) OVER w AS nf, lead(idle) OVER w AS ni FROM b WINDOW w AS (PARTITION BY src_ip, src_port, dst_ip, dst_port ORDER BY ts, flow_id, pkt_no)),
d AS (SELECT *, CASE WHEN coalesce(nf, 1) = 1 THEN CASE WHEN (flags & 5) != 0 THEN 'fin' WHEN coalesce(ni, false) THEN 'timeout' WHEN nf = 1 THEN 'reuse' ELSE 'open' END END AS how FROM c)
SELECT flow_id, pkt_no, CAST(flow_seq AS INT) AS flow_seq, max(how) OVER (PARTITION BY src_ip, src_port, dst_ip, dst_port, flow_seq) AS closed_by FROM d""",
)
def m2(spark, sf_dir):
    return flows.assign_flows(trade(spark, sf_dir), IDLE).select("flow_id", "pkt_no", "flow_seq", "closed_by")


EVENT_FLOWS = """
ev AS (SELECT user_id, event_type, event_id, ts, lag(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS pts FROM events),
es AS (SELECT *, sum(CASE WHEN pts IS NULL OR epoch_us(ts) - epoch_us(pts) > 86400000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS s FROM ev)"""


@register("m2a_event_sessions", f"WITH {EVENT_FLOWS} SELECT user_id, min(ts) AS start_ts, max(ts) AS end_ts, count(*) AS n_packets FROM es GROUP BY user_id, event_type, s")
def m2a(spark, sf_dir):
    rows = flows.assign_flows(adapters.event_packets(spark, sf_dir), 86_400_000_000, end_on_fin=False)
    out = rows.groupBy("src_ip", "dst_ip", "flow_seq").agg(F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"), F.count("*").alias("n_packets"))
    return out.select((F.col("src_ip") - (adapters.CLIENT_NET + 65536)).alias("user_id"), "start_ts", "end_ts", "n_packets")


FLOW_COLUMNS = ("flow_id", "flow_seq", "src_ip", "src_port", "dst_ip", "dst_port", "start_ts", "end_ts", "n_packets", "n_bytes", "flags")


@register("m5_flow_meta", f"WITH {sql.flows()} SELECT {', '.join(FLOW_COLUMNS)} FROM fl")
def m5(spark, sf_dir):
    return flows.flow_metadata(trade(spark, sf_dir)).select(*FLOW_COLUMNS)


ANOMALY = f"""WITH {sql.packets()},
a AS (SELECT *, row_number() OVER (PARTITION BY flow_id, dir, seq ORDER BY ts, pkt_no) > 1 AS retransmission,
        max(seq) OVER (PARTITION BY flow_id, dir ORDER BY ts, pkt_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS top,
        epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY flow_id ORDER BY ts, pkt_no)) AS delay_us FROM pk)"""


@register("m6_retransmissions", ANOMALY + " SELECT flow_id, count(*) FILTER (retransmission) AS retransmissions, count(*) AS packets FROM a GROUP BY flow_id")
def m6a(spark, sf_dir):
    rows = flows.packet_anomalies(trade(spark, sf_dir))
    return rows.groupBy("flow_id").agg(F.count(F.when(F.col("retransmission"), 1)).alias("retransmissions"), F.count("*").alias("packets"))


@register("m6_out_of_order", ANOMALY + " SELECT flow_id, pkt_no FROM a WHERE NOT retransmission AND seq < top")
def m6b(spark, sf_dir):
    return flows.packet_anomalies(trade(spark, sf_dir)).filter("out_of_order").select("flow_id", "pkt_no")


@register("m6_interpacket_delay", ANOMALY + " SELECT flow_id, max(delay_us) AS longest_us, CAST(sum(delay_us) AS BIGINT) AS total_us FROM a GROUP BY flow_id")
def m6c(spark, sf_dir):
    return flows.packet_anomalies(trade(spark, sf_dir)).groupBy("flow_id").agg(F.max("delay_us").alias("longest_us"), F.sum("delay_us").alias("total_us"))


@register("m7_placement", f"""WITH {sql.placed()} SELECT flow_id, shard, "offset", n_bytes, wbuf_id, dump_id FROM fm""")
def m7(spark, sf_dir):
    return placed_meta(trade(spark, sf_dir)).select("flow_id", "shard", "offset", "n_bytes", "wbuf_id", "dump_id")


TIME_LAYOUT = f"""{sql.packets()},
tl0 AS (SELECT *, {sql.shard()} AS shard FROM pk),
tl1 AS (SELECT *, CAST(sum(wire_len) OVER (PARTITION BY shard ORDER BY ts, flow_id, pkt_no ROWS UNBOUNDED PRECEDING) - wire_len AS BIGINT) AS "offset" FROM tl0),
tl AS (SELECT *, CAST("offset" // {CONFIG.dump_bytes} AS BIGINT) AS dump_id FROM tl1)"""


@register("m7c_time_layout", f"""WITH {TIME_LAYOUT} SELECT flow_id, pkt_no, shard, "offset", dump_id FROM tl""")
def m7c(spark, sf_dir):
    from ..baselines import time_layout

    return time_layout(sharded(spark, sf_dir), CONFIG).select("flow_id", "pkt_no", "shard", "offset", "dump_id")


POOL = 512


@register(
    "m8_pool_chunks",
    f"""WITH {sql.packets()},
b AS (SELECT flow_id, CAST(coalesce(sum(payload_len) FILTER (dir = 'U'), 0) AS BIGINT) AS up_bytes, CAST(coalesce(sum(payload_len) FILTER (dir = 'D'), 0) AS BIGINT) AS down_bytes, CAST(count(*) * 54 AS BIGINT) AS hdr_bytes FROM pk GROUP BY flow_id),
c AS (SELECT *, greatest((up_bytes + {POOL - 1}) // {POOL}, 1) + greatest((down_bytes + {POOL - 1}) // {POOL}, 1) + greatest((hdr_bytes + {POOL - 1}) // {POOL}, 1) AS chunks FROM b)
SELECT flow_id, chunks, chunks * {POOL} - up_bytes - down_bytes - hdr_bytes AS waste FROM c""",
)
def m8a(spark, sf_dir):
    return capacity.pool_demand(buffer_bytes(trade(spark, sf_dir)), POOL).select("flow_id", "chunks", "waste")


def buffer_bytes(packets):
    size = lambda d: F.coalesce(F.sum(F.when(F.col("dir") == d, F.col("payload_len"))), F.lit(0)).cast("long")
    return packets.groupBy("flow_id").agg(size("U").alias("up_bytes"), size("D").alias("down_bytes"), (F.count("*") * 54).alias("hdr_bytes"), F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"))


@register(
    "m8_peak_concurrency",
    f"""WITH {sql.flows()},
e AS (SELECT shard, start_ts AS t, 0 AS o, 1 AS d FROM fl UNION ALL SELECT shard, end_ts, 1, -1 FROM fl),
g AS (SELECT shard, t, o, sum(d) AS d FROM e GROUP BY shard, t, o),
l AS (SELECT shard, sum(d) OVER (PARTITION BY shard ORDER BY t, o ROWS UNBOUNDED PRECEDING) AS level FROM g)
SELECT shard, CAST(max(level) AS BIGINT) AS peak FROM l GROUP BY shard""",
)
def m8b(spark, sf_dir):
    meta = placed_meta(trade(spark, sf_dir)).withColumn("one", F.lit(1))
    return capacity.peak(meta, "one")

