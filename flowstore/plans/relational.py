"""Relational operators on flow tables, each against plain SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import functions as own
from .. import operators as ops
from ..balance import connection_key
from ..schema import CONFIG
from ..sources import adapters
from . import sql
from .common import placed_meta, sharded, trade
from .registry import register

P, FL = sql.packets(), sql.flows()


def _meta(spark, sf_dir):
    return placed_meta(trade(spark, sf_dir))


def q(name: str, text: str, rows: str = "meta"):
    """Registers f(frame) over flows (``meta``) or packets, or f(spark, sf_dir)."""
    head = {"meta": f"WITH {FL} ", "packets": f"WITH {P} ", "none": ""}[rows]

    def add(f):
        start = {"meta": _meta, "packets": trade}.get(rows)
        register(name, head + text)((lambda spark, sf_dir: f(start(spark, sf_dir))) if start else f)
        return f

    return add


q("op_scan_packets", "SELECT count(*) AS n, CAST(sum(wire_len) AS BIGINT) AS bytes FROM pk", "packets")(lambda d: d.agg(F.count("*").alias("n"), F.sum("wire_len").cast("long").alias("bytes")))


@q("op_scan_pruned", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1998-02-01'", "none")
def scan_pruned(spark, sf_dir):
    at = F.col("l_shipdate")
    return adapters.table(spark, sf_dir, "lineitem").filter((at >= F.lit("1998-01-01").cast("timestamp_ntz")) & (at < F.lit("1998-02-01").cast("timestamp_ntz"))).select("l_orderkey", "l_linenumber")


q("op_project_tuple", f"SELECT flow_id, {sql.connection()} AS key, src_ip // 65536 AS net FROM fl")(
    lambda d: d.select("flow_id", connection_key().alias("key"), F.floor(F.col("src_ip") / 65536).alias("net"))
)
q("op_unpivot_fields", "SELECT flow_id, 'src_port' AS field, src_port::BIGINT AS value FROM fl UNION ALL SELECT flow_id, 'dst_port', dst_port::BIGINT FROM fl")(
    lambda d: d.select("flow_id", F.col("src_port").cast("long"), F.col("dst_port").cast("long")).unpivot(["flow_id"], ["src_port", "dst_port"], "field", "value")
)
q("op_filter_prefix", "SELECT flow_id FROM fl WHERE src_ip >> 16 = (10 * 256 + 7)")(lambda d: d.filter(F.shiftright("src_ip", 16) == 10 * 256 + 7).select("flow_id"))
q("op_filter_flags", "SELECT flow_id, pkt_no FROM pk WHERE (flags & 3) = 3", "packets")(lambda d: d.filter(F.col("flags").bitwiseAND(F.lit(3)) == 3).select("flow_id", "pkt_no"))
q("op_filter_overlap", "SELECT flow_id FROM fl WHERE start_ts <= TIMESTAMP '1997-08-24' AND end_ts >= TIMESTAMP '1997-08-23'")(
    lambda d: d.filter((F.col("start_ts") <= F.lit("1997-08-24").cast("timestamp_ntz")) & (F.col("end_ts") >= F.lit("1997-08-23").cast("timestamp_ntz"))).select("flow_id")
)
q("op_filter_in", "SELECT flow_id FROM fl WHERE dst_port IN (22, 53)")(lambda d: d.filter(F.col("dst_port").isin(22, 53)).select("flow_id"))
q("op_filter_null", "SELECT count(*) AS n, count(nullif(dst_port, 80)) AS others FROM fl")(lambda d: d.agg(F.count("*").alias("n"), F.count(F.expr("nullif(dst_port, 80)")).alias("others")))

_JOIN = "SELECT pk.flow_id, pkt_no, fl.n_packets FROM pk JOIN fl ON pk.flow_id = fl.flow_id WHERE fl.dst_port = 22"
for _kind, _hint in (("hash", "shuffle_hash"), ("merge", "merge"), ("broadcast", "broadcast")):

    def _join(spark, sf_dir, hint=_hint):
        """The broadcast form ships one port's flows; at scale it is for sides of a checked size only."""
        meta = _meta(spark, sf_dir).filter("dst_port = 22").select("flow_id", "n_packets")
        return trade(spark, sf_dir).select("flow_id", "pkt_no").join(meta.hint(hint), "flow_id")

    register(f"op_join_{_kind}", f"WITH {FL} {_JOIN}")(_join)


@q("op_join_left", "SELECT o_orderkey, count(l_orderkey) AS packets FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey HAVING count(l_orderkey) = 0", "none")
def join_left(spark, sf_dir):
    o, i = adapters.table(spark, sf_dir, "orders"), adapters.table(spark, sf_dir, "lineitem")
    return o.join(i, F.col("o_orderkey") == F.col("l_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("packets")).filter("packets = 0")


@q("op_join_right", "SELECT c_custkey, count(o_orderkey) AS flows FROM orders RIGHT JOIN customer ON o_custkey = c_custkey GROUP BY c_custkey", "none")
def join_right(spark, sf_dir):
    o, c = adapters.table(spark, sf_dir, "orders"), adapters.table(spark, sf_dir, "customer")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey"), "right").groupBy("c_custkey").agg(F.count("o_orderkey").alias("flows"))


@q("op_join_full", f"WITH {FL}, a AS (SELECT flow_id, n_bytes FROM fl WHERE flow_id % 3 <> 0), b AS (SELECT flow_id, n_packets FROM fl WHERE flow_id % 2 <> 0) SELECT flow_id, n_bytes, n_packets FROM a FULL JOIN b USING (flow_id)", "none")
def join_full(spark, sf_dir):
    m = _meta(spark, sf_dir)
    return m.filter("flow_id % 3 <> 0").select("flow_id", "n_bytes").join(m.filter("flow_id % 2 <> 0").select("flow_id", "n_packets"), "flow_id", "full")


@q("op_semi_alerts", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)", "none")
def semi(spark, sf_dir):
    return adapters.table(spark, sf_dir, "documents").select("doc_id").join(adapters.table(spark, sf_dir, "labels").filter("toxic = 1"), "doc_id", "left_semi")


@q("op_anti_orphans", "SELECT doc_id FROM documents WHERE NOT EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id)", "none")
def anti(spark, sf_dir):
    return adapters.table(spark, sf_dir, "documents").select("doc_id").join(adapters.table(spark, sf_dir, "labels"), "doc_id", "left_anti")


@q("op_join_nested_loop", f"WITH {FL} SELECT q AS query_id, count(*) AS flows FROM fl JOIN (VALUES (1, 100, 500), (2, 600, 900), (3, 2000, 9999)) v(q, lo, hi) ON n_bytes BETWEEN lo AND hi GROUP BY q", "none")
def nested(spark, sf_dir):
    table = spark.createDataFrame([(1, 100, 500), (2, 600, 900), (3, 2000, 9999)], "query_id int, lo long, hi long")
    return _meta(spark, sf_dir).join(F.broadcast(table), F.col("n_bytes").between(F.col("lo"), F.col("hi"))).groupBy("query_id").agg(F.count("*").alias("flows"))


@q("op_join_range", f"WITH {FL} SELECT lo, count(*) AS flows FROM fl JOIN (SELECT unnest(range(1024, 60000, 5000)) AS lo) r ON src_port BETWEEN lo AND lo + 1999 GROUP BY lo", "none")
def range_(spark, sf_dir):
    ranges = spark.range(1024, 60000, 5000).select(F.col("id").alias("lo"), (F.col("id") + 1999).alias("hi"))
    return ops.range_join(_meta(spark, sf_dir).select("flow_id", "src_port"), ranges, "src_port", "lo", "hi", 2000).groupBy("lo").agg(F.count("*").alias("flows"))


_SESSIONS = """WITH ev AS (SELECT user_id, event_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pts FROM events),
es AS (SELECT *, sum(CASE WHEN pts IS NULL OR epoch_us(ts) - epoch_us(pts) > 21600000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM ev),
se AS (SELECT user_id, s, min(ts) AS start_ts, max(ts) AS end_ts FROM es GROUP BY user_id, s)"""


def _sessions(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = adapters.table(spark, sf_dir, "events")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = us - F.lag(us).over(w)
    e = e.withColumn("_n", (gap.isNull() | (gap > 21_600_000_000)).cast("int")).withColumn("s", F.sum("_n").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return e.groupBy("user_id", "s").agg(F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"))


@q("op_join_interval", _SESSIONS + " SELECT events.event_id, s FROM events JOIN se ON events.user_id = se.user_id AND ts BETWEEN start_ts AND end_ts WHERE event_type = 'error'", "none")
def interval(spark, sf_dir):
    errors = adapters.table(spark, sf_dir, "events").filter("event_type = 'error'").select("event_id", "user_id", "ts")
    return ops.interval_join(errors, _sessions(spark, sf_dir), ["user_id"], "ts", "start_ts", "end_ts", 21_600_000_000).select("event_id", "s")


@q("op_join_asof", "SELECT e.event_id, (SELECT max_by(value, (ts, event_id)) FROM events v WHERE v.user_id = e.user_id AND v.event_type = 'view' AND v.ts <= e.ts) AS value FROM events e WHERE e.event_type = 'purchase'", "none")
def asof(spark, sf_dir):
    e = adapters.table(spark, sf_dir, "events")
    return ops.asof_join(e.filter("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.filter("event_type = 'view'").select("user_id", "ts", "value"), ["user_id"], "ts", "value").select("event_id", "value")


@q("op_cross_grid", f"WITH {FL} SELECT rate, dst_port, CAST(sum(n_bytes) * rate AS BIGINT) AS bytes FROM fl CROSS JOIN (SELECT unnest([1, 2, 5])::INT AS rate) GROUP BY rate, dst_port", "none")
def cross(spark, sf_dir):
    by = _meta(spark, sf_dir).groupBy("dst_port").agg(F.sum("n_bytes").alias("b"))
    return by.crossJoin(F.broadcast(spark.createDataFrame([(1,), (2,), (5,)], "rate int"))).select("rate", "dst_port", (F.col("b") * F.col("rate")).cast("long").alias("bytes"))


q("op_self_overlap", "SELECT a.flow_id AS a, b.flow_id AS b FROM fl a JOIN fl b ON a.dst_ip = b.dst_ip AND a.start_ts <= b.end_ts AND b.start_ts <= a.end_ts AND a.flow_id < b.flow_id")(
    lambda d: ops.interval_join(
        d.select("dst_ip", F.col("flow_id").alias("f1"), F.col("start_ts").alias("t1")), d.select("dst_ip", F.col("flow_id").alias("f2"), "start_ts", "end_ts"), ["dst_ip"], "t1", "start_ts", "end_ts", 60_000_000
    ).filter("f1 <> f2").select(F.least("f1", "f2").alias("a"), F.greatest("f1", "f2").alias("b")).distinct()
)


@q("op_lateral_topn", f"WITH {FL} SELECT fl.flow_id, t.pkt_no, t.wire_len FROM fl, LATERAL (SELECT pkt_no, wire_len FROM pk WHERE pk.flow_id = fl.flow_id ORDER BY wire_len DESC, pkt_no LIMIT 2) t WHERE fl.dst_port = 22", "none")
def _lateral(spark, sf_dir):
    """Spark's own lateral join needs no window, but correlates row by row; the window form prunes before its shuffle."""
    packets = trade(spark, sf_dir).filter("dst_port = 22").select("flow_id", "pkt_no", "wire_len")
    return ops.top_per_group(packets, ["flow_id"], [F.desc("wire_len"), F.col("pkt_no")], 2)


q("op_agg_server", "SELECT dst_ip, count(*) AS flows, CAST(sum(n_bytes) AS BIGINT) AS bytes, min(start_ts) AS first_ts, max(n_packets) AS most FROM fl GROUP BY dst_ip")(
    lambda d: d.groupBy("dst_ip").agg(F.count("*").alias("flows"), F.sum("n_bytes").cast("long").alias("bytes"), F.min("start_ts").alias("first_ts"), F.max("n_packets").alias("most"))
)
q("op_agg_distinct", "SELECT dst_port, count(DISTINCT src_ip) AS clients FROM fl GROUP BY dst_port")(lambda d: d.groupBy("dst_port").agg(F.count_distinct("src_ip").alias("clients")))
q("op_agg_filter", "SELECT dst_ip, count(*) FILTER (n_packets = 1) AS singles FROM fl GROUP BY dst_ip")(lambda d: d.groupBy("dst_ip").agg(F.count_if(F.col("n_packets") == 1).alias("singles")))
q("op_agg_bitor", "SELECT dst_port, bit_or(flags) AS flags FROM pk GROUP BY dst_port", "packets")(lambda d: d.groupBy("dst_port").agg(F.bit_or("flags").alias("flags")))
q("op_agg_maxby", "SELECT dst_ip, arg_max(flow_id, (n_bytes, flow_id)) AS heaviest FROM fl GROUP BY dst_ip")(lambda d: d.groupBy("dst_ip").agg(F.max_by("flow_id", F.struct("n_bytes", "flow_id")).alias("heaviest")))
q("op_agg_list", "SELECT src_ip, string_agg(DISTINCT dst_port::VARCHAR, ',' ORDER BY dst_port::VARCHAR) AS ports FROM fl GROUP BY src_ip")(
    lambda d: d.groupBy("src_ip").agg(F.array_join(F.array_sort(F.collect_set(F.col("dst_port").cast("string"))), ",").alias("ports"))
)
q("op_rollup", "SELECT dst_ip, dst_port, count(*) AS flows FROM fl GROUP BY ROLLUP (dst_ip, dst_port)")(lambda d: d.rollup("dst_ip", "dst_port").agg(F.count("*").alias("flows")))
q("op_cube", "SELECT dst_ip, dst_port, CAST(sum(n_bytes) AS BIGINT) AS bytes FROM fl GROUP BY CUBE (dst_ip, dst_port)")(lambda d: d.cube("dst_ip", "dst_port").agg(F.sum("n_bytes").cast("long").alias("bytes")))
q("op_grouping_sets", "SELECT dst_ip, dst_port, GROUPING(dst_ip) * 2 + GROUPING(dst_port) AS level, count(*) AS flows FROM fl GROUP BY GROUPING SETS ((dst_ip), (dst_port))")(
    lambda d: d.groupingSets([["dst_ip"], ["dst_port"]], "dst_ip", "dst_port").agg(F.grouping_id().alias("level"), F.count("*").alias("flows"))
)
q("op_pivot", "SELECT shard, count(*) FILTER (dst_port = 22) AS p22, count(*) FILTER (dst_port = 80) AS p80, count(*) FILTER (dst_port = 443) AS p443 FROM fl GROUP BY shard")(
    lambda d: d.groupBy("shard").pivot("dst_port", [22, 80, 443]).count().na.fill(0).toDF("shard", "p22", "p80", "p443")
)
q("op_having", "SELECT src_ip, count(*) AS flows FROM fl GROUP BY src_ip HAVING count(*) > 15")(lambda d: d.groupBy("src_ip").agg(F.count("*").alias("flows")).filter("flows > 15"))



def _by():
    return Window.partitionBy("dst_ip").orderBy(F.desc("n_bytes"), "flow_id")


def _in_flow():
    return Window.partitionBy("flow_id").orderBy("ts", "pkt_no")


_BYTES = "OVER (PARTITION BY dst_ip ORDER BY n_bytes DESC"
q("op_win_rank", f"SELECT flow_id, row_number() {_BYTES}, flow_id) AS rn, rank() {_BYTES}) AS rk, dense_rank() {_BYTES}) AS dr FROM fl")(
    lambda d: d.select("flow_id", F.row_number().over(_by()).alias("rn"), F.rank().over(Window.partitionBy("dst_ip").orderBy(F.desc("n_bytes"))).alias("rk"), F.dense_rank().over(Window.partitionBy("dst_ip").orderBy(F.desc("n_bytes"))).alias("dr"))
)
q("op_win_ntile", f"SELECT flow_id, ntile(10) {_BYTES}, flow_id) AS decile FROM fl")(lambda d: d.select("flow_id", F.ntile(10).over(_by()).alias("decile")))
q("op_win_cume", f"SELECT flow_id, round(cume_dist() {_BYTES}), 9) AS cd, round(percent_rank() {_BYTES}), 9) AS pr FROM fl")(
    lambda d: d.select("flow_id", F.round(F.cume_dist().over(Window.partitionBy("dst_ip").orderBy(F.desc("n_bytes"))), 9).alias("cd"), F.round(F.percent_rank().over(Window.partitionBy("dst_ip").orderBy(F.desc("n_bytes"))), 9).alias("pr"))
)
_TS = "OVER (PARTITION BY flow_id ORDER BY ts, pkt_no"
q("op_win_lag", f"SELECT flow_id, pkt_no, lag(wire_len) {_TS}) AS prev, lead(wire_len) {_TS}) AS next FROM pk", "packets")(lambda d: d.select("flow_id", "pkt_no", F.lag("wire_len").over(_in_flow()).alias("prev"), F.lead("wire_len").over(_in_flow()).alias("next")))
q("op_win_first_last", f"SELECT flow_id, pkt_no, first_value(wire_len) {_TS}) AS first_len, last_value(wire_len) {_TS} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_len FROM pk", "packets")(
    lambda d: d.select("flow_id", "pkt_no", F.first("wire_len").over(_in_flow()).alias("first_len"), F.last("wire_len").over(_in_flow().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last_len"))
)
q("op_win_nth", f"SELECT flow_id, pkt_no, nth_value(wire_len, 2) {_TS}) AS second_len FROM pk", "packets")(lambda d: d.select("flow_id", "pkt_no", F.nth_value("wire_len", 2).over(_in_flow()).alias("second_len")))
q("op_win_rows", f"SELECT flow_id, pkt_no, CAST(sum(wire_len) {_TS} ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS around FROM pk", "packets")(lambda d: d.select("flow_id", "pkt_no", F.sum("wire_len").over(_in_flow().rowsBetween(-1, 1)).alias("around")))
q("op_win_range", "SELECT flow_id, pkt_no, count(*) OVER (PARTITION BY flow_id ORDER BY epoch_us(ts) RANGE BETWEEN 200000 PRECEDING AND CURRENT ROW) AS recent FROM pk", "packets")(
    lambda d: d.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("flow_id", "pkt_no", F.count("*").over(Window.partitionBy("flow_id").orderBy("us").rangeBetween(-200_000, 0)).alias("recent"))
)
q("op_win_running", f"SELECT flow_id, pkt_no, CAST(coalesce(sum(wire_len) {_TS} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before FROM pk", "packets")(
    lambda d: d.select("flow_id", "pkt_no", F.coalesce(F.sum("wire_len").over(_in_flow().rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
)
q("op_topk", "SELECT flow_id, n_bytes FROM fl ORDER BY n_bytes DESC, flow_id LIMIT 20")(lambda d: d.orderBy(F.desc("n_bytes"), "flow_id").limit(20).select("flow_id", "n_bytes"))
q("op_topk_group", f"SELECT dst_ip, flow_id FROM fl QUALIFY row_number() {_BYTES}, flow_id) <= 3")(lambda d: ops.top_per_group(d, ["dst_ip"], [F.desc("n_bytes"), F.col("flow_id")], 3).select("dst_ip", "flow_id"))
q("op_limit_offset", "SELECT flow_id FROM fl ORDER BY start_ts, flow_id LIMIT 10 OFFSET 30")(lambda d: d.orderBy("start_ts", "flow_id").offset(30).limit(10).select("flow_id"))

_A, _B = "SELECT src_ip FROM fl WHERE dst_port = 22", "SELECT src_ip FROM fl WHERE dst_port = 53"


def _sets(d):
    return d.filter("dst_port = 22").select("src_ip"), d.filter("dst_port = 53").select("src_ip")


for _name, _text, _op in (
    ("union", "UNION ALL", lambda a, b: a.unionByName(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)), ("distinct", "UNION", lambda a, b: a.union(b).distinct()),
):
    q(f"op_{_name}", f"{_A} {_text} {_B}")(lambda d, op=_op: op(*_sets(d)))


def _view(spark, sf_dir, text: str):
    """SQL over the flow table as a view."""
    _meta(spark, sf_dir).createOrReplaceTempView("flow_meta_view")
    return spark.sql(text)


for _name, _text in (
    ("sub_scalar", "SELECT flow_id FROM {fl} WHERE n_bytes > 2 * (SELECT avg(n_bytes) FROM {fl})"),
    ("sub_exists", "SELECT DISTINCT a.src_ip FROM {fl} a WHERE EXISTS (SELECT 1 FROM {fl} b WHERE b.src_ip = a.src_ip AND b.dst_port = 22) AND a.dst_port = 53"),
    ("cte", "WITH c AS (SELECT src_ip, count(*) AS n FROM {fl} GROUP BY src_ip), m AS (SELECT max(n) AS m FROM c) SELECT src_ip, n FROM c, m WHERE n = m"),
):
    register(f"op_{_name}", (f"WITH {FL}, " + _text[5:] if _text.startswith("WITH") else f"WITH {FL} {_text}").replace("{fl}", "fl"))(lambda spark, sf_dir, t=_text: _view(spark, sf_dir, t.replace("{fl}", "flow_meta_view")))


@q(
    "op_recursive",
    f"""WITH RECURSIVE {P}, d AS (SELECT {sql.shard()} AS shard, CAST(sum(wire_len) AS BIGINT) AS stored FROM pk GROUP BY 1),
p AS (SELECT shard, 1::BIGINT AS dumps, {CONFIG.dump_bytes}::BIGINT AS bytes, stored FROM d UNION ALL SELECT shard, dumps * 2, bytes * 2, stored FROM p WHERE bytes < stored)
SELECT shard, dumps, bytes, stored FROM p""",
    "none",
)
def recursive(spark, sf_dir):
    """Dumps of a disk, doubled from one on until they hold its packets."""
    sharded(spark, sf_dir).createOrReplaceTempView("packets_view")
    return spark.sql(
        f"""WITH RECURSIVE p(shard, dumps, bytes, stored) AS (
          SELECT shard, 1L, {CONFIG.dump_bytes}L, CAST(sum(wire_len) AS BIGINT) FROM packets_view GROUP BY shard
          UNION ALL SELECT shard, dumps * 2, bytes * 2, stored FROM p WHERE bytes < stored)
        SELECT shard, dumps, bytes, stored FROM p"""
    )


q("op_fn_string", "SELECT event_id, upper(event_type) || '-' || lpad(user_id::VARCHAR, 6, '0') AS tag, regexp_extract(props, '([0-9]+)', 1) AS number, instr(props, 'k') AS at FROM events", "none")(
    lambda spark, sf_dir: adapters.table(spark, sf_dir, "events").select("event_id", F.concat_ws("-", F.upper("event_type"), F.lpad(F.col("user_id").cast("string"), 6, "0")).alias("tag"), F.regexp_extract("props", "([0-9]+)", 1).alias("number"), F.instr("props", "k").cast("long").alias("at"))
)
q("op_fn_url", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages", "none")(lambda spark, sf_dir: adapters.table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")))
q("op_fn_date", "SELECT event_id, date_trunc('hour', ts)::TIMESTAMP AS h, extract(dow FROM ts) + 1 AS d, epoch_us(ts) AS us FROM events", "none")(
    lambda spark, sf_dir: adapters.table(spark, sf_dir, "events").select("event_id", F.date_trunc("hour", F.col("ts").cast("timestamp")).cast("timestamp_ntz").alias("h"), F.dayofweek("ts").cast("long").alias("d"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
)
q("op_fn_math", "SELECT event_id, CAST(ceil(value) AS BIGINT) AS up, CAST(floor(log2(value + 1)) AS BIGINT) AS lg, round(sqrt(value), 6) AS root FROM events", "none")(
    lambda spark, sf_dir: adapters.table(spark, sf_dir, "events").select("event_id", F.ceil("value").alias("up"), F.floor(F.log2(F.col("value") + 1)).alias("lg"), F.round(F.sqrt("value"), 6).alias("root"))
)
q("op_fn_bits", "SELECT flow_id, src_ip >> 24 AS a, (src_ip >> 16) & 255 AS b, xor(src_ip, dst_ip) AS x, bit_count(src_ip) AS ones FROM fl")(
    lambda d: d.select("flow_id", F.shiftright("src_ip", 24).alias("a"), F.shiftright("src_ip", 16).bitwiseAND(F.lit(255)).alias("b"), F.col("src_ip").bitwiseXOR(F.col("dst_ip")).alias("x"), F.bit_count("src_ip").alias("ones"))
)
_LENS = "l AS (SELECT flow_id, list(wire_len ORDER BY pkt_no) AS lens FROM pk GROUP BY flow_id)"


def _lens(d):
    return d.groupBy("flow_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pkt_no", "wire_len"))), lambda x: x["wire_len"]).alias("lens"))


q("op_fn_array", f", {_LENS} SELECT flow_id, len(lens) AS n, list_max(lens) AS most, lens[1] AS first_len, len(list_distinct(lens)) AS different FROM l".lstrip(), "packets")(
    lambda d: _lens(d).select("flow_id", F.size("lens").alias("n"), F.array_max("lens").alias("most"), F.col("lens")[0].alias("first_len"), F.size(F.array_distinct("lens")).alias("different"))
)
q("op_fn_hof", f", {_LENS} SELECT flow_id, list_sum(list_transform(lens, lambda x: x - 54))::BIGINT AS payload, len(list_filter(lens, lambda x: x > 800)) AS large, len(list_filter(lens, lambda x: x > 1000)) > 0 AS any_full FROM l", "packets")(
    lambda d: _lens(d).select("flow_id", F.aggregate(F.transform("lens", lambda x: x - 54), F.lit(0).cast("long"), lambda a, x: a + x).alias("payload"), F.size(F.filter("lens", lambda x: x > 800)).alias("large"), F.exists("lens", lambda x: x > 1000).alias("any_full"))
)
q("op_fn_map", "SELECT dst_ip, count(*) FILTER (dst_port = 80) AS http, count(DISTINCT dst_port) AS kinds FROM fl GROUP BY dst_ip")(
    lambda d: d.groupBy("dst_ip", "dst_port").count().groupBy("dst_ip").agg(F.map_from_entries(F.collect_list(F.struct("dst_port", "count"))).alias("m")).select("dst_ip", F.coalesce(F.element_at("m", F.lit(80)), F.lit(0)).alias("http"), F.size("m").alias("kinds"))
)
q("op_explode", f", {_LENS} SELECT flow_id, i - 1 AS pos, lens[i] AS wire_len FROM (SELECT flow_id, lens, unnest(range(1, len(lens) + 1)) AS i FROM l)", "packets")(lambda d: _lens(d).select("flow_id", F.posexplode("lens").alias("pos", "wire_len")))
q("op_fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events", "none")(lambda spark, sf_dir: adapters.table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
q("op_fn_hash", "SELECT event_id, md5(props) AS m, sha1(props) AS s, sha256(props) AS t FROM events", "none")(lambda spark, sf_dir: adapters.table(spark, sf_dir, "events").select("event_id", F.md5("props").alias("m"), F.sha1("props").alias("s"), F.sha2("props", 256).alias("t")))


def _window(spark, sf_dir, w):
    e = adapters.table(spark, sf_dir, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start_ts"), "event_type", "n")


register("op_tumble", "SELECT time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') AS start_ts, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda spark, sf_dir: _window(spark, sf_dir, F.window("t", "6 hours")))
register("op_slide", "SELECT time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') - to_hours(CAST(6 * k AS INT)) AS start_ts, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2")(
    lambda spark, sf_dir: _window(spark, sf_dir, F.window("t", "12 hours", "6 hours"))
)


@q("op_session", _SESSIONS + " SELECT user_id, start_ts, end_ts FROM se", "none")
def session(spark, sf_dir):
    """Session windows close at the gap itself, so the gap is a microsecond longer."""
    e = adapters.table(spark, sf_dir, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("t", "21600 seconds 1 microsecond")).agg(F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts")).select("user_id", "start_ts", "end_ts")


@q("op_udf_ip", f"WITH {FL} SELECT flow_id, (src_ip >> 24) || '.' || ((src_ip >> 16) & 255) || '.' || ((src_ip >> 8) & 255) || '.' || (src_ip & 255) AS text, src_ip AS number, src_ip >> 16 = 2567 AS inside FROM fl", "none")
def udf_ip(spark, sf_dir):
    own.register(spark)
    rows = _meta(spark, sf_dir).selectExpr("flow_id", "num_to_ip(src_ip) AS text", "src_ip")
    return rows.selectExpr("flow_id", "text", "ip_to_num(text) AS number", "in_prefix(src_ip, '10.7.0.0', 16) AS inside")


@q("op_udaf_bloom", f"WITH {FL}, b AS (SELECT DISTINCT dst_ip, unnest({sql.bloom_positions('dst_port')}) AS pos FROM fl) SELECT dst_ip, count(*) AS bits_set FROM b GROUP BY dst_ip", "none")
def udaf(spark, sf_dir):
    rows = _meta(spark, sf_dir).select("dst_ip", "dst_port").distinct().groupBy("dst_ip").agg(own.bloom_of("dst_port").alias("bits"))
    return rows.select("dst_ip", F.bitmap_count("bits").alias("bits_set"))


@q("op_udtf_segments", "SELECT conv_id, turn, i * 100 AS seq, least(100, n - i * 100) AS length FROM (SELECT conv_id, turn, octet_length(encode(text)) AS n, unnest(range(0, (octet_length(encode(text)) + 99) // 100)) AS i FROM conversations)", "none")
def udtf(spark, sf_dir):
    spark.udtf.register("segments", own.Segments)
    adapters.table(spark, sf_dir, "conversations").createOrReplaceTempView("conversations_view")
    return spark.sql("SELECT conv_id, turn, s.seq, cast(length(s.piece) AS BIGINT) AS length FROM conversations_view, LATERAL segments(encode(text, 'utf-8'), 100) s")


q("op_sample_flows", f"SELECT flow_id, pkt_no FROM pk WHERE {sql.h1('flow_id::VARCHAR')} % 100 < 10", "packets")(lambda d: own.sample_flows(d, 10).select("flow_id", "pkt_no"))


def _approx(spark, sf_dir):
    return _meta(spark, sf_dir).agg(F.approx_count_distinct("src_ip", 0.02).alias("clients"), F.percentile_approx("n_bytes", 0.5, 10000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("src_ip")).alias("sketch"))


register("op_approx")(_approx)
