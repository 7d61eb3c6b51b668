"""Pieces of DuckDB SQL: packets, flows and placement rebuilt from the raw tables, sharing nothing with the engine."""

from __future__ import annotations

from ..schema import CONFIG

H1 = "CAST('0x' || substr(sha1({0}), 1, 8) AS BIGINT)"
H2 = "(CAST('0x' || substr(sha1({0}), 9, 8) AS BIGINT) | 1)"
LEVELS = {
    "customer": "c.c_nationkey * 65536 + c.c_custkey",
    "nation": "c.c_nationkey * 65536",
    "region": "(SELECT n_regionkey FROM nation WHERE n_nationkey = c.c_nationkey) * 65536",
}


def h1(x: str) -> str:
    return H1.format(x)


def h2(x: str) -> str:
    return H2.format(x)


def packets(src: str = "customer", dst: str = "server") -> str:
    """CTE ``pk``: line items as packets."""
    digit = "CAST(substr(o.o_orderpriority, 1, 1) AS INT)"
    return f"""
pk0 AS (
  SELECT o.o_orderkey AS flow_id,
         o.o_orderdate + to_microseconds((7919 * o.o_orderkey % 86400) * 1000000 + (100 * l.l_linenumber + l.l_partkey % 250) * 1000) AS ts,
         CASE WHEN l.l_linenumber % 2 = 1 THEN 'U' ELSE 'D' END AS dir,
         CAST(167772160 + {LEVELS[src]} AS BIGINT) AS src_ip,
         CAST(1024 + o.o_orderkey % 64512 AS INT) AS src_port,
         CAST(3232235520 + 256 * CASE o.o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END{f' + {digit}' if dst == 'server' else ''} AS BIGINT) AS dst_ip,
         CAST(CASE {digit} WHEN 1 THEN 22 WHEN 2 THEN 443 WHEN 3 THEN 80 WHEN 4 THEN 8080 ELSE 53 END AS INT) AS dst_port,
         CAST(1460 * ((l.l_linenumber - 1) // 2) AS BIGINT) AS seq,
         CAST(floor(20 * l.l_quantity) AS INT) AS payload_len, l.*
  FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey JOIN customer c ON o.o_custkey = c.c_custkey),
pk1 AS (
  SELECT *, payload_len + 54 AS wire_len, count(*) OVER (PARTITION BY flow_id) AS n_in_flow,
         row_number() OVER (PARTITION BY flow_id ORDER BY ts, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS pkt_no
  FROM pk0),
pk AS (
  SELECT flow_id, ts, dir, src_ip, src_port, dst_ip, dst_port, seq, payload_len, wire_len, pkt_no,
         CAST(CASE WHEN pkt_no = 1 THEN 2 ELSE 0 END + CASE WHEN pkt_no = n_in_flow THEN 1 ELSE 0 END + CASE WHEN pkt_no > 1 AND pkt_no < n_in_flow THEN 24 ELSE 0 END AS INT) AS flags
  FROM pk1)"""


def connection(a_ip="src_ip", a_port="src_port", b_ip="dst_ip", b_port="dst_port") -> str:
    low = f"{a_ip} < {b_ip} OR ({a_ip} = {b_ip} AND {a_port} <= {b_port})"
    return f"(CASE WHEN {low} THEN {a_ip} || ':' || {a_port} || ':' || {b_ip} || ':' || {b_port} ELSE {b_ip} || ':' || {b_port} || ':' || {a_ip} || ':' || {a_port} END)"


def shard(n: int = CONFIG.n_disks) -> str:
    return f"CAST({h1(connection())} % {n} AS INT)"


def flows(src: str = "customer", dst: str = "server", n: int = CONFIG.n_disks) -> str:
    """CTEs ``pk`` and ``fl``: one row a flow with its shard."""
    return f"""{packets(src, dst)},
fl AS (
  SELECT flow_id, 1 AS flow_seq, src_ip, src_port, dst_ip, dst_port, min(ts) AS start_ts, max(ts) AS end_ts, count(*) AS n_packets,
         CAST(sum(wire_len) AS BIGINT) AS n_bytes, CAST(bit_or(flags) AS INT) AS flags, {shard(n)} AS shard
  FROM pk GROUP BY flow_id, src_ip, src_port, dst_ip, dst_port)"""


def placed(src: str = "customer", dst: str = "server") -> str:
    """CTEs up to ``fm``: flows with offset, write buffer and dump."""
    return f"""{flows(src, dst)},
fo AS (
  SELECT *, CAST(sum(n_bytes) OVER (PARTITION BY shard ORDER BY end_ts, flow_id ROWS UNBOUNDED PRECEDING) - n_bytes AS BIGINT) AS "offset" FROM fl),
fm AS (SELECT *, CAST("offset" // {CONFIG.wbuf_bytes} AS BIGINT) AS wbuf_id, CAST("offset" // {CONFIG.dump_bytes} AS BIGINT) AS dump_id FROM fo)"""


CATALOG = """
cat AS (
  SELECT shard, dump_id, min(start_ts) AS first_ts, max(end_ts) AS last_ts, count(*) AS n_flows, CAST(sum(n_bytes) AS BIGINT) AS n_bytes
  FROM fm GROUP BY shard, dump_id)"""

ENTRIES = """
en AS (
  SELECT shard, dump_id, 'src_ip' AS field, src_ip AS value, flow_id AS ptr FROM fm
  UNION ALL SELECT shard, dump_id, 'dst_ip', dst_ip, flow_id FROM fm
  UNION ALL SELECT shard, dump_id, 'src_port', src_port::BIGINT, flow_id FROM fm
  UNION ALL SELECT shard, dump_id, 'dst_port', dst_port::BIGINT, flow_id FROM fm)"""


def bloom_positions(value: str = "value", m: int = CONFIG.bloom_bits, k: int = CONFIG.bloom_k) -> str:
    """List of positions of a value."""
    text = f"CAST({value} AS VARCHAR)"
    return "[" + ", ".join(f"({h1(text)} + {i} * {h2(text)}) % {m}" for i in range(k)) + "]"


BLOOM = f"""
bp AS (SELECT DISTINCT shard, dump_id, field, unnest({bloom_positions()}) AS pos FROM en)"""

META = "flow_id, flow_seq, src_ip, src_port, dst_ip, dst_port, start_ts, end_ts, n_packets, n_bytes, shard, dump_id"
