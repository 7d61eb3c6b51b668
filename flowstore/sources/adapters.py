"""Views of the given tables as packets.  "src" is the client in both directions; ``dir`` is the direction on the wire.

Every adapter returns the packet schema of ``schema.PACKET_COLUMNS``; ``pkt_no`` numbers the packets of a flow in
arrival order, by a window over the flow's key, so that no global sort is needed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..schema import ACK, FIN, PSH, SYN

CLIENT_NET = 10 << 24
SERVER_NET = (192 << 24) + (168 << 16)
WEB_NET = (172 << 24) + (16 << 16)
#: fixed values: server port by priority 1 to 5
PRIORITY_PORTS = (22, 443, 80, 8080, 53)
TIE_COLUMNS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def plus_micros(ts: Column, micros: Column) -> Column:
    return ts + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), (micros / F.lit(1_000_000).cast("decimal(18,0)")).cast("decimal(18,6)"))


def _flags(first: Column, last: Column) -> Column:
    return (F.when(first, SYN).otherwise(0) + F.when(last, FIN).otherwise(0) + F.when(~first & ~last, ACK | PSH).otherwise(0)).cast("int")


def trade_packets(spark: SparkSession, sf_dir: str, src_level: str = "customer", dst_level: str = "server") -> DataFrame:
    """Line items as packets, orders as flows.  ``src_level`` customer, nation or region and ``dst_level`` server or
    cluster collapse addresses, so that an address pair holds few or many flows."""
    items, orders, customers = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "customer"))
    customers = customers.select("c_custkey", "c_nationkey")
    if src_level == "region":
        customers = customers.join(F.broadcast(table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    client = {
        "customer": F.col("c_nationkey") * 65536 + F.col("c_custkey"),
        "nation": F.col("c_nationkey") * 65536,
        "region": F.col("n_regionkey") * 65536 if src_level == "region" else None,
    }[src_level]
    digit = F.substring("o_orderpriority", 1, 1).cast("int")
    status = F.when(F.col("o_orderstatus") == "F", 0).when(F.col("o_orderstatus") == "O", 1).otherwise(2)
    server = status * 256 + (digit if dst_level == "server" else 0)
    flows = orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).select(
        F.col("o_orderkey").alias("flow_id"),
        F.col("o_orderdate").alias("_day"),
        (F.lit(CLIENT_NET) + client).cast("long").alias("src_ip"),
        (F.lit(SERVER_NET) + server).cast("long").alias("dst_ip"),
        F.element_at(F.array(*map(F.lit, PRIORITY_PORTS)), digit).cast("int").alias("dst_port"),
    )
    rows = items.join(flows, F.col("l_orderkey") == F.col("flow_id"))
    micros = F.pmod(F.col("flow_id") * 7919, F.lit(86400)) * 1_000_000 + (F.col("l_linenumber") * 100 + F.pmod("l_partkey", F.lit(250))) * 1000
    rows = rows.withColumn("ts", plus_micros(F.col("_day"), micros))
    order = Window.partitionBy("flow_id").orderBy("ts", *TIE_COLUMNS)
    rows = rows.withColumn("pkt_no", F.row_number().over(order).cast("long")).withColumn("_n", F.count("*").over(Window.partitionBy("flow_id")))
    payload = F.floor(F.col("l_quantity") * 20).cast("int")
    return rows.select(
        F.lit("trade").alias("trace"), "flow_id", "ts",
        F.when(F.col("l_linenumber") % 2 == 1, "U").otherwise("D").alias("dir"),
        "src_ip", (F.pmod("flow_id", F.lit(64512)) + 1024).cast("int").alias("src_port"), "dst_ip", "dst_port",
        _flags(F.col("pkt_no") == 1, F.col("pkt_no") == F.col("_n")).alias("flags"),
        (F.floor((F.col("l_linenumber") - 1) / 2) * 1460).cast("long").alias("seq"),
        payload.alias("payload_len"), (payload + 54).alias("wire_len"), F.lit(None).cast("binary").alias("payload"), "pkt_no",
    )


def event_packets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as packets of a connection user-service; flows end by idle time only, so ``flow_id`` is the connection."""
    return event_columns(table(spark, sf_dir, "events"))


def event_columns(events: DataFrame) -> DataFrame:
    """The same for any frame with the columns of events, a stream too."""
    kinds = ("click", "view", "purchase", "signup", "error")
    place = F.coalesce(F.array_position(F.array(*map(F.lit, kinds)), F.col("event_type")), F.lit(0)).cast("int")
    return events.select(
        F.lit("events").alias("trace"), (F.col("user_id") * 8 + place).cast("long").alias("flow_id"), "ts", F.lit("U").alias("dir"),
        (F.lit(CLIENT_NET + 65536) + F.col("user_id")).cast("long").alias("src_ip"), (F.lit(40000) + place).cast("int").alias("src_port"),
        (F.lit(SERVER_NET + 1024) + place).cast("long").alias("dst_ip"), (F.lit(9000) + place).cast("int").alias("dst_port"),
        F.lit(ACK).alias("flags"), F.lit(0).cast("long").alias("seq"), F.floor("value").cast("int").alias("payload_len"), (F.floor("value") + 54).cast("int").alias("wire_len"),
        F.encode("props", "utf-8").alias("payload"), F.col("event_id").cast("long").alias("pkt_no"),
    )


def dialog_packets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as two-directional flows with real bytes."""
    rows = table(spark, sf_dir, "conversations").withColumn("payload", F.encode(F.coalesce("text", F.lit("")), "utf-8"))
    rows = rows.withColumn("dir", F.when(F.col("role") == "assistant", "D").otherwise("U")).withColumn("payload_len", F.length("payload").cast("int"))
    by_flow = Window.partitionBy("conv_id").orderBy("turn")
    by_dir = Window.partitionBy("conv_id", "dir").orderBy("turn").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("pkt_no", F.row_number().over(by_flow).cast("long")).withColumn("_n", F.count("*").over(Window.partitionBy("conv_id")))
    start = F.to_timestamp_ntz(F.lit("2024-01-01 00:00:00"))
    return rows.select(
        F.lit("dialog").alias("trace"), F.col("conv_id").cast("long").alias("flow_id"), plus_micros(start, (F.col("conv_id") * 60 + F.col("turn")) * 1_000_000).alias("ts"), "dir",
        (F.lit(CLIENT_NET + 131072) + F.col("conv_id")).cast("long").alias("src_ip"), (F.lit(1024) + F.pmod("conv_id", F.lit(64512))).cast("int").alias("src_port"),
        F.lit(SERVER_NET + 2048).cast("long").alias("dst_ip"), F.lit(443).alias("dst_port"), _flags(F.col("pkt_no") == 1, F.col("pkt_no") == F.col("_n")).alias("flags"),
        F.coalesce(F.sum("payload_len").over(by_dir), F.lit(0)).cast("long").alias("seq"), "payload_len", (F.col("payload_len") + 54).cast("int").alias("wire_len"), "payload", "pkt_no",
    )


def response_header(kind: Column, number: Column, length: Column, content_type: str) -> Column:
    return F.concat(
        F.lit("HTTP/1.1 200 OK\r\nContent-Type: "), F.lit(content_type), F.lit("\r\nX-Object: "), kind, F.lit("-"), number.cast("string"), F.lit("\r\nContent-Length: "), length.cast("string"), F.lit("\r\n\r\n")
    )


def _http_packets(objects: DataFrame, trace: str, mss: int) -> DataFrame:
    """objects: flow_id, request (string), header (string), body (binary), dst_ip, dst_port.  The response is cut in
    segments of ``mss`` bytes that arrive in a deterministic wrong order (each pair swapped), every seventh twice."""
    down = objects.withColumn("stream", F.concat(F.encode("header", "utf-8"), F.col("body")))
    pieces = F.sequence(F.lit(0), F.greatest(F.ceil(F.length("stream") / mss).cast("int") - 1, F.lit(0)))
    down = down.select("*", F.explode(pieces).alias("piece")).withColumn("copy", F.explode(F.when(F.col("piece") % 7 == 3, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))))
    down = down.select(
        "flow_id", "dst_ip", "dst_port", F.lit("D").alias("dir"), (F.col("piece") * mss).cast("long").alias("seq"),
        F.substring(F.col("stream"), F.col("piece") * mss + 1, F.lit(mss)).alias("payload"),
        (F.lit(2) + F.col("piece").bitwiseXOR(F.lit(1)) * 2 + F.col("copy")).cast("long").alias("_order"),
    )
    up = objects.select("flow_id", "dst_ip", "dst_port", F.lit("U").alias("dir"), F.lit(0).cast("long").alias("seq"), F.encode("request", "utf-8").alias("payload"), F.lit(0).cast("long").alias("_order"))
    rows = up.unionByName(down).withColumn("pkt_no", F.row_number().over(Window.partitionBy("flow_id").orderBy("_order")).cast("long")).withColumn("_n", F.count("*").over(Window.partitionBy("flow_id")))
    start = F.to_timestamp_ntz(F.lit("2024-02-01 00:00:00"))
    return rows.select(
        F.lit(trace).alias("trace"), "flow_id", plus_micros(start, F.col("flow_id") * 1_000_000 + F.col("_order") * 100).alias("ts"), "dir",
        (F.lit(CLIENT_NET + 196608) + F.pmod("flow_id", F.lit(4096))).cast("long").alias("src_ip"), (F.lit(1024) + F.pmod("flow_id", F.lit(64512))).cast("int").alias("src_port"), "dst_ip", "dst_port",
        _flags(F.col("pkt_no") == 1, F.col("pkt_no") == F.col("_n")).alias("flags"), "seq", F.length("payload").cast("int").alias("payload_len"), (F.length("payload") + 54).cast("int").alias("wire_len"), "payload", "pkt_no",
    )


def web_packets(spark: SparkSession, sf_dir: str, mss: int = 1460) -> DataFrame:
    """Documents as HTTP responses: a header unique to the document, then its text."""
    docs = table(spark, sf_dir, "documents").withColumn("body", F.encode(F.coalesce("text", F.lit("")), "utf-8"))
    port = F.when(F.col("lang") == "en", 80).when(F.col("lang") == "de", 8080).when(F.col("lang") == "fr", 8000).otherwise(8008)
    return _http_packets(
        docs.select(
            F.col("doc_id").cast("long").alias("flow_id"),
            F.concat(F.lit("GET /doc/"), F.col("doc_id").cast("string"), F.lit(" HTTP/1.1\r\n\r\n")).alias("request"),
            response_header(F.lit("doc"), F.col("doc_id"), F.length("body"), "text/plain").alias("header"), "body",
            (F.lit(WEB_NET) + F.coalesce(F.regexp_extract("source", "([0-9]+)", 1).cast("long"), F.lit(255))).cast("long").alias("dst_ip"), port.cast("int").alias("dst_port"),
        ), "web", mss,
    )


def page_packets(spark: SparkSession, sf_dir: str, mss: int = 1460) -> DataFrame:
    """Raw web pages as HTTP responses; the server's address is a hash of the host."""
    from ..hashing import bounded

    pages = table(spark, sf_dir, "pages").withColumn("body", F.encode(F.coalesce("html", F.lit("")), "utf-8")).withColumn("host", F.parse_url("url", F.lit("HOST")))
    return _http_packets(
        pages.select(
            F.col("page_id").cast("long").alias("flow_id"),
            F.concat(F.lit("GET "), F.coalesce(F.parse_url("url", F.lit("PATH")), F.lit("/")), F.lit(" HTTP/1.1\r\nHost: "), F.coalesce("host", F.lit("")), F.lit("\r\n\r\n")).alias("request"),
            response_header(F.lit("page"), F.col("page_id"), F.length("body"), "text/html").alias("header"), "body",
            (F.lit(WEB_NET + 4096) + bounded(F.coalesce("host", F.lit("")), 4096)).cast("long").alias("dst_ip"), F.lit(80).alias("dst_port"),
        ), "pages", mss,
    )
