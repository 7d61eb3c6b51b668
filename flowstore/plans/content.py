"""Reassembly, HTTP, chunks and maps, content hashes, deduplication, restore."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import baselines, dedup, flows, http, layout, metrics, query
from .. import store as disk
from ..schema import CONFIG
from ..sources import adapters
from .common import build_store, written
from .registry import register

EMPTY = "encode('', 'utf-8')"


@register("m3_reassemble_docs", "SELECT doc_id AS flow_id, octet_length(encode(text)) AS body_bytes, sha1(text) AS body_sha1 FROM documents WHERE octet_length(encode(text)) > 0")
def m3a(spark, sf_dir):
    rows = http.split_response(flows.reassemble(adapters.web_packets(spark, sf_dir)).filter("dir = 'D'").withColumnRenamed("content", "down"))
    return rows.filter(F.length("down_body") > 0).select("flow_id", F.length("down_body").cast("long").alias("body_bytes"), F.sha1("down_body").alias("body_sha1"))


_DIALOG = """
SELECT conv_id AS flow_id, CASE WHEN role = 'assistant' THEN 'D' ELSE 'U' END AS dir, string_agg(text, '' ORDER BY turn) AS content
FROM conversations GROUP BY 1, 2"""


@register("m3_reassemble_dialog", f"SELECT flow_id, dir, octet_length(encode(content)) AS bytes, sha1(content) AS hash FROM ({_DIALOG}) WHERE octet_length(encode(content)) > 0")
def m3b(spark, sf_dir):
    rows = flows.reassemble(adapters.dialog_packets(spark, sf_dir))
    return rows.select("flow_id", "dir", F.length("content").cast("long").alias("bytes"), F.sha1("content").alias("hash"))


def holed(packets: DataFrame) -> DataFrame:
    """The second downstream packet of each conversation is lost."""
    w = Window.partitionBy("flow_id", "dir").orderBy("pkt_no")
    return packets.withColumn("_k", F.row_number().over(w)).filter(~((F.col("dir") == "D") & (F.col("_k") == 2))).drop("_k")


@register(
    "m3a_gap_prefix",
    """WITH d AS (SELECT conv_id, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS k, count(*) OVER (PARTITION BY conv_id) AS n FROM conversations WHERE role = 'assistant')
SELECT conv_id AS flow_id, octet_length(encode(text)) AS bytes, n < 3 AS complete FROM d WHERE k = 1""",
)
def m3c(spark, sf_dir):
    rows = flows.reassemble(holed(adapters.dialog_packets(spark, sf_dir)), on_gap="stop").filter("dir = 'D'")
    return rows.select("flow_id", F.length("content").cast("long").alias("bytes"), "complete")


@register(
    "m4_flow_buffers",
    f"""WITH s AS ({_DIALOG}), h AS (SELECT conv_id AS flow_id, count(*) AS headers FROM conversations GROUP BY 1)
SELECT flow_id, headers, coalesce(max(octet_length(encode(content))) FILTER (dir = 'U'), 0) AS up_bytes, coalesce(max(octet_length(encode(content))) FILTER (dir = 'D'), 0) AS down_bytes,
       sha1(coalesce(max(content) FILTER (dir = 'U'), '')) AS up_sha1 FROM h LEFT JOIN s USING (flow_id) GROUP BY flow_id, headers""",
)
def m4(spark, sf_dir):
    rows = flows.flow_buffers(adapters.dialog_packets(spark, sf_dir))
    size = lambda c: F.coalesce(F.length(c), F.lit(0)).cast("long")
    return rows.select("flow_id", F.size("hdr").cast("long").alias("headers"), size("up").alias("up_bytes"), size("down").alias("down_bytes"), F.sha1(F.coalesce("up", F.expr(EMPTY))).alias("up_sha1"))


def pages(spark, sf_dir) -> DataFrame:
    rows = flows.reassemble(adapters.page_packets(spark, sf_dir)).filter("dir = 'D'").withColumnRenamed("content", "down")
    return http.split_response(rows)


@register("m4a_http_split", "SELECT page_id AS flow_id, octet_length(encode(html)) AS body_bytes, sha1(html) AS body_sha1 FROM pages")
def m4a(spark, sf_dir):
    return pages(spark, sf_dir).select("flow_id", F.length("down_body").cast("long").alias("body_bytes"), F.sha1("down_body").alias("body_sha1"))


@register("m4b_http_headers", "SELECT page_id AS flow_id, 200 AS status, octet_length(encode(html)) AS content_length, 'text/html' AS content_type, 'page-' || page_id AS object_name FROM pages")
def m4b(spark, sf_dir):
    return http.parse_headers(pages(spark, sf_dir)).select("flow_id", "status", "content_length", "content_type", "object_name")


def bodies(spark, sf_dir) -> DataFrame:
    """flow_id, content, end_ts, shard of the documents' bodies, as the dedup experiments store them."""
    docs = adapters.table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("flow_id"), F.encode(F.coalesce("text", F.lit("")), "utf-8").alias("content"))
    end = adapters.plus_micros(F.to_timestamp_ntz(F.lit("2024-02-01 00:00:00")), F.col("flow_id") * 1_000_000)
    return docs.withColumn("end_ts", end).withColumn("shard", F.pmod("flow_id", F.lit(CONFIG.n_disks)).cast("int"))


def chunks(spark, sf_dir) -> DataFrame:
    """Chunks of at most a write buffer, placed on their disk; ``seq`` orders them by flow, then chunk."""
    rows = layout.cut_chunks(bodies(spark, sf_dir), CONFIG.wbuf_bytes).withColumn("part", F.lit("body"))
    rows = layout.place(rows, CONFIG, ("end_ts", "flow_id", "chunk_no"), "length")
    return rows.withColumn("hash", F.sha1("payload")).withColumn("seq", F.col("flow_id") * (1 << 20) + F.col("chunk_no"))


W = CONFIG.wbuf_bytes
CHUNKS_SQL = f"""
b AS (SELECT doc_id AS flow_id, encode(text) AS content, octet_length(encode(text)) AS n, CAST(doc_id % {CONFIG.n_disks} AS INT) AS shard FROM documents),
ch0 AS (SELECT flow_id, shard, unnest(range(0, (n + {W - 1}) // {W})) AS chunk_no, content, n FROM b WHERE n > 0),
ch1 AS (SELECT flow_id, shard, CAST(chunk_no AS INT) AS chunk_no, CAST(least({W}, n - chunk_no * {W}) AS BIGINT) AS length, sha1(content[chunk_no * {W} + 1 : chunk_no * {W} + {W}]) AS hash FROM ch0),
ch2 AS (SELECT *, CAST(sum(length) OVER (PARTITION BY shard ORDER BY flow_id, chunk_no ROWS UNBOUNDED PRECEDING) - length AS BIGINT) AS "offset" FROM ch1),
ch AS (SELECT *, CAST("offset" // {CONFIG.dump_bytes} AS BIGINT) AS dump_id, flow_id * 1048576 + chunk_no AS seq FROM ch2)"""
# DuckDB slices blobs by position only through text; hexadecimal text is sliced instead
CHUNKS_SQL = CHUNKS_SQL.replace(f"sha1(content[chunk_no * {W} + 1 : chunk_no * {W} + {W}])", f"sha1(unhex(substr(hex(content), CAST(chunk_no * {2 * W} + 1 AS BIGINT), {2 * W})))")


@register("m7a_chunks", f"""WITH {CHUNKS_SQL} SELECT flow_id, chunk_no, shard, dump_id, "offset", length, hash FROM ch""")
def m7a(spark, sf_dir):
    return chunks(spark, sf_dir).select("flow_id", "chunk_no", "shard", "dump_id", "offset", "length", "hash")


@register(
    "m7b_flow_map",
    f"""WITH {CHUNKS_SQL} SELECT flow_id, count(*) AS entries, CAST(sum(length) AS BIGINT) AS bytes, string_agg(shard || ':' || dump_id || ':' || "offset" || '+' || length, ',' ORDER BY chunk_no) AS places FROM ch GROUP BY flow_id""",
)
def m7b(spark, sf_dir):
    maps = layout.flow_map(chunks(spark, sf_dir))
    places = F.array_join(F.transform("entries", lambda e: F.format_string("%d:%d:%d+%d", e["shard"], e["dump_id"], e["offset"], e["length"])), ",")
    return maps.select("flow_id", F.size("entries").cast("long").alias("entries"), F.aggregate("entries", F.lit(0).cast("long"), lambda a, e: a + e["length"]).alias("bytes"), places.alias("places"))


@register("m16_fetch_content", "SELECT doc_id AS flow_id, sha1(text) AS hash FROM documents WHERE octet_length(encode(text)) > 0 AND CAST(regexp_extract(source, '([0-9]+)', 1) AS BIGINT) IN (1, 2)")
def m16(spark, sf_dir):
    """Bytes of the flows of two servers, the answer of a query, through map and chunks."""
    s = content_store(spark, sf_dir)
    return query.fetch(s, query.search(s, query.FlowQuery.parse(dst_ip="172.16.0.1-172.16.0.2"))).select("flow_id", F.sha1("content").alias("hash"))


def content_store(spark, sf_dir) -> query.FlowStore:
    """The store of the documents' web flows with the chunks and maps of their bodies."""
    s, rows = build_store(adapters.web_packets(spark, sf_dir)), chunks(spark, sf_dir)
    return replace(s, chunks=rows, maps=layout.flow_map(rows))


@register("m16_fetch_all", "SELECT doc_id AS flow_id, sha1(text) AS hash FROM documents WHERE octet_length(encode(text)) > 0")
def m16a(spark, sf_dir):
    """Bytes of every flow that a query without bounds finds, through map and chunks."""
    s = content_store(spark, sf_dir)
    return query.fetch(s, query.search(s, query.FlowQuery())).select("flow_id", F.sha1("content").alias("hash"))


@register("m7d_store_contents", f"SELECT flow_id, CASE dir WHEN 'U' THEN 'up' ELSE 'down' END AS part, sha1(content) AS hash FROM ({_DIALOG}) WHERE octet_length(encode(content)) > 0")
def m7d(spark, sf_dir):
    """Contents written at ingest, fetched from the opened store by a search without bounds."""
    s = disk.open_store(spark, written(spark, "dialog", sf_dir, lambda path: disk.create(adapters.dialog_packets(spark, sf_dir), path, CONFIG)), CONFIG)
    return query.fetch(s, query.search(s, query.FlowQuery())).select("flow_id", "part", F.sha1("content").alias("hash"))


def deduplicated(spark, sf_dir) -> query.FlowStore:
    """Web pages ingested with deduplication: pages that repeat are stored once."""
    return disk.open_store(spark, written(spark, "pages-once", sf_dir, lambda path: disk.create(adapters.page_packets(spark, sf_dir), path, CONFIG, dedup_policy="unbounded")), CONFIG)


@register("m22c_store_deduplicated", "SELECT page_id AS flow_id, sha1(html) AS hash FROM pages")
def m22c(spark, sf_dir):
    s = deduplicated(spark, sf_dir)
    down = query.fetch(s, query.search(s, query.FlowQuery())).filter("part = 'down'").withColumnRenamed("content", "down")
    return http.split_response(down).select("flow_id", F.sha1("down_body").alias("hash"))


@register("m27_multi_buffer", f"SELECT doc_id AS flow_id, CAST((octet_length(encode(text)) + {W - 1}) // {W} AS BIGINT) AS pieces, sha1(text) AS hash FROM documents WHERE octet_length(encode(text)) > {W}")
def m27(spark, sf_dir):
    rows = chunks(spark, sf_dir)
    return layout.flow_pieces(layout.flow_map(rows), rows).filter("pieces > 1").select("flow_id", F.col("pieces").cast("long").alias("pieces"), F.sha1("content").alias("hash"))


@register("m22b_orphans", f"""WITH {CHUNKS_SQL} SELECT count(*) AS entries, count(*) FILTER (dump_id = 0) AS orphans FROM ch""")
def m22b(spark, sf_dir):
    """The first dump of every disk is retired; maps that still point to it dangle."""
    rows = chunks(spark, sf_dir)
    maps = layout.flow_map(rows)
    lost = layout.check_map(maps, rows.filter("dump_id > 0")).agg(F.count("*").alias("orphans"))
    return maps.agg(F.sum(F.size("entries")).alias("entries")).crossJoin(lost)  # two single rows


@register("m19_hash_direction", f"SELECT flow_id, CASE dir WHEN 'U' THEN 'up' ELSE 'down' END AS part, sha1(content) AS hash, octet_length(encode(content)) AS length FROM ({_DIALOG}) WHERE octet_length(encode(content)) > 0")
def m19a(spark, sf_dir):
    return dedup.content_hash(flows.flow_buffers(adapters.dialog_packets(spark, sf_dir))).select("flow_id", "part", "hash", "length")


@register("m19_hash_body", "SELECT page_id AS flow_id, sha1(html) AS hash, octet_length(encode(html)) AS length FROM pages")
def m19b(spark, sf_dir):
    rows = http.split_response(flows.flow_buffers(adapters.page_packets(spark, sf_dir)))
    return dedup.content_hash(rows, "http_body").filter("part = 'down_body'").select("flow_id", "hash", "length")


@register("m19b_chunk_hash", f"WITH {CHUNKS_SQL} SELECT flow_id, chunk_no, hash, length FROM ch")
def m19c(spark, sf_dir):
    rows = bodies(spark, sf_dir).select("flow_id", F.col("content").alias("up"), F.lit(None).cast("binary").alias("down"))
    return dedup.content_hash(rows, chunk_bytes=W).select("flow_id", "chunk_no", "hash", "length")


def sequence(spark, sf_dir) -> DataFrame:
    """seq, hash, length of whole document bodies in doc_id order."""
    rows = adapters.table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("seq"), F.encode(F.coalesce("text", F.lit("")), "utf-8").alias("body"))
    return rows.filter(F.length("body") > 0).select("seq", F.sha1("body").alias("hash"), F.length("body").cast("long").alias("length"))


SEQUENCE_SQL = "sq AS (SELECT doc_id AS seq, sha1(text) AS hash, octet_length(encode(text)) AS length FROM documents WHERE octet_length(encode(text)) > 0)"
UNBOUNDED_SQL = f"{SEQUENCE_SQL}, un AS (SELECT *, min(seq) OVER (PARTITION BY hash, length) AS src_seq, min(seq) OVER (PARTITION BY hash, length) < seq AS is_dup FROM sq)"


@register("m20_dedup_unbounded", f"WITH {UNBOUNDED_SQL} SELECT seq, hash, length, is_dup, src_seq FROM un")
def m20(spark, sf_dir):
    return dedup.run(sequence(spark, sf_dir), "unbounded").select("seq", "hash", "length", "is_dup", "src_seq")


def fifo_sql(capacity: int, select: str, source: str = "sq", parts: str = "0") -> str:
    """A queue as a recursive query whose state is a list: one step a row, in order."""
    return f"""WITH RECURSIVE {SEQUENCE_SQL},
nq AS (SELECT *, {parts} AS table_no, row_number() OVER (PARTITION BY {parts} ORDER BY seq) AS k FROM {source}),
f AS (
  SELECT 0::BIGINT AS k, t.table_no, NULL::BIGINT AS seq, NULL::BIGINT AS length, false AS is_dup, []::VARCHAR[] AS held FROM (SELECT DISTINCT table_no FROM nq) t
  UNION ALL
  SELECT nq.k, f.table_no, nq.seq, nq.length, list_contains(f.held, nq.hash),
         CASE WHEN list_contains(f.held, nq.hash) THEN f.held WHEN len(f.held) >= {capacity} THEN list_append(f.held[2:], nq.hash) ELSE list_append(f.held, nq.hash) END
  FROM f JOIN nq ON nq.k = f.k + 1 AND nq.table_no = f.table_no)
{select}"""


_ROWS = "SELECT seq, length, is_dup FROM f WHERE k > 0"


@register("m21_fifo_exact", fifo_sql(256, _ROWS))
def m21a(spark, sf_dir):
    return dedup.run(sequence(spark, sf_dir), "fifo", 256).select("seq", "length", "is_dup")


_TABLE = "CAST('0x' || substr(hash, 1, 6) AS BIGINT) % 4"


@register("m21_fifo_sharded", fifo_sql(64, _ROWS, parts=_TABLE))
def m21b(spark, sf_dir):
    return dedup.run(sequence(spark, sf_dir), "fifo", 256, n_tables=4).select("seq", "length", "is_dup")


@register("m21a_fifo_fixpoint", fifo_sql(256, _ROWS))
def m21c(spark, sf_dir):
    return dedup.fifo_fixpoint(sequence(spark, sf_dir), 256)[0].select("seq", "length", "is_dup")


@register(
    "m21b_lru",
    f"""WITH {SEQUENCE_SQL}, p AS (SELECT *, lag(seq) OVER (PARTITION BY hash, length ORDER BY seq) AS prev FROM sq)
SELECT seq, length, prev IS NOT NULL AND (SELECT count(DISTINCT hash) FROM sq u WHERE u.seq > p.prev AND u.seq < p.seq) < 256 AS is_dup FROM p""",
)
def m21d(spark, sf_dir):
    return dedup.lru(sequence(spark, sf_dir), 256).select("seq", "length", "is_dup")


@register("m21c_scope", f"WITH a AS ({fifo_sql(256, _ROWS)}), b AS ({fifo_sql(64, _ROWS, parts='seq % 4')}) SELECT 'global' AS scope, CAST(sum(length) AS BIGINT) AS bytes, CAST(coalesce(sum(length) FILTER (is_dup), 0) AS BIGINT) AS saved FROM a UNION ALL SELECT 'engine', CAST(sum(length) AS BIGINT), CAST(coalesce(sum(length) FILTER (is_dup), 0) AS BIGINT) FROM b")
def m21e(spark, sf_dir):
    """One shared table against a table of a quarter's size for each engine."""
    rows = sequence(spark, sf_dir)
    split = dedup.in_tables(rows, F.pmod("seq", F.lit(4)), "fifo", 64)
    one = metrics.dedup_rate(dedup.run(rows, "fifo", 256)).withColumn("scope", F.lit("global"))
    return one.unionByName(metrics.dedup_rate(split).withColumn("scope", F.lit("engine"))).select("scope", "bytes", "saved")


def decided_chunks(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    rows = chunks(spark, sf_dir)
    return rows, dedup.unbounded(rows.select("seq", "hash", "length"))


_MAP_SQL = f"""{CHUNKS_SQL}, un AS (SELECT *, min(seq) OVER (PARTITION BY hash, length) AS src_seq FROM ch)"""


@register("m22_dedup_map", f"""WITH {_MAP_SQL} SELECT u.flow_id, u.chunk_no, s.shard, s.dump_id, s."offset", u.length, u.src_seq < u.seq AS shared FROM un u JOIN ch s ON s.seq = u.src_seq""")
def m22(spark, sf_dir):
    rows, decided = decided_chunks(spark, sf_dir)
    return dedup.rewrite_map(rows, decided).select("flow_id", "chunk_no", "shard", "dump_id", "offset", "length", "shared")


@register("m22a_restore", "SELECT doc_id AS flow_id, sha1(text) AS hash FROM documents WHERE octet_length(encode(text)) > 0")
def m22a(spark, sf_dir):
    """Only first copies are kept; every flow is read back through rewritten maps."""
    rows, decided = decided_chunks(spark, sf_dir)
    kept = rows.join(decided.filter(~F.col("is_dup")).select("seq"), "seq", "left_semi")
    return layout.flow_pieces(layout.flow_map(dedup.rewrite_map(rows, decided)), kept).select("flow_id", F.sha1("content").alias("hash"))


@register(
    "b6_fixed_chunk",
    "WITH b AS (SELECT hex(encode(text)) AS x, octet_length(encode(text)) AS n FROM documents), s AS (SELECT unnest([256, 1024, 4096]) AS size), c AS (SELECT size, substr(x, i * 2 * size + 1, 2 * size) AS piece FROM (SELECT size, x, unnest(range(0, (n + size - 1) // size)) AS i FROM b, s WHERE n > 0)), "
    "g AS (SELECT size, piece, count(*) AS n FROM c GROUP BY size, piece) SELECT CAST(size AS INT) AS chunk, CAST(sum(n * (length(piece) // 2)) AS BIGINT) AS bytes, CAST(sum((n - 1) * (length(piece) // 2)) AS BIGINT) AS saved FROM g GROUP BY size",
)
def b6(spark, sf_dir):
    out = None
    for size in (256, 1024, 4096):
        row = baselines.fixed_chunk_dedup(bodies(spark, sf_dir).select("content"), size).withColumn("chunk", F.lit(size))
        out = row if out is None else out.unionByName(row)
    return out


#: weights of the rolling sum, as 64-bit products shifted
_WEIGHT = "((((b + 1)::HUGEINT * 11400714819323198485) % 18446744073709551616) >> 40)"


@register(
    "b7_content_chunks",
    f"""WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
c AS (SELECT doc_id, a, substr(h, 2 * a + 1, 1000) AS part FROM (SELECT doc_id, h, unnest(range(0, n, 500)) AS a FROM d WHERE n > 0)),
y AS (SELECT doc_id, a + i AS i, CAST('0x' || substr(part, 2 * i + 1, 2) AS INT) AS b FROM (SELECT doc_id, a, part, unnest(range(0, len(part) // 2)) AS i FROM c)),
s AS (SELECT doc_id, i, sum({_WEIGHT}) OVER (PARTITION BY doc_id ORDER BY i ROWS 15 PRECEDING) AS r FROM y),
e AS (SELECT doc_id, i + 1 AS pos FROM s JOIN d USING (doc_id) WHERE i >= 15 AND r % 256 = 0 AND i + 1 < n UNION ALL SELECT doc_id, 0 FROM d WHERE n > 0),
p AS (SELECT doc_id, pos, coalesce(lead(pos) OVER (PARTITION BY doc_id ORDER BY pos), n) - pos AS length, h FROM e JOIN d USING (doc_id)),
g AS (SELECT sha1(substr(h, 2 * pos + 1, 2 * length)) AS hash, length, count(*) AS n FROM p GROUP BY 1, 2)
SELECT CAST(sum(n * length) AS BIGINT) AS bytes, CAST(sum((n - 1) * length) AS BIGINT) AS saved FROM g""",
)
def b7(spark, sf_dir):
    return baselines.content_chunks(bodies(spark, sf_dir).select("content"))


@register("b8_no_http_split", "SELECT count(*) AS flows, 0::BIGINT AS saved_direction, (SELECT CAST(sum(length) AS BIGINT) FROM (WITH x AS (SELECT sha1(text) AS h, octet_length(encode(text)) AS length, row_number() OVER (PARTITION BY text ORDER BY doc_id) AS k FROM documents) SELECT * FROM x WHERE k > 1)) AS saved_body FROM documents")
def b8(spark, sf_dir):
    """Whole responses never repeat, since headers differ; bodies do."""
    buffers = http.split_response(flows.flow_buffers(adapters.web_packets(spark, sf_dir)))

    def saved(kind: str, part: str) -> DataFrame:
        rows = dedup.content_hash(buffers, kind).filter(F.col("part") == part)
        return rows.groupBy("hash", "length").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum((F.col("n") - 1) * F.col("length")), F.lit(0)).cast("long").alias(f"saved_{'direction' if part == 'down' else 'body'}"))

    return buffers.agg(F.count("*").alias("flows")).crossJoin(saved("direction", "down")).crossJoin(saved("http_body", "down_body"))  # single rows


@register("c13_dedup_rate", f"WITH {UNBOUNDED_SQL} SELECT CAST(sum(length) AS BIGINT) AS bytes, CAST(coalesce(sum(length) FILTER (is_dup), 0) AS BIGINT) AS saved, CAST(floor(coalesce(sum(length) FILTER (is_dup), 0) * 1000000 / sum(length)) AS BIGINT) AS rate_ppm FROM un")
def c13(spark, sf_dir):
    return metrics.dedup_rate(dedup.unbounded(sequence(spark, sf_dir)))


@register(
    "c14_dedup_curve",
    f"""WITH {UNBOUNDED_SQL}, b AS (SELECT CAST(seq // 100 AS BIGINT) AS bin, CAST(sum(length) AS BIGINT) AS bytes, CAST(coalesce(sum(length) FILTER (is_dup), 0) AS BIGINT) AS saved FROM un GROUP BY 1)
SELECT *, CAST(sum(bytes) OVER (ORDER BY bin) AS BIGINT) AS cum_bytes, CAST(sum(saved) OVER (ORDER BY bin) AS BIGINT) AS cum_saved FROM b""",
)
def c14(spark, sf_dir):
    return metrics.dedup_curve(dedup.unbounded(sequence(spark, sf_dir)), 100)
