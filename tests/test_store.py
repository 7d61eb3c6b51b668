from __future__ import annotations

from flowstore import flows, query, store
from flowstore.query import FlowQuery
from flowstore.schema import StoreConfig
from flowstore.sources import adapters


def test_store_on_disk_answers_like_a_scan(spark, sf_dir, tmp_path):
    packets = adapters.trade_packets(spark, sf_dir)
    store.create(packets, str(tmp_path / "s"))
    s = store.open_store(spark, str(tmp_path / "s"))
    rows = s.meta.collect()
    one = rows[len(rows) // 2]
    for q in (FlowQuery(src_ip=(one["src_ip"],) * 2), FlowQuery.parse(dst_port="80-443", src_port="1024-9000"), FlowQuery.parse(src_ip="203.0.113.254"), FlowQuery()):
        want = {r["flow_id"] for r in rows if all(a <= r[f] <= b for f, (a, b) in q.fields().items())}
        assert {r["flow_id"] for r in query.search(s, q, round_trip=True).collect()} == want
    text = query.lookup(s.entries, query.small_candidates(s.catalog.select("shard", "dump_id")), FlowQuery.parse(dst_port=80))._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(field" in text or "field#" in text.split("PartitionFilters")[1][:200]


def test_packets_and_contents_come_from_the_hit_dumps_only(spark, sf_dir, tmp_path):
    config = StoreConfig(dump_bytes=2 << 10, wbuf_bytes=1 << 10)
    packets = adapters.dialog_packets(spark, sf_dir)
    store.create(packets, str(tmp_path / "d"), config)
    s = store.open_store(spark, str(tmp_path / "d"), config)
    want = flows.reassemble(packets).collect()
    whole = {(r["flow_id"], "up" if r["dir"] == "U" else "down"): bytes(r["content"]) for r in want}
    got = query.fetch(s, query.search(s, FlowQuery())).collect()
    assert {(r["flow_id"], r["part"]): bytes(r["content"]) for r in got} == whole and max(r["pieces"] for r in got) > 1
    one = s.meta.orderBy("flow_id").first()
    q = FlowQuery(src_ip=(one["src_ip"],) * 2, src_port=(one["src_port"],) * 2, packet_filter="tcp[tcpflags] & tcp-syn != 0")
    found = query.search_packets(s, q, round_trip=True)
    scanned = {(r["flow_id"], r["pkt_no"]) for r in packets.filter((packets.flow_id == one["flow_id"]) & (packets.flags.bitwiseAND(2) != 0)).collect()}
    assert {(r["flow_id"], r["pkt_no"]) for r in found.collect()} == scanned
    plan = found._jdf.queryExecution().toString()
    assert f"dump_id#" in plan and "PushedFilters" in plan and "span" in plan.split("PartitionFilters", 1)[1][:400]
    part = query.fetch(s, query.search(s, FlowQuery(src_ip=q.src_ip, src_port=q.src_port))).collect()
    assert {(r["flow_id"], r["part"]): bytes(r["content"]) for r in part} == {k: v for k, v in whole.items() if k[0] == one["flow_id"]}


def test_repeated_contents_are_stored_once(spark, sf_dir, tmp_path):
    packets = adapters.dialog_packets(spark, sf_dir)
    twice = packets.unionByName(packets.withColumn("flow_id", packets.flow_id + 1_000_000).withColumn("src_ip", packets.src_ip + 77))
    config = StoreConfig()
    plain = store.create(twice, str(tmp_path / "p"), config)
    once = store.create(twice, str(tmp_path / "o"), config, dedup_policy="unbounded")
    assert once.chunks.count() * 2 <= plain.chunks.count()
    read = lambda s: {(r["flow_id"], r["part"]): bytes(r["content"]) for r in query.fetch(s, s.meta.select("flow_id", "shard", "dump_id")).collect()}
    assert read(once) == read(plain) and len(read(once))


def test_flows_are_assembled_at_ingest(spark, sf_dir, tmp_path):
    config = StoreConfig(idle_timeout_us=86_400_000_000)
    packets = adapters.event_packets(spark, sf_dir)
    s = store.create(packets, str(tmp_path / "e"), config, assemble=True)
    want = flows.assign_flows(packets, config.idle_timeout_us).select("src_ip", "dst_ip", "flow_seq").distinct().count()
    assert s.meta.count() == want and s.packets.count() == packets.count()


def test_an_empty_trace_makes_an_empty_store(spark, sf_dir, tmp_path):
    s = store.create(adapters.dialog_packets(spark, sf_dir).limit(0), str(tmp_path / "n"))
    assert query.search(s, FlowQuery()).count() == 0 and query.search_packets(s, FlowQuery.parse(dst_port=80)).count() == 0
    assert query.fetch(s, query.search(s, FlowQuery())).count() == 0


def test_many_queries_at_once_equal_single_ones(spark, sf_dir, tmp_path):
    s = store.create(adapters.trade_packets(spark, sf_dir), str(tmp_path / "m"))
    one = s.meta.first()
    many = [("single", FlowQuery(src_ip=(one["src_ip"],) * 2, src_port=(one["src_port"],) * 2)), ("range", FlowQuery.parse(dst_port="80-443", src_port="1024-9000")), ("all", FlowQuery()), ("none", FlowQuery.parse(src_ip="203.0.113.254")), ("time", FlowQuery(t_from=one["start_ts"], dst_ip=(one["dst_ip"],) * 2))]
    got = {}
    for r in query.search_many(s, many).collect():
        got.setdefault(r["query_id"], []).append(r["flow_id"])
    for name, q in many:
        assert sorted(got.get(name, [])) == sorted(r["flow_id"] for r in query.search(s, q).collect())
