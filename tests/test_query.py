from __future__ import annotations

import itertools
import random

import pytest
from flowstore import baselines, bloom, index, pktfilter, query
from flowstore.plans.common import build_store
from flowstore.query import FlowQuery, value_range
from flowstore.schema import CONFIG, TUPLE_FIELDS
from flowstore.sources import adapters, generator


@pytest.fixture(scope="module")
def store(spark, sf_dir):
    s = build_store(adapters.trade_packets(spark, sf_dir))
    for name in ("meta", "catalog", "bloom", "entries"):
        setattr(s, name, getattr(s, name).persist())
    yield s


def test_ranges():
    assert value_range("10.1.2.3/24", True) == (167838208, 167838463) and value_range("0.0.0.0/0", True) == (0, 2**32 - 1)
    assert value_range("1.2.3.4/32", True) == value_range("1.2.3.4", True) and value_range("80-90", False) == (80, 90)
    assert value_range("*", True) is None and value_range(None, False) is None and value_range("0-65535", False) == (0, 65535)
    assert value_range("1.0.0.0-1.0.0.9", True) == (16777216, 16777225)


def test_search_equals_full_scan_for_all_field_subsets(store):
    rng = random.Random(3)
    rows = store.meta.collect()
    one = rng.choice(rows)
    options = {
        "src_ip": [(one["src_ip"],) * 2, (one["src_ip"] - 9, one["src_ip"] + 70_000)], "dst_ip": [(one["dst_ip"],) * 2, (one["dst_ip"] - 1, one["dst_ip"] + 255)],
        "src_port": [(one["src_port"],) * 2, (one["src_port"], one["src_port"] + 3000)], "dst_port": [(one["dst_port"],) * 2, (22, 443)],
    }
    subsets = [c for n in range(5) for c in itertools.combinations(TUPLE_FIELDS, n)]
    for k, fields in enumerate(subsets):
        q = FlowQuery(**{f: options[f][(k + i) % 2] for i, f in enumerate(fields)})
        if k % 3 == 0:
            q = FlowQuery(one["start_ts"], one["end_ts"], q.src_ip, q.dst_ip, q.src_port, q.dst_port)
        mode = ("group", "semi", "intersect")[k % 3]
        got = {r["flow_id"] for r in query.search(store, q, lookup_mode=mode, metadata=("lazy", "eager")[k % 2]).collect()}
        want = {r["flow_id"] for r in rows if all(a <= r[f] <= b for f, (a, b) in q.fields().items()) and (q.t_from is None or (r["start_ts"] <= q.t_to and r["end_ts"] >= q.t_from))}
        assert got == want, q


@pytest.mark.parametrize("q", [FlowQuery.parse(src_ip="203.0.113.254"), FlowQuery(src_port=(9, 8)), FlowQuery.parse(t_from="2050-01-01"), FlowQuery.parse(dst_port=0), FlowQuery.parse(dst_port=65535)])
def test_absent(store, q):
    assert query.search(store, q).count() == 0


def test_filters_have_no_false_negative_and_few_false_positives(store):
    rows = store.meta.select("shard", "dump_id", "src_port").collect()
    rng, false, asked = random.Random(5), 0, 0
    for value in rng.sample(sorted({r["src_port"] for r in rows}), 6):
        hits = {(r["shard"], r["dump_id"]) for r in bloom.probe(store.bloom, "src_port", value, CONFIG.bloom_bits, CONFIG.bloom_k).collect()}
        truth = {(r["shard"], r["dump_id"]) for r in rows if r["src_port"] == value}
        assert truth <= hits
        false += len(hits - truth)
        asked += store.catalog.count() - len(truth)
    assert false <= max(2, 0.05 * asked)


def test_blocked_layout_and_roll_up(store):
    m = 1 << 17
    built = bloom.build(store.meta, m, 5, ("src_ip",), "blocked")
    value = store.meta.first()["src_ip"]
    truth = {(r["shard"], r["dump_id"]) for r in store.meta.filter(f"src_ip = {value}").collect()}
    assert truth <= {(r["shard"], r["dump_id"]) for r in bloom.probe(built, "src_ip", value, m, 5, "blocked").collect()}
    up = bloom.roll_up(store.bloom, 4).withColumnRenamed("parent_id", "dump_id")
    assert {(s, d // 4) for s, d in truth} <= {(r["shard"], r["dump_id"]) for r in bloom.probe(up, "src_ip", value, CONFIG.bloom_bits, CONFIG.bloom_k).collect()}


def test_intervals_cover_all_packets(store):
    rows = store.meta.join(store.catalog, ["shard", "dump_id"])
    assert rows.filter("start_ts < first_ts OR end_ts > last_ts").count() == 0


def test_packet_index_gives_the_same_flows(store):
    from flowstore import balance

    one = store.meta.first()
    q = FlowQuery(src_ip=(one["src_ip"],) * 2, dst_port=(22, 8080))
    log, filters = baselines.packet_dump(balance.symmetric_shard(store.packets, CONFIG.n_disks), CONFIG)
    a = {r["flow_id"] for r in baselines.packet_index_search(log, filters, q, CONFIG).collect()}
    assert a == {r["flow_id"] for r in query.search(store, q).collect()} == {r["flow_id"] for r in baselines.full_scan(store.meta, q).collect()}


def test_open_and_sealed_answers_agree(store):
    from dataclasses import replace

    cut = store.entries.agg({"dump_id": "max"}).first()[0]
    split = replace(store, entries=store.entries.filter(f"dump_id < {cut}"), open_entries=store.entries.filter(f"dump_id >= {cut}"))
    q = FlowQuery.parse(dst_port="80-443")
    ids = lambda s, **k: {r["flow_id"] for r in query.search(s, q, **k).collect()}
    assert ids(split) == ids(store) and ids(split, include_open=False) < ids(store)


def wire(p):
    return (p["src_ip"], p["src_port"], p["dst_ip"], p["dst_port"]) if p["dir"] == "U" else (p["dst_ip"], p["dst_port"], p["src_ip"], p["src_port"])


@pytest.mark.parametrize(
    ("text", "meaning"),
    [
        ("", lambda p: True),
        ("tcp", lambda p: True),
        ("src port 80 or dst port 22", lambda p: wire(p)[1] == 80 or wire(p)[3] == 22),
        ("host 192.168.1.3 and not greater 600", lambda p: 3232235779 in wire(p) and p["wire_len"] < 600),
        ("tcp[tcpflags] & (tcp-syn|tcp-fin) != 0 && (less 300 || portrange 50-60)", lambda p: p["flags"] & 3 and (p["wire_len"] <= 300 or any(50 <= x <= 60 for x in wire(p)[1::2]))),
        ("! dst net 192.168.0.0/23", lambda p: not 3232235520 <= wire(p)[2] <= 3232236031),
        ("port 53 or port 80 and less 200", lambda p: 53 in wire(p)[1::2] or (80 in wire(p)[1::2] and p["wire_len"] <= 200)),
    ],
)
def test_packet_predicates(store, text, meaning):
    rows = store.packets.collect()
    got = {(r["flow_id"], r["pkt_no"]) for r in store.packets.filter(pktfilter.compile(text)).collect()}
    assert got == {(p["flow_id"], p["pkt_no"]) for p in rows if meaning(p)}


@pytest.mark.parametrize("text", ["port", "host x and", "(port 80", "less many", "port 80 port 81", "tcp[tcpflags] & odd != 0", "frobnicate 3", "net 1.2.3.4/40"])
def test_unreadable_predicates(spark, text):
    with pytest.raises(ValueError):
        pktfilter.compile(text)


def test_candidates_on_the_driver(store):
    q = FlowQuery.parse(dst_port="80-443", src_port="1024-9000")
    ids = lambda **k: {r["flow_id"] for r in query.search(store, q, **k).collect()}
    assert ids(round_trip=True) == ids() and query.search(store, FlowQuery.parse(src_port=1), round_trip=True).count() == 0


def test_needles(spark, sf_dir):
    import datetime as dt

    s = build_store(generator.fill(adapters.trade_packets(spark, sf_dir), 2, generator.needles(spark, dt.datetime(1997, 1, 1))))
    assert query.search(s, FlowQuery(src_ip=(generator.NEEDLE_NET + 1,) * 2)).first()["n_bytes"] == 2700
    assert query.search(s, FlowQuery(src_ip=(generator.NEEDLE_NET, generator.NEEDLE_NET + 99))).count() == 1


def test_views(store, spark):
    store.register("t_")
    assert spark.sql("SELECT count(*) FROM t_flow_meta").first()[0] == store.meta.count() > 0


def plan(frame):
    return frame._jdf.queryExecution().explainString(frame.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_lookup_takes_one_shuffle_and_reads_no_payload(spark, tmp_path, store):
    store.entries.write.partitionBy("shard").parquet(str(tmp_path / "index"))
    entries = spark.read.parquet(str(tmp_path / "index"))
    dumps = spark.createDataFrame([(0, 1), (1, 2)], "shard int, dump_id long")
    found = query.lookup(entries, query.small_candidates(dumps), FlowQuery.parse(dst_port="80-443", src_port="1024-9000"))
    text = plan(found)
    assert "CartesianProduct" not in text and "PushedFilters" in text and "payload" not in text
    assert sum(line.startswith("(") and ") Exchange" in line for line in text.splitlines()) <= 1


def test_index_of_packed_arrays(store):
    packed = index.packed_arrays(store.entries)
    got = {r["ptr"] for r in index.search_packed(packed, "dst_port", 80, 443).collect()}
    assert got == {r["flow_id"] for r in store.meta.filter("dst_port BETWEEN 80 AND 443").collect()}
