from __future__ import annotations

import datetime as dt
import hashlib
import random

import pytest
from flowstore import balance, capacity, flows, http, layout
from flowstore.schema import ACK, FIN, SYN, StoreConfig
from flowstore.sources import adapters, generator
from pyspark.sql import functions as F

SCHEMA = "trace string, flow_id long, ts timestamp_ntz, dir string, src_ip long, src_port int, dst_ip long, dst_port int, flags int, seq long, payload_len int, wire_len int, payload binary, pkt_no long"
T0 = dt.datetime(2024, 1, 1)


def packet(no, at_us=0, flow=1, dir="U", seq=0, payload=b"", flags=ACK, src=(1, 10), dst=(2, 20)):
    return ("t", flow, T0 + dt.timedelta(microseconds=at_us), dir, *src, *dst, flags, seq, len(payload), len(payload) + 54, payload, no)


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def tracker(packets, idle, end_on_fin=True):
    """Flow numbers by a walk over the packets of each connection."""
    state, out = {}, {}
    for p in sorted(packets, key=lambda p: (p[2], p[1], p[13])):
        key = p[4:8]
        last = state.get(key)
        if last is None:
            seq = 1
        else:
            at, flags, seq = last
            gap = (p[2] - at) // dt.timedelta(microseconds=1)
            seq += gap > idle or (end_on_fin and bool(flags & 5) and bool(p[8] & SYN))
        state[key] = (p[2], p[8], seq)
        out[p[1], p[13]] = seq
    return out


def test_assignment_equals_a_walk(spark):
    rng, rows = random.Random(1), []
    for k in range(400):
        c = rng.randint(0, 5)
        rows.append(packet(k, rng.randint(0, 5_000_000), c, rng.choice("UD"), flags=rng.choice((ACK, ACK, SYN, FIN | ACK, SYN | FIN)), src=(10, c)))
    for fin in (True, False):
        got = {(r["flow_id"], r["pkt_no"]): r["flow_seq"] for r in flows.assign_flows(frame(spark, rows), 100_000, fin).collect()}
        assert got == tracker(rows, 100_000, fin)


def test_symmetric_shard_never_splits_and_portable_key(spark, sf_dir):
    rows = balance.symmetric_shard(adapters.trade_packets(spark, sf_dir), 16)
    assert rows.groupBy("flow_id").agg(F.count_distinct("shard").alias("n")).filter("n > 1").count() == 0
    swapped = spark.createDataFrame([(5, 80, 9, 70), (9, 70, 5, 80), (5, 70, 9, 80)], "src_ip long, src_port int, dst_ip long, dst_port int").select(balance.connection_key().alias("k")).collect()
    assert swapped[0]["k"] == swapped[1]["k"] == "5:80:9:70" != swapped[2]["k"]


CONTENT = "héllo wörld, ".encode() * 40


def segments(rng, mss):
    cut = [(s, CONTENT[s : s + mss]) for s in range(0, len(CONTENT), mss)]
    cut += [(s, p[: rng.randint(1, len(p))]) for s, p in cut if rng.random() < 0.4]  # repeats, some shorter
    cut += [(s + 3, CONTENT[s + 3 : s + mss + 7]) for s, _ in cut if rng.random() < 0.3]  # overlapping
    rng.shuffle(cut)
    return cut


def test_reassembly_of_any_order(spark):
    rng, rows = random.Random(2), []
    for flow in range(12):
        for k, (s, p) in enumerate(segments(rng, rng.choice((7, 50, 1000)))):
            rows.append(packet(k, k, flow, "D", s, p))
    got = flows.reassemble(frame(spark, rows)).collect()
    assert len(got) == 12 and all(bytes(r["content"]) == CONTENT and r["complete"] for r in got)
    assert all(bytes(r["content"]) == CONTENT[:9] for r in flows.reassemble(frame(spark, rows), limit=9).collect())


def test_gaps_and_overlap_policy(spark):
    rows = [packet(0, 0, 1, "D", 0, b"abcd"), packet(1, 1, 1, "D", 8, b"ijkl"), packet(2, 2, 1, "D", 2, b"XXXX")]
    skip, stop = (flows.reassemble(frame(spark, rows), on_gap=g).first() for g in ("skip", "stop"))
    assert bytes(skip["content"]) == b"abcdXXijkl" and bytes(stop["content"]) == b"abcdXX" and not skip["complete"]
    same = [packet(0, 0, 1, "D", 0, b"old"), packet(1, 1, 1, "D", 0, b"new")]
    assert bytes(flows.reassemble(frame(spark, same)).first()["content"]) == b"old"
    assert bytes(flows.reassemble(frame(spark, same), overlap="last").first()["content"]) == b"new"


def test_documents_come_back_byte_for_byte(spark, sf_dir):
    want = {r["doc_id"]: hashlib.sha1((r["text"] or "").encode()).hexdigest() for r in adapters.table(spark, sf_dir, "documents").collect()}
    for mss in (300, 1460):
        rows = http.split_response(flows.reassemble(adapters.web_packets(spark, sf_dir, mss)).filter("dir = 'D'").withColumnRenamed("content", "down"))
        got = {r["flow_id"]: hashlib.sha1(bytes(r["down_body"])).hexdigest() for r in rows.collect()}
        assert got == want


def test_anomalies(spark):
    rows = [packet(0, 0, 1, "D", 0, b"a"), packet(1, 5, 1, "D", 200, b"b"), packet(2, 9, 1, "D", 100, b"c"), packet(3, 10, 1, "D", 0, b"a"), packet(4, 12, 1, "U", 0, b"d")]
    got = {r["pkt_no"]: (r["retransmission"], r["out_of_order"], r["delay_us"]) for r in flows.packet_anomalies(frame(spark, rows)).collect()}
    assert got == {0: (False, False, None), 1: (False, False, 5), 2: (False, True, 4), 3: (True, False, 1), 4: (False, False, 2)}


@pytest.mark.parametrize("size", [0, 1, 8191, 8192, 8193, 3 * 8192])
def test_chunks_concatenate(spark, size):
    body = bytes(range(256)) * (size // 256 + 1)
    rows = spark.createDataFrame([(1, bytearray(body[:size]))], "flow_id long, content binary")
    got = layout.cut_chunks(rows, 8192).orderBy("chunk_no").collect()
    assert b"".join(bytes(r["payload"]) for r in got) == body[:size] and len(got) == -(-size // 8192)


def test_placement_is_contiguous(spark, sf_dir):
    from flowstore.plans.common import placed_meta

    config = StoreConfig(dump_bytes=64 << 10)
    by: dict = {}
    for r in placed_meta(adapters.trade_packets(spark, sf_dir), config).collect():
        by.setdefault(r["shard"], []).append(r)
    for own in by.values():
        at = 0
        for r in sorted(own, key=lambda r: (r["end_ts"], r["flow_id"])):
            assert r["offset"] == at and r["dump_id"] == at // config.dump_bytes and r["wbuf_id"] == at // config.wbuf_bytes
            at += r["n_bytes"]


def test_backlog_equals_a_step_by_step_queue(spark, sf_dir):
    import numpy as np

    packets = balance.symmetric_shard(adapters.trade_packets(spark, sf_dir), 2)
    worked = capacity.work(packets, 40_000, 1_000_000, "burst", 80_000)
    got = {(r["speedup"], r["shard"]): r["max_backlog_ns"] for r in capacity.backlog(worked, [1000, 100_000]).collect()}
    rows: dict = {}
    for r in worked.collect():
        rows.setdefault(r["shard"], []).append(((r["ts"] - T0) // dt.timedelta(microseconds=1), r["flow_id"], r["pkt_no"], r["work_ns"]))
    for (speed, shard), most in got.items():
        own = sorted(rows[shard])
        at = np.array([(x[0] - own[0][0]) * 1000 // speed for x in own], dtype=object)
        assert capacity.queue_reference(at, [x[3] for x in own]).max() == most
    whole = capacity.finite_queue(worked, 1000, 10**18).collect()
    assert all(r["dropped"] == 0 for r in whole)
    drops = [sum(r["dropped"] for r in capacity.finite_queue(worked, 100_000, b).collect()) for b in (10**8, 10**10, 10**12)]
    assert drops == sorted(drops, reverse=True) and drops[0] > 0


def test_generators(spark, sf_dir):
    rows = generator.synthetic(spark, 64, 40, 1000).orderBy("pkt_no").collect()
    assert rows[10]["at_ns"] == 10 * 88 * 8 // 40 and {r["wire_len"] for r in rows} == {64}
    packets = adapters.trade_packets(spark, sf_dir)
    again = generator.replay(packets, 10, 4)
    assert again.groupBy("flow_id").agg(F.count_distinct("port").alias("n")).filter("n > 1").count() == 0
    filled = generator.fill(packets, 3, generator.needles(spark, T0, 2))
    assert filled.count() == 3 * packets.count() + 8 and filled.filter(f"src_ip >= {generator.NEEDLE_NET}").select("flow_id").distinct().count() == 2


def test_empty_trace(spark):
    none = frame(spark, [])
    assert flows.assign_flows(none, 1).count() == flows.flow_metadata(none).count() == flows.reassemble(none).count() == flows.packet_anomalies(none).count() == 0
