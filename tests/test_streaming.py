from __future__ import annotations

from flowstore import experiments, streaming
from flowstore.sources import adapters, pcap
from pyspark.sql import functions as F


def test_stream_equals_batch(spark, sf_dir):
    got = experiments.w11_stream_batch_equal(spark, sf_dir).first()
    assert got["both"] > 100 and got["stream_only"] == got["batch_only"] == 0


def test_two_step_index_over_batches(spark, sf_dir, tmp_path):
    packets = adapters.event_packets(spark, sf_dir)
    flows = packets.groupBy(*streaming.CONNECTION).agg(
        F.lit(1).alias("flow_seq"), F.unix_micros(F.min("ts").cast("timestamp")).alias("start_us"), F.unix_micros(F.max("ts").cast("timestamp")).alias("end_us"), F.count("*").alias("n_packets"), F.sum("wire_len").cast("long").alias("n_bytes")
    )
    writer = streaming.IndexWriter(str(tmp_path / "index"), 2, 4096)
    halves = [flows.filter("src_port % 2 = 0"), flows.filter("src_port % 2 = 1")]
    for k, half in enumerate([halves[0], halves[1], halves[1]]):
        writer.append(half, min(k, 1))  # the second batch runs again
    meta = writer.meta(spark)
    assert meta.count() == flows.count()
    for shard in (0, 1):
        at = 0
        for r in meta.filter(f"shard = {shard}").orderBy("offset").collect():
            assert r["offset"] == at
            at += r["n_bytes"]
    sealed = writer.seal(spark)
    closed = meta.groupBy("shard").agg(F.max("dump_id").alias("d")).join(meta, "shard").filter("dump_id < d").count()
    assert sealed.count() == 4 * closed > 0


def test_capture_files_round_trip(spark, sf_dir, tmp_path):
    spark.dataSource.register(pcap.PcapSource)
    folder = str(tmp_path / "cap")
    sent = adapters.dialog_packets(spark, sf_dir).select("ts", "src_ip", "src_port", "dst_ip", "dst_port", "flags", "seq", "payload_len", "wire_len", "payload")
    sent.coalesce(2).write.format("pcap").mode("append").save(folder)
    back = spark.read.format("pcap").load(folder)
    key = lambda df: sorted((r["ts"], r["src_ip"], r["src_port"], r["dst_ip"], r["dst_port"], r["flags"], r["seq"], bytes(r["payload"]), r["wire_len"]) for r in df.collect())
    assert key(back) == key(sent)
    run = spark.readStream.format("pcap").option("path", folder).load().writeStream.format("memory").queryName("cap").option("checkpointLocation", str(tmp_path / "ck")).start()
    run.processAllAvailable()
    run.stop()
    assert spark.table("cap").count() == sent.count()


def test_session_windows_close_by_watermark(spark, sf_dir, tmp_path):
    packets = adapters.event_packets(spark, sf_dir)
    packets.write.parquet(str(tmp_path / "in"))
    run = streaming.sessions(streaming.source(spark, packets.schema, str(tmp_path / "in"), 100)).writeStream.format("memory").queryName("sess").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    run.awaitTermination()
    closed = spark.table("sess")
    assert 0 < closed.agg(F.sum("n_packets")).first()[0] <= packets.count()


def test_hashes_of_a_stream_equal_those_of_the_batch(spark, sf_dir, tmp_path):
    from flowstore import dedup, flows

    packets = adapters.web_packets(spark, sf_dir, 700).filter("flow_id < 25").persist()
    packets.repartitionByRange(3, "pkt_no").write.parquet(str(tmp_path / "in"))
    end = packets.limit(1).withColumn("ts", F.to_timestamp_ntz(F.lit("2031-01-01 00:00:00"))).withColumn("flow_id", F.lit(-1).cast("long"))
    end.write.mode("append").parquet(str(tmp_path / "in"))
    stream = streaming.source(spark, packets.schema, str(tmp_path / "in"), 100)
    run = streaming.hash_content(stream, 4096, 3_600_000_000).writeStream.format("memory").queryName("hashes").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    run.awaitTermination()
    got = {(r["flow_id"], "up" if r["dir"] == "U" else "down", r["chunk_no"], r["hash"], r["length"]) for r in spark.table("hashes").filter("flow_id >= 0").collect()}
    want = dedup.content_hash(flows.flow_buffers(packets), chunk_bytes=4096)
    assert got == {tuple(r[c] for c in ("flow_id", "part", "chunk_no", "hash", "length")) for r in want.collect()}


def test_buffer_sweep(spark, sf_dir, tmp_path):
    for mode in ("direct", "buffered"):
        rows = experiments.buffer_sweep(spark, sf_dir, str(tmp_path), mode, (64 << 10,))
        assert rows[0]["packets"] == 6000 and rows[0]["gbps"] > 0
