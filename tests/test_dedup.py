from __future__ import annotations

import random
from collections import OrderedDict

import pytest
from flowstore import baselines, dedup, layout, metrics
from flowstore.plans import content


def simulate(keys, policy, capacity):
    table, out = OrderedDict(), []
    for k in keys:
        out.append(k in table)
        if k in table:
            if policy == "lru":
                table.move_to_end(k)
        else:
            table[k] = 1
            if len(table) > capacity:
                table.popitem(last=False)
    return out


@pytest.fixture(scope="module")
def sequence(spark):
    rng = random.Random(4)
    keys = [f"{rng.randint(0, 40):040x}" if rng.random() < 0.6 else f"{rng.randint(100, 400):040x}" for _ in range(600)]
    return keys, spark.createDataFrame([(i, k, 10 + len(k)) for i, k in enumerate(keys)], "seq long, hash string, length long").persist()


@pytest.mark.parametrize("capacity", [1, 8, 50, 1000])
def test_policies_equal_a_queue(sequence, capacity):
    keys, rows = sequence
    hits = lambda df: [r["is_dup"] for r in df.orderBy("seq").collect()]
    assert hits(dedup.run(rows, "fifo", capacity)) == simulate(keys, "fifo", capacity)
    assert hits(dedup.run(rows, "lru", capacity)) == hits(dedup.lru(rows, capacity)) == simulate(keys, "lru", capacity)


def test_fixed_point_equals_the_queue(sequence):
    keys, rows = sequence
    got, rounds = dedup.fifo_fixpoint(rows, 30)
    assert [r["is_dup"] for r in got.orderBy("seq").collect()] == simulate(keys, "fifo", 30) and rounds <= 100


def test_rates_grow_and_saturate(sequence):
    _, rows = sequence
    saved = [metrics.dedup_rate(dedup.lru(rows, c)).first()["saved"] for c in (1, 10, 100, 1000)]
    whole = metrics.dedup_rate(dedup.unbounded(rows)).first()["saved"]
    assert saved == sorted(saved) and saved[-1] == whole == metrics.dedup_rate(dedup.run(rows, "fifo", 10_000)).first()["saved"]
    assert metrics.dedup_rate(dedup.run(rows, "fifo", 64, n_tables=4)).first()["saved"] <= whole


def test_restore_and_orphans(spark, sf_dir):
    rows, decided = content.decided_chunks(spark, sf_dir)
    rows, decided = rows.persist(), decided.persist()
    maps = layout.flow_map(dedup.rewrite_map(rows, decided))
    kept = rows.join(decided.filter("NOT is_dup").select("seq"), "seq", "left_semi")
    assert kept.count() < rows.count() and layout.check_map(maps, kept).count() == 0
    want = {r["flow_id"]: bytes(r["content"]) for r in content.bodies(spark, sf_dir).collect() if len(r["content"])}
    assert {r["flow_id"]: bytes(r["content"]) for r in layout.flow_pieces(maps, kept).collect()} == want
    assert layout.check_map(maps, kept.filter("dump_id > 0")).count() > 0


def test_content_defined_chunks_save_at_least_whole_bodies(spark, sf_dir):
    bodies = content.bodies(spark, sf_dir).select("content")
    fine, whole = baselines.content_chunks(bodies, 64).first(), baselines.fixed_chunk_dedup(bodies, 1 << 20).first()
    assert fine["bytes"] == whole["bytes"] and fine["saved"] >= whole["saved"]


def test_store_round_trip(spark, sf_dir, tmp_path):
    rows = content.chunks(spark, sf_dir)
    layout.write_store(rows, str(tmp_path / "store"))
    back = spark.read.parquet(str(tmp_path / "store"))
    assert back.count() == rows.count()
    assert {r["flow_id"]: bytes(r["content"]) for r in layout.flow_pieces(layout.flow_map(back), back).collect()} == {r["flow_id"]: bytes(r["content"]) for r in content.bodies(spark, sf_dir).collect() if len(r["content"])}
