"""Measures and generators that once made their rows up: each reads a given table, all of it, and equals its SQL on odd rows."""

from __future__ import annotations

import math
import shutil

import duckdb
import pytest
from flowstore import plans
from flowstore.plans import common
from flowstore.schema import TUPLE_FIELDS
from flowstore.sources import adapters
from test_registry import TABLES, rows_of

NAMES = ["c15_footprint", "c16_retention", "c20_seal_period", "m10b_fpr_table", "m25_synthetic", "op_recursive"]
ODD = {
    # none, empty, copies, a character across a cut at 4096, exactly a piece and two
    "documents": """SELECT * FROM t UNION ALL SELECT 900000 + i, x, 'en', 'web1', 0 FROM (SELECT unnest(range(0, 7)) AS i,
  unnest([NULL, '', 'a', 'a', repeat('a', 4095) || 'é' || repeat('b', 40000), repeat('c', 4096), repeat('c', 8192)]) AS x)""",
    # lengths that are missing, rows that repeat
    "lineitem": "SELECT * REPLACE (CASE WHEN l_linenumber = 2 THEN NULL ELSE l_quantity END AS l_quantity) FROM t UNION ALL SELECT * FROM t WHERE l_orderkey % 10 = 0",
    # keys that are missing, repeat, are negative, or lie in slices and blocks far apart
    "events": """SELECT * FROM t UNION ALL SELECT * FROM t WHERE event_id % 10 = 0 UNION ALL SELECT * REPLACE (NULL::BIGINT AS event_id) FROM t WHERE event_id < 5
  UNION ALL SELECT * REPLACE (event_id * CASE event_id % 3 WHEN 0 THEN -100000 WHEN 1 THEN 1::BIGINT << 41 ELSE 70000 END AS event_id) FROM t WHERE event_id BETWEEN 1 AND 50""",
}


def folder(sf_dir, to, change):
    """A copy of the tables, in which ``change`` (SQL over the table t) replaces some."""
    con = duckdb.connect()
    for t in TABLES:
        if t in change:
            con.execute(f"COPY (WITH t AS (SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')) {change[t]}) TO '{to}/{t}.parquet' (FORMAT parquet)")
        else:
            shutil.copy(f"{sf_dir}/{t}.parquet", to)
    return str(to)


@pytest.fixture(scope="module")
def folders(sf_dir, tmp_path_factory):
    none = {t: "SELECT * FROM t WHERE false" for t in ("documents", "lineitem", "events")}
    return {"given": sf_dir, "odd": folder(sf_dir, tmp_path_factory.mktemp("odd"), ODD), "empty": folder(sf_dir, tmp_path_factory.mktemp("empty"), none)}


@pytest.mark.parametrize("kind", ["given", "odd", "empty"])
@pytest.mark.parametrize("name", NAMES)
def test_reads_and_equals_sql(spark, folders, name, kind):
    frame = plans.queries()[name](spark, folders[kind])
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folders[kind]}/{t}.parquet')")
    cursor = con.execute(plans.oracle_sql()[name])
    columns = [d[0] for d in cursor.description]
    assert any(folders[kind] in f for f in frame.inputFiles())
    assert sorted(columns) == sorted(frame.columns)
    rows = frame.collect()
    assert rows_of(frame.columns, rows) == rows_of(columns, cursor.fetchall())
    assert (not rows) == (kind == "empty")


def test_entries_of_a_table(spark, folders):
    """Two empty contents have no entry, copies share one, and pieces of one letter are one."""
    found = {k: {r["piece_bytes"]: r for r in plans.queries()["c15_footprint"](spark, folders[k]).collect()} for k in ("given", "odd")}
    more = {size: found["odd"][size]["entries"] - r["entries"] for size, r in found["given"].items()}
    assert more == {0: 4, 4096: 1 + 1 + 1 + 1 + 1 + 1, 32768: 1 + 2 + 1 + 1}
    assert all(r["field_bytes"] == 44 * r["entries"] and r["reported_bytes"] == 64 * r["entries"] for r in found["odd"].values())


def test_retention_of_disks(spark, sf_dir, tmp_path):
    """Saving a part of the bytes keeps the rest longer in proportion; a disk whose packets share one instant has no rate."""
    given = {(r["shard"], r["saving_pct"]): r["milli_hours"] for r in plans.queries()["c16_retention"](spark, sf_dir).collect()}
    assert sorted(given) == [(d, s) for d in range(4) for s in (0, 14, 34, 59)]
    for (disk, saving), kept in given.items():
        assert kept == pytest.approx(given[disk, 0] / (1 - saving / 100), rel=1e-9)
    one = folder(sf_dir, tmp_path, {"lineitem": "SELECT * FROM t LIMIT 1"})
    assert [r["milli_hours"] for r in plans.queries()["c16_retention"](spark, one).collect()] == [None] * 4


def test_seal_period_of_dumps(spark, sf_dir):
    """Every byte of the trace is in a dump, and a dump takes its bytes over the disk's rate."""
    rows = plans.queries()["c20_seal_period"](spark, sf_dir).collect()
    total = adapters.trade_packets(spark, sf_dir).agg({"wire_len": "sum"}).first()[0]
    for rate in (50, 100, 200):
        assert sum(r["dump_bytes"] for r in rows if r["mb_per_second"] == rate) == total
    assert all(r["nanoseconds"] * r["mb_per_second"] == r["dump_bytes"] * 1000 for r in rows)


def test_expected_rate_of_filters(spark, sf_dir):
    """Every filter of the store has a row for each number of hashes, with the values in it."""
    meta = common.placed_meta(adapters.trade_packets(spark, sf_dir)).toPandas()
    want = {(*key, f): n for f in TUPLE_FIELDS for key, n in meta.groupby(["shard", "dump_id"])[f].nunique().items()}
    rows = plans.queries()["m10b_fpr_table"](spark, sf_dir).collect()
    assert {(r["shard"], r["dump_id"], r["field"], r["k"]): r["n"] for r in rows} == {(*key, k): n for key, n in want.items() for k in (1, 3, 5, 7, 9)}
    assert all(r["fpr_e9"] == pytest.approx((1 - math.exp(-r["k"] * r["n"] / 4096)) ** r["k"] * 1e9, abs=1) and r["m"] == 4096 for r in rows)


def test_a_packet_for_every_event(spark, folders):
    """Packets are numbered without a gap in the order of events, so that the line is never idle."""
    for kind in ("given", "odd"):
        rows = sorted(plans.queries()["m25_synthetic"](spark, folders[kind]).collect(), key=lambda r: r["pkt_no"])
        keys = [r[0] for r in spark.read.parquet(f"{folders[kind]}/events.parquet").select("event_id").collect()]
        assert [r["event_id"] for r in rows] == sorted(keys, key=lambda k: (k is None, k or 0))
        assert [(r["pkt_no"], r["at_ns"], r["flow_id"]) for r in rows] == [(i, i * 536 * 8 // 40, i % 1000) for i in range(len(keys))]


def test_dumps_double_until_they_hold_a_disk(spark, sf_dir):
    disks = common.sharded(spark, sf_dir).groupBy("shard").agg({"wire_len": "sum"}).collect()
    want = {(d, 1 << i, 262144 << i, n) for d, n in disks for i in range(max(0, math.ceil(math.log2(n / 262144))) + 1)}
    rows = plans.queries()["op_recursive"](spark, sf_dir).collect()
    assert {(r["shard"], r["dumps"], r["bytes"], r["stored"]) for r in rows} == want and len(rows) == len(want) > len(disks)
