"""Published figures that follow from arithmetic."""

from __future__ import annotations

import math

import pytest
from flowstore import metrics
from flowstore.schema import StoreConfig
from flowstore.sources import pcap


def fpr(n, m, k):
    return (1 - math.exp(-k * n / m)) ** k


def test_filter_of_a_dump():
    assert fpr(32 * 1024, 1 << 20, 7) == pytest.approx(0.000011, rel=0.05)
    assert StoreConfig.paper_scale().bloom_bits == 1 << 20 and StoreConfig.paper_scale().wbuf_bytes == 512 * 1024


def test_index_space():
    one = metrics.index_space(1, 32_768, 1 << 20, 1e9)
    assert one["bloom"] == 4 * 128 * 1024 and one["arrays"] == 1 << 20 and one["metadata"] == 1 << 20
    disk = metrics.index_space(3000, 3000 * 32_768, 1 << 20, 3e12)
    assert disk["bloom"] == pytest.approx(1.5e9, rel=0.06) and 24 * (disk["arrays"] + disk["metadata"]) == pytest.approx(140e9, rel=0.1)
    assert disk["ratio"] == pytest.approx(0.0025, rel=0.1)


def test_search_steps():
    assert math.ceil(math.log2(32 * 1024 - 1 + 1)) == 15 and 4 * 15 == 60


def test_periods_and_table():
    assert metrics.seal_period(1e9, 200e6) == 5
    assert 15 < metrics.retention_hours(72e12, 10) < 17
    assert metrics.retention_hours(72e12, 10, 0.345) > 24
    assert 512e9 / 32e3 == 16e6 and 44 * (4 << 20) == 184_549_376 and 64 * (4 << 20) == 256 << 20


def test_capture_header_is_the_classic_format():
    assert pcap.header()[:4] == bytes.fromhex("d4c3b2a1") and len(pcap.header()) == 24
