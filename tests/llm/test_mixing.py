from __future__ import annotations

import re
from fractions import Fraction

from flowstore.llm import mixing
from hypothesis import given, settings
from hypothesis import strategies as st


def reference_targets(sizes: dict, weights: dict, share=Fraction(3, 2), epochs=2):
    """Step by step: share what is left by weight, clamp, repeat."""
    budget, full = share * sum(sizes.values()), set()
    while True:
        left = budget - sum(epochs * sizes[s] for s in full)
        free = sum(weights[s] for s in sizes if s not in full)
        over = {s for s in sizes if s not in full and free and weights[s] * left / free >= epochs * sizes[s]}
        if not over:
            return {s: Fraction(epochs * sizes[s]) if s in full else Fraction(weights[s]) * left / free for s in sizes}
        full |= over


def words(text):
    return len(re.findall(r"[^\x20\x09-\x0D]+", text or ""))


def test_targets_and_taken(make):
    rows = [(i, " ".join(["w"] * (1 + i * 7 % 50)), ["a", "b", "c", "d", None][i % 5] if i > 40 else "big") for i in range(200)]
    got = mixing.plan_mix(make(rows), keep=["doc_id", "source"]).collect()
    sizes = {}
    for _, text, source in rows:
        sizes[source] = sizes.get(source, 0) + words(text)
    order = sorted((s for s in sizes if s is not None)) + [None]
    weights = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    want = reference_targets(sizes, weights)
    taken = {}
    for r in got:
        assert abs(r["target"] - float(want[r["source"]])) < 1e-6
        assert 0 <= r["taken"] <= 2 * r["size"] and r["source_size"] == sizes[r["source"]]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    for s, t in taken.items():
        assert abs(t - float(want[s])) <= 1
    again = mixing.plan_mix(make(rows), keep=["doc_id", "source"]).collect()
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, again), key=str)


def test_mix_repeats_and_cuts(make):
    rows = [(i, " ".join(f"t{j}" for j in range(20)), "a" if i < 5 else "b") for i in range(40)]
    out = mixing.mix(make(rows)).collect()
    by_source = {}
    for r in out:
        assert words(r["text"]) == r["taken"] and r["epoch"] in (1, 2)
        by_source[r["source"]] = by_source.get(r["source"], 0) + r["taken"]
    targets = {r["source"]: r["target"] for r in out}
    assert all(abs(by_source[s] - targets[s]) <= 1 for s in by_source)


def test_many_sources_take_the_salted_join(make, monkeypatch):
    from flowstore.llm import _common

    rows = [(i, "a b c d " * (1 + i % 5), f"s{i % 9}" if i % 3 else None) for i in range(90)]
    want = sorted(map(tuple, mixing.plan_mix(make(rows)).collect()))
    monkeypatch.setattr(_common, "BROADCAST_ROWS", 0)
    assert sorted(map(tuple, mixing.plan_mix(make(rows)).collect())) == want


def test_odd_rows_and_empty(odd):
    got = {(r["doc_id"], r["size"]) for r in mixing.plan_mix(odd).collect()}
    assert (1, 0) in got and (2, 0) in got and (3, 0) in got and (4, 6) in got
    assert mixing.plan_mix(odd).count() == odd.count()
    assert mixing.plan_mix(odd.limit(0)).count() == 0
    assert mixing.mix(odd).select("kept").distinct().collect()[0][0] == "clash"
    from pyspark.sql import functions as F

    clash = odd.withColumn("size", F.lit("mine")).withColumn("Epoch", F.lit(7)).withColumn("words", F.lit(1))
    out = mixing.mix(clash)
    assert {"size_in", "Epoch_in", "size", "epoch", "words"} <= set(out.columns) and out.filter("size_in <> 'mine'").count() == 0


@settings(max_examples=30, deadline=None)
@given(st.lists(st.integers(0, 500), min_size=1, max_size=12))
def test_reference_is_feasible(sizes):
    sizes = dict(enumerate(sizes))
    out = reference_targets(sizes, {k: (3, 1, 2)[k % 3] for k in sizes})
    assert all(out[k] <= 2 * sizes[k] for k in sizes) and sum(out.values()) == Fraction(3, 2) * sum(sizes.values())
