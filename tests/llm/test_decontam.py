from __future__ import annotations

import random
import re

import numpy as np
from flowstore.llm import decontam


def words(text):
    lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lowered)


def reference(rows, items):
    windows = {}
    for i, text in items:
        w = words(text)
        size = min(10, len(w))
        for s in range(len(w) - size + 1):
            if size:
                windows.setdefault(tuple(w[s : s + size]), set()).add(i)
    out = {}
    for doc, text, _ in rows:
        w, hit, found = words(text), set(), set()
        for size in {len(x) for x in windows}:
            for s in range(len(w) - size + 1):
                if (own := windows.get(tuple(w[s : s + size]))) is not None:
                    hit.update(range(s, s + size))
                    found |= own
        out[doc] = (len(w), len(hit), sorted(x for x in found if x is not None))
    return out


def case(seed):
    rng = random.Random(seed)
    vocabulary = [f"v{i}" for i in range(rng.choice((3, 40)))]
    items = [(str(k), " ".join(rng.choice(vocabulary) for _ in range(rng.choice((0, 2, 10, 11, 30))))) for k in range(12)]
    items += [("dup", items[3][1]), (None, items[4][1]), ("null", None), ("punct", "A-b, (C)_d! é漢 9")]
    rows = []
    for d in range(50):
        parts = []
        for _ in range(rng.randint(0, 4)):
            src = (rng.choice(items)[1] or "").split()
            a = rng.randint(0, max(0, len(src) - 3))
            parts += rng.choice((src, src[a:], [rng.choice([*vocabulary, "other", "X!"]) for _ in range(rng.randint(0, 25))]))
        rows.append((d, rng.choice((" ", ", ", "\n")).join(parts), "s"))
    return rows, items


def test_equals_brute_force(spark, make):
    for seed in range(4):
        rows, items = case(seed)
        benchmark = spark.createDataFrame(items, "item_id string, text string")
        for block in (decontam.BLOCK_WORDS, 40):
            got = {r["doc_id"]: (r["n_words"], r["n_hit"], r["items"]) for r in decontam.scan(make(rows), benchmark, block).collect()}
            assert got == reference(rows, items)


def test_a_task_holds_one_block(spark, make):
    rows, items = case(2)
    benchmark = spark.createDataFrame(items, "item_id string, text string")
    blocks = list(decontam.query_blocks(benchmark, 60))
    assert [last for _, last in blocks] == [False] * (len(blocks) - 1) + [True] and len(blocks) > 2
    assert max(len(b.windows) for b, _ in blocks) < sum(len(b.windows) for b, _ in blocks)
    whole, parted = (sorted(map(tuple, decontam.cleaned(make(rows), benchmark, n).collect())) for n in (decontam.BLOCK_WORDS, 60))
    assert whole == parted and len(whole)


def test_cleaned_texts_have_no_windows_of_long_items(spark, make):
    rows, items = case(1)
    items = [(i, t) for i, t in items if t and len(words(t)) >= 10]
    benchmark = spark.createDataFrame(items, "item_id string, text string")
    before = reference(rows, items)
    out = {r["doc_id"]: r for r in decontam.cleaned(make(rows), benchmark).collect()}
    for i, text, _ in rows:
        if before[i][1] == 0:
            assert out[i]["text"] == text
        elif i in out:
            assert len(words(out[i]["text"])) == before[i][0] - before[i][1] and out[i]["n_chars"] == len(out[i]["text"])
        else:
            assert before[i][0] == before[i][1]


def test_fm_index_counts_and_locates():
    rng = np.random.default_rng(3)
    for n, sigma in ((40, 2), (500, 5), (3000, 40)):
        text = rng.integers(0, sigma, n)
        text[-1] = 0
        index = decontam.FmIndex(text, sigma)
        for _ in range(60):
            size = int(rng.integers(1, 6))
            pattern = rng.integers(1, sigma, size)
            window = np.concatenate((np.zeros(10 - size, np.int64), pattern))[None, :]
            lo, hi = index.search(window, np.array([size]))
            want = [p for p in range(n - size + 1) if (text[p : p + size] == pattern).all()]
            assert max(0, hi[0] - lo[0]) == len(want)
            if want:
                assert sorted(index.locate(np.arange(lo[0], hi[0])).tolist()) == want


def test_wavelet_matrix():
    rng = np.random.default_rng(7)
    values = rng.integers(0, 11, 777)
    w = decontam.WaveletMatrix(values, 11)
    assert np.array_equal(w.access(np.arange(777)), values)
    for c in range(11):
        assert np.array_equal(w.rank(np.full(778, c), np.arange(778)), np.concatenate(([0], np.cumsum(values == c))))


def test_odd_rows(spark, odd):
    benchmark = spark.createDataFrame([("1", "one two three four five six"), ("2", None)], "item_id string, text string")
    got = decontam.scan(odd, benchmark).collect()
    assert len(got) == odd.count() and {r["n_hit"] for r in got if r["doc_id"] == 4} == {6}
    assert [(s["start"], s["end"]) for r in got if r["doc_id"] == 4 for s in r["spans"]] == [(0, 27)] * 2
    assert decontam.scan(odd.limit(0), benchmark).count() == 0 and decontam.scan(odd, benchmark.limit(0)).filter("n_hit > 0").count() == 0
    assert decontam.cleaned(odd, benchmark).columns == odd.columns
