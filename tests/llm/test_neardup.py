from __future__ import annotations

import random

import numpy as np
import pyarrow as pa
from flowstore.llm import neardup
from flowstore.llm._text import buffers, shingles, texts_words


def shingle_set(text):
    w = [x for x in "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in (text or "")).replace("\t", " ").replace("\n", " ").split(" ") if x]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def reference(rows):
    sets = {i: shingle_set(t) for i, t, _ in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def corpus(n=260, seed=4):
    rng, rows = random.Random(seed), []
    vocabulary = [f"w{i}" for i in range(500)]
    while len(rows) < n:
        base = [rng.choice(vocabulary) for _ in range(rng.choice((1, 3, 6, 40, 150)))]
        for _ in range(rng.choice((1, 1, 2, 12))):
            copy = list(base)
            for _ in range(rng.choice((0, 0, 1, 2, 5))):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            rows.append((len(rows) * 3 + rng.randint(0, 2), " ".join(copy) if rng.random() < 0.9 else "\n".join(copy).upper(), "s"))
    return rows


def check(rows, docs):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in neardup.near_duplicates(docs).collect()}
    assert got == reference(rows)


def test_components_equal_brute_force(make):
    rows = corpus()
    check(rows, make(rows))


def test_large_nodes_branch_and_are_cut_in_blocks(make, monkeypatch):
    rng = random.Random(8)
    base = [f"b{i}" for i in range(60)]
    rows = []
    for k in range(90):  # one family of chains: similar, but many not above the threshold
        copy = list(base)
        for _ in range(rng.randint(0, 9)):
            copy[rng.randrange(60)] = f"x{rng.randint(0, 40)}"
        rows.append((k, " ".join(copy), "s"))
    monkeypatch.setattr(neardup, "LEAF", 12)
    for depth in (0, 2):
        monkeypatch.setattr(neardup, "MAX_DEPTH", depth)
        check(rows, make(rows))


def test_exact_links_is_a_spanning_forest():
    rng = np.random.default_rng(1)
    sets = [np.unique(rng.integers(0, 40, 30).astype(np.uint64)) for _ in range(40)]
    comp = np.arange(40)
    links = neardup.exact_links(sets, comp)
    root = list(range(40))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        assert find(a) != find(b)
        root[find(a)] = find(b)
    for i in range(40):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            if 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                assert find(i) == find(j)


def test_components_of_paths(spark):
    links = [(i, i + 1) for i in range(0, 30)] + [(100, 105), (105, 103)] + [(200 + i, 200) for i in range(1, 9)]
    got = dict(map(tuple, neardup.components(spark.createDataFrame(links, "a long, b long"), "t").collect()))
    assert all(got[i] == 0 for i in range(31)) and all(got[i] == 100 for i in (100, 103, 105)) and all(got[200 + i] == 200 for i in range(9))


def test_odd_rows(odd, make):
    got = neardup.near_duplicates(odd).collect()
    assert len(got) == odd.count() and [r["component_id"] for r in got if r["doc_id"] is None] == [None]
    assert {(r["n_shingles"], r["component_id"]) for r in got if r["doc_id"] == 4} == {(2, 4)} and all(r["n_shingles"] == 0 and r["kept"] for r in got if r["doc_id"] in (1, 2, 3))
    assert neardup.near_duplicates(odd.limit(0)).count() == 0
    assert neardup.survivors(odd).columns == odd.columns
    out = neardup.survivors(make([(5, "a b c d e f", "s"), (3, "a b c d e f", "s"), (9, "q", "s")]))
    assert sorted(r["doc_id"] for r in out.collect()) == [3, 9]


def test_shingles_of_short_and_long_texts():
    texts = ["", "a", "a b c d", "A b C d e", "a b c d e f", "a  b\tc\nd e", None]
    data, offsets = buffers(pa.array(texts))
    for _, _, words, count, _, _ in texts_words(data, offsets):
        values, number = shingles(words, count)
    assert number.tolist() == [0, 1, 1, 1, 2, 1, 0] and values[2] == values[3] == values[5]


def test_nodes_branch_by_tokens_of_their_own():
    parents = np.random.default_rng(2).integers(0, 1 << 63, 500, dtype=np.uint64)
    chosen = np.stack([neardup.branching(parents, k) for k in range(neardup.BRANCH)], axis=1)
    assert chosen.min() >= neardup.TREES and chosen.max() < neardup.TOKENS
    assert all(len(set(row)) == neardup.BRANCH for row in chosen.tolist()) and len({tuple(row) for row in chosen.tolist()}) > 40
