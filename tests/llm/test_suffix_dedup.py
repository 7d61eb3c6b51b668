from __future__ import annotations

import hashlib
import random

import numpy as np
import pytest
from flowstore.llm import suffix_dedup as sd


def reference(rows):
    first: dict[bytes, int] = {}
    for i, text, _ in rows:
        b = (text or "").encode()
        for p in range(len(b) - 49):
            w = b[p : p + 50]
            first[w] = min(i, first.get(w, i))
    out = {}
    for i, text, _ in rows:
        b = (text or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - 49):
            if first[b[p : p + 50]] < i:
                gone[p : p + 50] = b"\1" * 50
        spans = sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1]))
        out[i] = (len(b), sum(gone), spans, hashlib.sha256(bytes(c for c, g in zip(b, gone) if not g)).hexdigest())
    return out


def corpus(seed):
    rng = random.Random(seed)
    alphabet = "ab" if seed % 2 else "abcdefghijklmnop é漢 \n"
    passages = ["".join(rng.choice(alphabet) for _ in range(n)) for n in (49, 50, 51, 120, 400)]
    rows = []
    for i in rng.sample(range(10_000), 60):
        text = ""
        for _ in range(rng.randint(0, 4)):
            p = rng.choice(passages)
            a = rng.randint(0, len(p) // 3)
            text += rng.choice((p, p[a:], p[: len(p) - a], "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 90)))))
        rows.append((i, rng.choice((text, text, "z" * 130, text * 2)), "s"))
    return rows


def result(frame, **options):
    return {r["doc_id"]: tuple(r)[1:] for r in sd.deduplicate(frame, **options).collect()}


@pytest.mark.parametrize("every", [False, True])
@pytest.mark.parametrize("seed", [1, 2, 3])
def test_equals_brute_force(make, seed, every):
    rows = corpus(seed)
    assert result(make(rows), block_bytes=4000, every_suffix=every) == reference(rows)


def line_everywhere(n=150):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9)))
    line = "Licensed to whom it may concern, without any warranty, as the law of the land allows it today."
    return line, [(i, " ".join([*(word() for _ in range(12)), line, *(word() for _ in range(12))]), "s") for i in rng.sample(range(5000), n)]


def test_a_line_in_every_document(make, monkeypatch):
    monkeypatch.setattr(sd, "SAMPLE", 8)
    line, rows = line_everywhere()
    frame = make(rows)
    total = sum(len(t) for _, t, _ in rows)
    splitters, frequent = sd.sampled_splitters(frame.select("doc_id", "text"), total / 14, 4 * 16, False)
    assert len(frequent) and len(splitters) < 4 * 16 * 4
    assert result(frame, block_bytes=3000) == reference(rows)
    # what one range gets at most: with the gram as key all that holds the line's grams, with windows a part of it
    data = np.frombuffer("".join(t for _, t, _ in rows).encode(), np.uint8)
    offsets = np.concatenate(([0], np.cumsum([len(t) for _, t, _ in rows])))
    most = []
    for hashes in (np.zeros(0, np.uint64), frequent):
        anchors = sd.Anchors(data, offsets)
        anchors.spread(hashes)
        names, first = np.unique(anchors.surroundings()[0], return_index=True)
        most.append(np.unique(np.searchsorted(splitters, anchors.keys()[first], side="right"), return_counts=True)[1].max() / len(names))
    assert most[1] < most[0]


def test_spread_anchors_stand_for_the_same_windows():
    rng = np.random.default_rng(4)
    data, rows = rng.integers(97, 100, 3000).astype(np.uint8), np.array([0, 30, 129, 2000, 3000])
    whole, parted = sd.Anchors(data, rows), sd.Anchors(data, rows)
    parted.spread(np.sort(np.unique(whole.hash)[::3]))
    windows = lambda x: sorted(p for a, b in zip(x.first, x.last) for p in range(a, b + 1))
    assert windows(whole) == windows(parted) == sorted(sd.Anchors(data, rows, every=True).at) and len(parted.at) > len(whole.at)


def test_anchor_stands_for_every_window():
    rng = np.random.default_rng(4)
    data = rng.integers(97, 100, 5000).astype(np.uint8)
    rows = np.array([0, 30, 30, 79, 129, 2000, 5000])
    anchors = sd.Anchors(data, rows)
    covered = np.concatenate([np.arange(a, b + 1) for a, b in zip(anchors.first, anchors.last)])
    want = np.concatenate([np.arange(a, max(a, b - 49)) for a, b in zip(rows, rows[1:])])
    assert np.array_equal(np.sort(covered), want)
    assert ((anchors.at >= anchors.first) & (anchors.at >= anchors.last) & (anchors.at + sd.GRAM <= anchors.first + sd.LENGTH)).all()


def test_multikey_order_is_lexicographic():
    rng = np.random.default_rng(5)
    words = rng.integers(0, 3, (500, 4)).astype(np.uint64)
    order, group = sd.multikey_order(words)
    want = sorted(map(tuple, words.tolist()))
    assert [tuple(r) for r in words[order].tolist()] == want
    assert group.tolist() == np.cumsum([0] + [a != b for a, b in zip(want[1:], want)]).tolist()


def test_pack_round_trip():
    a, b = np.arange(10, dtype=np.int64) - 5, np.arange(30, dtype=np.uint8).reshape(10, 3)
    x, y = sd.unpack(sd.pack(a, b), np.int64, 3)
    assert np.array_equal(a, x) and np.array_equal(b, y)


def test_odd_rows(odd, make):
    got = sd.deduplicate(odd).collect()
    assert len(got) == odd.count() and sd.deduplicate(odd.limit(0)).count() == 0
    text = "0123456789" * 12
    rows = [(None, text, "s"), (7, text, "s"), (7, text, "s"), (9, text, "s"), (8, text[:49], "s")]
    assert sum(r["n_removed"] for r in sd.deduplicate(make([(None, text, "s")] * 300)).collect()) == 0
    gone = sorted(((r["doc_id"] or -1, r["n_removed"]) for r in sd.deduplicate(make(rows)).collect()))
    assert gone == [(-1, 0), (7, 0), (7, 0), (8, 0), (9, 120)]
