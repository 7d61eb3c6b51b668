from __future__ import annotations

import collections
import math
import random
import re
import zlib

import numpy as np
import pytest
from flowstore.llm import ngram_lm as lm


def tokens(text):
    lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return [*re.findall(r"[^\x20\x09-\x0D]+", lowered), "\0end"]


def corpus(n=150):
    rng = random.Random(6)
    words = [f"w{i}" for i in range(60)]
    return [(i, " ".join(rng.choice(words[: rng.choice((3, 10, 60))]) for _ in range(rng.randint(0, 30))) + (f" only{i}" if i % 4 == 0 else ""), "s") for i in range(n)]


def test_base_scores_equal_brute_force(make):
    rows = corpus()
    counts = collections.Counter(t for i, text, _ in rows if zlib.crc32(str(i).encode()) % 7 != 2 for t in tokens(text))
    total, types = sum(counts.values()), len(counts)
    got = {r["doc_id"]: r for r in lm.score_texts(make(rows)).collect()}
    for i, text, _ in rows:
        own = tokens(text)
        assert got[i]["n_tokens"] == len(own) and got[i]["n_known"] == sum(counts[t] > 0 for t in own) and got[i]["train_tokens"] == total
        assert got[i]["base_score"] == pytest.approx(sum(math.log10((counts[t] + 1) / (total + types + 1)) for t in own))
        assert got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 7 == 2) and got[i]["score"] <= 0


def small_model(seed=3, ids=12, length=4000):
    rng = np.random.default_rng(seed)
    text = np.minimum(rng.geometric(0.25, length) - 1, ids - 1)
    pairs = collections.Counter(zip(text[:-1].tolist(), text[1:].tolist()))
    pairs = {k: c for k, c in pairs.items() if c >= 4}
    triples = collections.Counter(zip(text[:-2].tolist(), text[1:-1].tolist(), text[2:].tolist()))
    triples = {k: c for k, c in triples.items() if c >= 4 and k[:2] in pairs and k[1:] in pairs}
    counts = np.bincount(text, minlength=ids)
    keys = sorted(pairs)
    place = {k: i for i, k in enumerate(keys)}
    p = (np.array([(v << 32) | w for v, w in keys], dtype=np.uint64), np.array([pairs[k] for k in keys]))
    tk = sorted(triples, key=lambda k: (place[k[:2]], k[2]))
    t = (np.array([(place[k[:2]] << 32) | k[2] for k in tk], dtype=np.uint64), np.array([triples[k] for k in tk]))
    return text, counts, pairs, triples, lm.Trie.build(counts, p, t)


def reference(counts, pairs, triples, u, v, w, d=lm.DISCOUNT):
    p = (counts[w] + 1) / (counts.sum() + len(counts))
    if v is None:
        return p
    kept = sum(max(c - d, 0) for k, c in pairs.items() if k[0] == v)
    p = max(pairs.get((v, w), 0) - d, 0) / counts[v] + (1 - kept / counts[v]) * p
    if u is None or (u, v) not in pairs:
        return p
    kept = sum(max(c - d, 0) for k, c in triples.items() if k[:2] == (u, v))
    return max(triples.get((u, v, w), 0) - d, 0) / pairs[u, v] + (1 - kept / pairs[u, v]) * p


def test_trie_probabilities_equal_the_formula_and_sum_to_one():
    text, counts, pairs, triples, trie = small_model()
    trie = lm.Trie.open(trie.to_bytes())
    ids = text[:600]
    got = trie.log10(ids, np.arange(len(ids)))
    want = [math.log10(reference(counts, pairs, triples, *(int(ids[k - b]) if k >= b else None for b in (2, 1, 0)))) for k in range(len(ids))]
    assert np.abs(got - want).max() < 0.06 and abs(np.mean(got - want)) < 0.01  # 8-bit codes
    for u, v in ((0, 1), (1, 0), (5, 3), (11, 11)):
        assert sum(reference(counts, pairs, triples, u, v, w) for w in range(len(counts))) == pytest.approx(1)


def test_trie_maps_from_a_file(tmp_path):
    *_, trie = small_model()
    path = tmp_path / "model.trie"
    path.write_bytes(trie.to_bytes())
    mapped = lm.Trie.open(str(path))
    ids = np.arange(12)
    assert np.array_equal(mapped.log10(ids, ids), trie.log10(ids, ids))
    assert isinstance(mapped.arrays["word2"].base, np.memmap) or isinstance(mapped.arrays["word2"], np.memmap)


@pytest.mark.parametrize("values", [[0], [0, 0, 0], [3, 3, 9, 100, 100, 5000], list(range(0, 9000, 7)), [0, 2**40]])
def test_elias_fano(values):
    parts = lm.EliasFano.encode(np.array(values))
    assert lm.EliasFano(parts).get(np.arange(len(values))).tolist() == values


def test_bundles_round_trip():
    rng = np.random.default_rng(1)
    arrays = [np.sort(rng.integers(0, 1 << 63, 1000, dtype=np.uint64)), np.arange(70, dtype=np.uint32), np.zeros(0, np.int64), rng.random(5), np.array([True, False])]
    back = lm.unbundle(lm.bundle(*arrays), *(x.dtype for x in arrays))
    assert all(x.dtype == y.dtype and np.array_equal(x, y) for x, y in zip(arrays, back))


def test_successors_in_runs_of_a_context():
    text, _, pairs, _, trie = small_model()
    parent = np.array([3, -1, 0, 11])
    asked = [[1, 2, 3], [0], [], [0, 11]]
    got = trie.child(1, parent, np.array(sum(asked, []), dtype=np.uint32), np.array([len(a) for a in asked]))
    place = {k: i for i, k in enumerate(sorted(pairs))}
    assert got.tolist() == [place.get((int(v), w), -1) for v, a in zip(parent, asked) for w in a]


def test_odd_rows(odd):
    got = lm.score_texts(odd).collect()
    assert len(got) == odd.count() and all(r["n_tokens"] == 1 for r in got if r["doc_id"] in (1, 2, 3))
    assert lm.score_texts(odd.limit(0)).count() == 0


@pytest.mark.parametrize("hot, busy, shard", [(0.02, 1.0, 1 << 20), (0.02, 0.05, 1000), (0.0, 0.0, 400)])
def test_every_ngram_is_kept_whatever_the_share_of_tokens(make, monkeypatch, hot, busy, shard):
    # 10 words that together are most tokens, so that words seen once or twice are far below any share
    rng = random.Random(8)
    monkeypatch.setattr(lm, "HOT", hot)
    monkeypatch.setattr(lm, "BUSY", busy)
    monkeypatch.setattr(lm, "SHARD_TOKENS", shard)
    common = [f"c{i}" for i in range(10)]
    rows = [(i, " ".join([*rng.choices(common, k=60), f"rare{i % 40}", f"next{i % 40}", f"last{i % 35}"]), "s") for i in range(120)]
    rows += [(200 + i, f"c1 c2 unseen{i} c3 c4 c1 unseen{i}", "s") for i in range(12)]
    trained = [tokens(text) for i, text, _ in rows if zlib.crc32(str(i).encode()) % 7 != 2]
    grams = [collections.Counter(tuple(t[k : k + n]) for t in trained for k in range(len(t) - n + 1)) for n in (1, 2, 3)]
    total, types, d = sum(grams[0].values()), len(grams[0]), lm.DISCOUNT
    followers = [collections.Counter(g[:-1] for g in grams[n]) for n in (1, 2)]

    def probability(t, k):
        p = (grams[0][t[k],] + 1) / (total + types + 1)
        for n in (1, 2):
            context = tuple(t[k - n : k])
            if k >= n and grams[n - 1][context]:
                c = grams[n - 1][context]
                p = max(grams[n][(*context, t[k])] - d, 0) / c + d * followers[n - 1][context] / c * p
        return p

    plain = {r["doc_id"]: r["score"] for r in lm.score_texts(make(rows), coded=False).collect()}
    coded = {r["doc_id"]: r["score"] for r in lm.score_texts(make(rows)).collect()}
    for i, text, _ in rows:
        own = tokens(text)
        want = sum(math.log10(probability(own, k)) for k in range(len(own)))
        assert plain[i] == pytest.approx(want, rel=1e-6)
        assert abs(coded[i] - want) < len(own) / lm.STEPS  # a code is off by half a step, and back-offs multiply


def test_codes_are_within_half_a_step():
    values = np.array([1.0, 0.75, 0.3, 1e-3, 2.5e-9, 0.0])
    got = lm.DECODED[lm.codes_of(values)]
    assert got[-1] == 0 and np.abs(np.log10(got[:-1]) - np.log10(values[:-1])).max() <= 0.5 / lm.STEPS + 1e-9
