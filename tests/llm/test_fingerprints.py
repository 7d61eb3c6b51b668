from __future__ import annotations

import collections
import hashlib
import random

import numpy as np
import pyarrow as pa
from flowstore.llm import fingerprints


def bag(text):
    w = text.lower().split()
    return collections.Counter([tuple(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) >= 5 else ([tuple(w)] if w else []))


def generalised_jaccard(a, b):
    keys = set(a) | set(b)
    return sum(min(a[k], b[k]) for k in keys) / max(1, sum(max(a[k], b[k]) for k in keys))


def test_collision_rate_is_generalised_jaccard():
    rng, pairs = random.Random(3), []
    for _ in range(150):
        vocabulary = [f"w{i}" for i in range(rng.choice((3, 30, 400)))]
        a = [rng.choice(vocabulary) for _ in range(rng.randint(5, 300))]
        b = a[: rng.randint(0, len(a))] + [rng.choice(vocabulary) for _ in range(rng.randint(0, 200))]
        pairs.append((" ".join(a * rng.choice((1, 1, 3))), " ".join(b)))
    x, y = (fingerprints.fingerprints(pa.array([p[k] for p in pairs])) for k in (0, 1))
    error = fingerprints.likeness(x, y) - np.array([generalised_jaccard(bag(a), bag(b)) for a, b in pairs])
    assert abs(error.mean()) < 0.015 and error.std() < 0.06


def test_long_weighted_texts_collide_as_generalised_jaccard():
    words = [f"w{i}" for i in range(120_000)]
    half = words[: len(words) // 2]
    texts = [" ".join(w) for w in (words, words * 2, half * 3, half * 2 + words)]
    got = fingerprints.fingerprints(pa.array(texts))
    bags = [bag(t) for t in texts]
    for i, j in ((0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)):
        assert abs(fingerprints.likeness(got[i : i + 1], got[j : j + 1])[0] - generalised_jaccard(bags[i], bags[j])) < 0.15


def test_collisions_are_right_at_any_size():
    rng = np.random.default_rng(4)
    for n in (10, 1_000, 150_000):
        near, true = [], []
        for _ in range(3 if n > 10_000 else 40):
            terms = np.unique(rng.integers(0, 1 << 64, n, dtype=np.uint64))
            a, b = rng.integers(1, 6, (2, len(terms)))
            got = [fingerprints.samples(terms, w, np.array([len(terms)])) for w in (a, b)]
            near.append(fingerprints.likeness(*got)[0])
            true.append(np.minimum(a, b).sum() / np.maximum(a, b).sum())
        assert abs(np.mean(near) - np.mean(true)) < 0.07


def test_edited_pairs(make):
    rng = random.Random(5)
    rows = [(rng.randint(0, 10**12), " ".join(rng.choice("abcdefg é漢") * rng.randint(1, 4) for _ in range(rng.randint(0, 60))), "s") for _ in range(120)]
    for ranges in (1, 7):
        got = {r["doc_id"]: r for r in fingerprints.edited_pairs(make(rows), ranges).collect()}
        ordered = sorted(rows)
        for k, (i, text, _) in enumerate(ordered):
            following = ordered[(k + 1) % len(ordered)][1]
            half = len(text) // 2
            assert got[i]["n_chars"] == len(text)
            assert got[i]["edited_sha256"] == hashlib.sha256((text[: len(text) - half] + following[:half]).encode()).hexdigest()
            assert 0 <= got[i]["near_next"] <= 1


def test_odd_rows(odd, make):
    got = fingerprints.edited_pairs(odd).collect()
    assert len(got) == odd.count()
    same = {r["fingerprint"] for r in got if r["doc_id"] in (1, 2, 3)}
    assert same == {"0" * 4 * fingerprints.SAMPLES}
    assert fingerprints.edited_pairs(odd.limit(0)).count() == 0
    one = fingerprints.edited_pairs(make(["a single document of some words"])).first()
    assert one["near_next"] == 1.0 and one["n_chars"] == 31
