from __future__ import annotations

import random
import zlib

import numpy as np
import pytest
from flowstore.llm import langid


def corpus(n=240):
    rng, rows = random.Random(9), []
    parts = {"aa": ["la", "ro", "mi", "sé"], "bb": ["kt", "och", "sch", "ü"], "cc": ["the", "ing", "wh", "tion"]}
    for i in range(n):
        lang = ("aa", "bb", "cc")[i % 3]
        rows.append((i, " ".join("".join(rng.choice(parts[lang]) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(3, 40))), lang))
    return rows


def table(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, lang string")


def test_held_out_accuracy_and_calibration(spark):
    rows = corpus()
    got = {r["doc_id"]: r for r in langid.identify(table(spark, rows)).collect()}
    assert len(got) == len(rows)
    held = [i for i, _, _ in rows if zlib.crc32(str(i).encode()) % 4 == 2]
    assert {i for i in got if got[i]["held_out"]} == set(held)
    assert np.mean([got[i]["lang_pred"] == rows[i][2] for i in held]) > 0.95
    assert all(0 <= r["score"] <= 1 for r in got.values())


def test_undetermined_single_label_and_nothing_to_learn(spark):
    rows = corpus(60) + [(1000, None, "aa"), (1001, "", "aa"), (1002, "123 !! 45", "aa"), (1003, "12 x", None)]
    got = {r["doc_id"]: r for r in langid.identify(table(spark, rows)).collect()}
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (1000, 1001, 1002)) and got[1003]["lang_pred"] != "und"
    one = langid.identify(table(spark, [(i, t, "zz") for i, t, _ in rows])).collect()
    assert {r["lang_pred"] for r in one} == {"zz", "und"}
    none = langid.identify(table(spark, [(i, t, None) for i, t, _ in rows])).collect()
    assert {r["lang_pred"] for r in none} == {"und"}


def test_language_is_no_input_of_a_prediction(spark):
    rows = corpus(90)
    changed = [(i, t, "cc" if zlib.crc32(str(i).encode()) % 4 == 2 else lang) for i, t, lang in rows]
    a, b = (sorted(map(tuple, langid.identify(table(spark, x)).collect())) for x in (rows, changed))
    assert a == b


def test_accepted_keeps_columns(spark, odd):
    docs = odd.unionByName(odd.limit(0))
    out = langid.accepted(docs, max_docs=10)
    assert out.columns == odd.columns and {r["doc_id"] for r in out.collect()} >= {4, 5}
    assert langid.identify(odd.limit(0)).count() == 0


def test_ftrl_is_sparse_and_learns():
    model = langid.Ftrl(2, l1=0.5)
    rng = np.random.default_rng(2)
    for _ in range(300):
        label = int(rng.integers(2))
        model.learn(np.array([label, 7]), np.array([1.0, rng.normal() * 0.01]), label)
    w = model.weights()
    assert w[0, 0] > 0 > w[0, 1] and w[1, 1] > 0 and not w[7].any() and np.count_nonzero(w) <= 4


def test_more_labels_than_can_be_learned_are_refused(make):
    rows = make([(k, f"text number {k} of some words", "s") for k in range(12)])
    with pytest.raises(ValueError, match="more than 1 labels"):
        langid.fit(rows, max_labels=1)
    assert langid.fit(rows, max_labels=2)["names"] == ["de", "en"]


def test_predictions_equal_brute_force(make):
    """Scores from the fitted weights, gram by gram, against the predictor."""
    from flowstore.llm import langid

    rng = np.random.default_rng(12)
    stems = {"en": ["the", "house", "with", "stone"], "de": ["das", "haus", "mit", "stein"]}
    rows = [(i, " ".join(rng.choice(stems["en" if i % 2 else "de"], 12)), "s") for i in range(120)]
    docs = make(rows)
    model = langid.fit(docs.filter(langid.bucket(docs["doc_id"], 4) != 2))
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(docs).collect()}
    import pyarrow as pa

    for i, text, _ in rows[:30]:
        _, _, spans, _, features = next(langid.feature_groups(pa.array([text])))
        f = langid.row_features(spans, features, 0)
        total = np.array([sum(float(model["weights"][c][x]) for x in f) for c in range(len(model["names"]))]) / len(f)
        p = np.exp(total / model["temperature"])
        p /= p.sum()
        assert got[i][0] == model["names"][int(p.argmax())] and abs(got[i][1] - p.max()) < 1e-4


def test_order_of_rows_changes_nothing(spark):
    """Repeated texts in both folds of the sample, dealt in other orders and partitions: same model, same scores."""
    rows = [(i, t, lang) for i, (_, t, lang) in enumerate(corpus(60) * 4)]
    runs = []
    for seed, parts in ((1, 1), (2, 5), (3, 3)):
        random.Random(seed).shuffle(rows)
        docs = table(spark, rows).repartition(parts)
        model = langid.fit(docs)
        runs.append((model["temperature"], model["weights"].tobytes(), sorted(map(tuple, langid.identify(docs).collect()))))
    assert runs[0] == runs[1] == runs[2]
