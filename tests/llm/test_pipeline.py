from __future__ import annotations

import re

import corpus_pipeline
from flowstore.llm import langid, pii, queries

ORDER = ["language_id", "near_duplicates", "decontaminate", "personal_data", "mix_sources"]


def test_stages_and_columns(spark, sf_dir):
    assert [name for name, _ in corpus_pipeline.STAGES] == ORDER
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns, seen = docs.columns, {r["doc_id"] for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        assert docs.columns == columns, name
        now = {r["doc_id"] for r in docs.collect()}
        assert now <= seen and len(now) > 0.8 * len(seen)
        seen = now


def words_of(text):
    lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x20\x09-\x0D]+", lowered)


def test_near_duplicate_stage_equals_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sets = {}
    for r in docs.select("doc_id", "text").collect():
        w = words_of(r["text"])
        sets[r["doc_id"]] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    least = {i: i for i in sets}

    def root(i):
        while least[i] != i:
            i = least[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                least[y] = x
    kept = {r["doc_id"] for r in corpus_pipeline.near_duplicates(spark, docs, sf_dir).collect()}
    assert kept == {i for i in ids if root(i) == i} and len(kept) < len(ids)


def test_decontamination_stage_equals_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    windows, sizes = set(), set()
    for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect():
        w = word.findall(low(r["text"]))
        size = min(10, len(w))
        if size:
            sizes.add(size)
            windows |= {tuple(w[k : k + size]) for k in range(len(w) - size + 1)}
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.decontaminate(spark, docs, sf_dir).collect()}
    changed = 0
    for r in docs.collect():
        places = [m.span() for m in word.finditer(low(r["text"]))]
        w, hit = [low(r["text"])[a:b] for a, b in places], set()
        for size in sizes:
            for k in range(len(w) - size + 1):
                if tuple(w[k : k + size]) in windows:
                    hit |= set(range(k, k + size))
        out, at = "", 0
        for k in sorted(hit):
            a, b = places[k]
            if k - 1 not in hit:
                out += r["text"][at:a]
            at = b
        changed += bool(hit)
        if hit and len(hit) == len(w):
            assert r["doc_id"] not in got
        else:
            assert got[r["doc_id"]] == (out + r["text"][at:] if hit else r["text"])
    assert changed


def test_language_and_personal_data_stages_follow_their_operators(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    said = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(docs).collect()}
    kept = {r["doc_id"] for r in corpus_pipeline.language_id(spark, docs, sf_dir).collect()}
    assert kept == {i for i, (lang, score) in said.items() if lang != "und" and score >= 0.5}
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.personal_data(spark, docs, sf_dir).collect()}
    changed = 0
    for r in docs.collect():
        plain = pii.plain_spans(r["text"] or "")
        added = pii.added_spans(r["text"] or "", plain)
        spans = {k: plain[k] + added[k] for k in pii.KINDS}
        changed += any(spans.values())
        assert got[r["doc_id"]] == (pii.redact(r["text"], spans) if any(spans.values()) else r["text"])
    assert changed


def test_run(spark, sf_dir):
    out = corpus_pipeline.run(spark, sf_dir)
    rows = out.collect()
    assert rows and {"doc_id", "text", "source", "epoch", "taken"} <= set(out.columns)
    assert not any("@mail" in r["text"] for r in rows)
    by_source = {}
    for r in rows:
        by_source.setdefault(r["source"], [r["target"], 0])[1] += r["taken"]
    assert all(abs(target - taken) <= 1 for target, taken in by_source.values())


def test_every_operator_is_registered():
    names = queries.queries()
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11))
    assert set(queries.oracle_sql()) <= set(names)
