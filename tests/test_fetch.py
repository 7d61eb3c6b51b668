"""Contents of all flows, fetched by the pointers of a query."""

from __future__ import annotations

import hashlib
import re

from flowstore import plans, query


def test_every_flow_is_fetched_through_the_operator(spark, sf_dir, monkeypatch):
    fetched, fetch = [], query.fetch
    monkeypatch.setattr(query, "fetch", lambda store, flows: fetched.append(1) or fetch(store, flows))
    docs = [r for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source").collect() if r["text"]]
    want = {r["doc_id"]: hashlib.sha1(r["text"].encode()).hexdigest() for r in docs}
    got = plans.queries()["m16_fetch_all"](spark, sf_dir).collect()
    assert len(got) == len(want) and {r["flow_id"]: r["hash"] for r in got} == want
    part = plans.queries()["m16_fetch_content"](spark, sf_dir).collect()
    server = {r["doc_id"]: re.search("[0-9]+", r["source"] or "") for r in docs}
    assert {r["flow_id"]: r["hash"] for r in part} == {i: h for i, h in want.items() if server[i] and server[i][0] in ("1", "2")} and part
    assert len(fetched) == 2
