"""Passages in bodies against the SQL: line feeds, short passages, occurrences that start or end inside a token."""

from __future__ import annotations

import duckdb
from flowstore import plans

PASSAGES = ["the quick\nbrown fox jumps over the lazy dog", "alpha beta gamma delta epsilon zeta eta", "two words", "one", "three short words", "a  b\n\nc", "four of its words", "never seen in any of these bodies", "", None]
BODIES = [
    "say the quick brown fox jumps over the lazy dog now",
    "the\nquick brown fox\njumps over the lazy dog",
    "xalpha beta gamma delta epsilon zeta etax",
    "some-two wordsmith, none",
    "(three short words)",
    "x a  b  c y",
    "four of its word",
    "thefour of\nits words",
    "alpha beta gamma delta epsilon zeta",
    "",
    None,
]


def test_every_occurrence_is_found(spark, tmp_path):
    spark.createDataFrame(list(enumerate(BODIES)), "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(PASSAGES)), "item_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/benchmark.parquet")
    got = sorted((r["flow_id"], r["item_id"]) for r in plans.queries()["w12_signature"](spark, str(tmp_path)).collect())
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{tmp_path}/{t}.parquet/*.parquet')")
    assert got == sorted(con.execute(plans.oracle_sql()["w12_signature"]).fetchall())
    assert {(0, 0), (1, 0), (2, 1), (3, 2), (3, 3), (4, 4), (5, 5), (7, 6)} <= set(got)
