"""The registered queries of this subpackage and their DuckDB SQL: thin digests over the operators' real outputs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, fingerprints, langid, mixing, neardup, ngram_lm, pii, secrets, suffix_dedup, tokens
from ._common import documents


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan_mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5('7:' || coalesce(doc_id::VARCHAR, 'null')), 1, 15))::BIGINT AS h
  FROM documents),
s AS (
  SELECT source, sum(size)::HUGEINT AS source_size,
         [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::HUGEINT AS weight
  FROM d GROUP BY source),
t AS (SELECT *, (sum(source_size) OVER ())::HUGEINT * 3 AS budget, (sum(weight) OVER ())::HUGEINT AS all_weight FROM s),
r AS (
  SELECT *, coalesce(sum(4 * source_size) OVER (ORDER BY source_size / weight::DOUBLE, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::HUGEINT AS capped,
         coalesce(sum(weight) OVER (ORDER BY source_size / weight::DOUBLE, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::HUGEINT AS gone,
         row_number() OVER (ORDER BY source_size / weight::DOUBLE, source NULLS LAST) AS n
  FROM t),
f AS (SELECT capped, gone, n FROM r WHERE weight * (budget - capped) < 4 * source_size * (all_weight - gone) ORDER BY n LIMIT 1),
g AS (
  SELECT source, source_size::BIGINT AS source_size,
         CASE WHEN r.n >= f.n THEN (weight * (budget - f.capped))::DOUBLE / (2 * (all_weight - f.gone))::DOUBLE ELSE (2 * source_size)::DOUBLE END AS target
  FROM r LEFT JOIN f ON true),
w AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END::BIGINT AS whole FROM g),
x AS (
  SELECT d.doc_id, d.size, w.source_size, w.target, w.whole, round(w.target)::BIGINT - w.whole * w.source_size AS want,
         (sum(d.size) OVER (PARTITION BY d.source ORDER BY h, d.doc_id ROWS UNBOUNDED PRECEDING))::BIGINT - d.size AS before
  FROM d JOIN w ON d.source IS NOT DISTINCT FROM w.source)
SELECT doc_id, size, source_size, target,
       whole * size + greatest(0, least(size, want - before)) AS taken
FROM x
"""


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_pairs(documents(spark, sf_dir))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan(documents(spark, sf_dir))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = F.array_join(F.transform("found", lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ",")
    return secrets.scan(documents(spark, sf_dir)).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", spans.alias("spans"), "n_live", "n_copied", F.coalesce(F.array_join("classes", ","), F.lit("")).alias("classes"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(documents(spark, sf_dir))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(documents(spark, sf_dir))


OP6_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words
  FROM documents),
s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(words) >= 5
           THEN list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' '))
           WHEN len(words) > 0 THEN [array_to_string(words, ' ')] ELSE [] END) AS sh
  FROM w),
c AS (SELECT list_sort(sh) AS key, min(doc_id) AS rep, len(sh) AS n FROM s WHERE len(sh) > 0 GROUP BY list_sort(sh), len(sh)),
e AS (SELECT rep, n, unnest(key) AS g FROM c),
p AS (
  SELECT a.rep AS a, b.rep AS b FROM e a JOIN e b ON a.g = b.g AND a.rep < b.rep AND 100 * least(a.n, b.n) >= 75 * greatest(a.n, b.n)
  GROUP BY a.rep, b.rep, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))),
l AS (SELECT a, b FROM p UNION ALL SELECT b, a FROM p),
r AS (SELECT rep AS node, rep AS root FROM c UNION SELECT l.b, r.root FROM r JOIN l ON r.node = l.a),
k AS (SELECT node, min(root) AS comp FROM r GROUP BY node),
m AS (SELECT s.doc_id, len(s.sh)::BIGINT AS n_shingles, coalesce(k.comp, s.doc_id) AS component_id
      FROM s LEFT JOIN c ON len(s.sh) > 0 AND list_sort(s.sh) = c.key LEFT JOIN k ON c.rep = k.node)
SELECT doc_id, n_shingles, component_id, doc_id = component_id AS kept FROM m
"""


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.count_tokens(documents(spark, sf_dir))


def op8_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_lm.score_texts(documents(spark, sf_dir))


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.deduplicate(documents(spark, sf_dir))


OP9_SQL = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
c AS (SELECT doc_id, a, substr(h, 2 * a + 1, 2 * (500 + 49)) AS part FROM (SELECT doc_id, h, unnest(range(0, len(h) // 2, 500)) AS a FROM d WHERE doc_id IS NOT NULL)),
w AS (SELECT doc_id, a + i AS p, substr(part, 2 * i + 1, 100) AS s FROM (SELECT doc_id, a, part, unnest(range(0, least(500, len(part) // 2 - 49))) AS i FROM c)),
f AS (SELECT s, min(doc_id) AS first FROM w GROUP BY s),
hit AS (SELECT DISTINCT w.doc_id, w.p FROM w JOIN f USING (s) WHERE f.first < w.doc_id),
g AS (SELECT doc_id, p, CASE WHEN p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) <= 50 THEN 0 ELSE 1 END AS new FROM hit),
i AS (SELECT doc_id, p, sum(new) OVER (PARTITION BY doc_id ORDER BY p ROWS UNBOUNDED PRECEDING) AS run FROM g),
r AS (SELECT doc_id, min(p) AS a, max(p) + 50 AS b FROM i GROUP BY doc_id, run),
k AS (SELECT r.doc_id, a, b, substr(h, 2 * coalesce(lag(b) OVER (PARTITION BY r.doc_id ORDER BY a), 0) + 1, 2 * (a - coalesce(lag(b) OVER (PARTITION BY r.doc_id ORDER BY a), 0))) AS part FROM r JOIN d USING (doc_id)),
x AS (SELECT doc_id, sum(b - a)::BIGINT AS n_removed, count(*) AS n_spans, max(b) AS last, string_agg(part, '' ORDER BY a) AS kept FROM k GROUP BY doc_id)
SELECT d.doc_id, (len(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
       sha256(unhex(coalesce(kept || substr(h, 2 * last + 1), h))) AS kept_sha256
FROM d LEFT JOIN x USING (doc_id)
"""


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    hits = decontam.scan(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    names = F.sha2(F.array_join(F.array_sort("items"), ",").cast("binary"), 256)
    return hits.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), names.alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


OP10_SQL = r"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words
  FROM documents),
b AS (
  SELECT DISTINCT item_id::VARCHAR AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words
  FROM benchmark),
win AS (
  SELECT item_id, least(10, len(words)) AS size, array_to_string(words[i:i + least(10, len(words)) - 1], ' ') AS win
  FROM (SELECT item_id, words, unnest(range(1, len(words) - least(10, len(words)) + 2)) AS i FROM b WHERE len(words) > 0)),
sizes AS (SELECT DISTINCT size FROM win),
pos AS (
  SELECT doc_id, i, size, array_to_string(words[i:i + size - 1], ' ') AS win
  FROM (SELECT doc_id, words, size, unnest(range(1, len(words) - size + 2)) AS i FROM w, sizes)),
hit AS (SELECT pos.doc_id, pos.i, pos.size, win.item_id FROM pos JOIN win ON pos.win = win.win AND pos.size = win.size),
hw AS (SELECT DISTINCT doc_id, unnest(range(i, i + size)) AS word FROM hit),
nh AS (SELECT doc_id, count(*) AS n_hit FROM hw GROUP BY doc_id),
it AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id, ',' ORDER BY item_id) AS ids FROM hit GROUP BY doc_id)
SELECT w.doc_id, len(w.words)::BIGINT AS n_words, coalesce(nh.n_hit, 0)::BIGINT AS n_hit, coalesce(it.n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(it.ids, '')) AS items_sha256, coalesce(nh.n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN nh USING (doc_id) LEFT JOIN it USING (doc_id)
"""


OPERATORS = (
    op1_mix_sources, op2_fingerprints, op3_personal_data, op4_secret_scan, op5_language_id,
    op6_near_duplicates, op7_token_counts, op8_lm_scores, op9_substring_dedup, op10_decontaminate,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return {"op1_mix_sources": OP1_SQL, "op6_near_duplicates": OP6_SQL, "op9_substring_dedup": OP9_SQL, "op10_decontaminate": OP10_SQL}
