"""Secret scans with corpus-wide ownership.

Candidates are found in every whole text; each carries a hash of its value.  Hashes are then counted over the corpus by
distinct repositories and distinct owners: a value held by many owners is a copied example (documentation, templates),
one held by a single owner that also looks random is likely to be live.  A repository counts once for each owner.

Plain kinds (assign, access, hex) follow fixed expressions and always stay; added kinds (forge tokens, chat tokens, web
tokens, private keys, credentials in addresses) have kinds of their own.

Counting is distinct (hash, owner, repository), then by (hash, owner), then by hash, each with partial aggregation, so
that a value in a third of all documents shuffles as a row a task.  Classes go back to the documents by a join that
broadcasts the at most 1024 hot values and shuffles the rest.

Edge cases: null text counts as empty; null owner or repository counts as one of its own; repeated rows count once as
repositories; an empty table gives an empty result; null doc_id passes through; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import join_by_key, materialise

PLAIN = ("assign", "access", "hex")
KINDS = (*PLAIN, "forge", "chat", "web", "pem", "url")
WORDS = r"(?:password|passwd|secret|token|api_?key)"
FINDERS = {
    "assign": re.compile(rf"""{WORDS}["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A),
    "access": re.compile(r"AKIA[A-Z0-9]+"),
    "hex": re.compile(r"[0-9a-f]{24,}"),
    "forge": re.compile(r"(?<![A-Za-z0-9])gh[opsur]_[A-Za-z0-9]{36,}"),
    "chat": re.compile(r"(?<![A-Za-z0-9])xox[abeoprs]-[A-Za-z0-9-]{20,}"),
    "web": re.compile(r"(?<![A-Za-z0-9])eyJ[A-Za-z0-9_-]{10,}\.eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}"),
    "pem": re.compile(r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"),
    "url": re.compile(r"(?<![A-Za-z0-9+.-])[a-z][a-z0-9+.-]{1,20}://[^\s:/@]{1,64}:[^\s/@]{1,128}@"),
}
#: linear-time screens over whole columns, each at least as wide as its finder
SCREENS = {
    "assign": rf"(?i){WORDS}",
    "access": "AKIA[A-Z0-9]",
    "hex": "[0-9a-f]{24}",
    "forge": "gh[opsur]_[A-Za-z0-9]{36}",
    "chat": "xox[abeoprs]-",
    "web": "eyJ[A-Za-z0-9_-]{10,}[.]eyJ",
    "pem": "PRIVATE KEY-----",
    "url": "://[^\\s:/@]+:[^\\s/@]+@",
}
# Parts of values that are placeholders.
PLACEHOLDERS = ("example", "changeme", "placeholder", "dummy", "sample", "your", "xxxx", "1234567", "abcdef", "test")
WIDE_OWNERS = 3
LEAST_BITS = 2.5


def looks_live(value: str) -> bool:
    """Long, of high entropy, without the marks of a placeholder."""
    low = value.lower()
    if len(value) < 12 or any(p in low for p in PLACEHOLDERS):
        return False
    counts = np.unique(np.frombuffer(value.encode(), np.uint8), return_counts=True)[1] / len(value.encode())
    return float(-(counts * np.log2(counts)).sum()) >= min(LEAST_BITS, math.log2(len(value)) * 0.7)


def find(text: str, kinds=KINDS) -> list[tuple[int, int, str, str]]:
    """(start, end, kind, value), by start, then kind."""
    found = []
    for kind in kinds:
        for m in FINDERS[kind].finditer(text):
            value = m[1] if kind == "assign" else m[0]
            if kind == "assign" and len(value) < 6 or kind == "access" and len(value) < 20:
                continue
            found.append((m.start(), m.end(), kind, value))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2])))


def _scan(batches):
    nothing = hashlib.sha256(b"").hexdigest()
    span = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("hash", pa.int64()), ("live", pa.bool_())])
    for batch in batches:
        n = batch.num_rows
        column = pc.fill_null(batch.column(3).cast(pa.large_string()), "")
        may = {kind: pc.match_substring_regex(column, p).to_numpy(zero_copy_only=False) for kind, p in SCREENS.items()}
        counts, digest, spans = np.zeros((len(PLAIN), n), dtype=np.int64), [nothing] * n, [[] for _ in range(n)]
        for r in np.flatnonzero(np.logical_or.reduce(list(may.values()))):
            found = find(column[int(r)].as_py(), [k for k in KINDS if may[k][r]])
            counts[:, r] = [sum(kind == k for _, _, kind, _ in found) for k in PLAIN]
            digest[r] = hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k, _ in found if k in PLAIN).encode()).hexdigest()
            spans[r] = [
                {"kind": k, "start": s, "end": e, "hash": int.from_bytes(hashlib.blake2b(v.encode(), digest_size=8).digest(), "big", signed=True), "live": looks_live(v)} for s, e, k, v in found
            ]
        yield pa.RecordBatch.from_arrays(
            [*batch.columns[:3], *map(pa.array, counts), pa.array(digest), pa.array(spans, pa.list_(span))], ["doc_id", "repository", "owner", *(f"n_{k}" for k in PLAIN), "base_sha256", "found"]
        )


def scan(docs: DataFrame, repository: Column | None = None, owner: Column | None = None, wide_owners: int = WIDE_OWNERS) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, found (kind, start, end, hash, live), classes (one a span), n_live, n_copied.

    ``repository`` is doc_id and ``owner`` is source where they are not given.  class: ``copied`` for a value held by
    ``wide_owners`` owners or more, ``live`` for one of a single owner that looks live, else ``unclear``.
    """
    text = lambda c: F.coalesce(c.cast("string"), F.lit("\0null"))
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), text(F.col("doc_id") if repository is None else repository).alias("repository"), text(F.col("source") if owner is None else owner).alias("owner"), "text"
    )
    struct = "kind: string, start: long, end: long, hash: long, live: boolean"
    schema = f"doc_id long, repository string, owner string, n_assign long, n_access long, n_hex long, base_sha256 string, found array<struct<{struct}>>"
    scanned = materialise(map_arrow(rows, _scan, schema).withColumn("row", F.monotonically_increasing_id()), "candidates")
    each = scanned.filter(F.size("found") > 0).select("row", "repository", "owner", F.posexplode("found").alias("place", "span"))
    each = each.withColumn("hash", F.col("span.hash"))
    by_owner = each.groupBy("hash", "owner", "repository").agg(F.count("*").alias("k")).groupBy("hash", "owner").agg(F.count("*").alias("repositories"), F.sum("k").alias("k"))
    owned = materialise(by_owner.groupBy("hash").agg(F.count("*").alias("n_owners"), F.sum("repositories").alias("n_repositories"), F.sum("k").alias("k")), "owned")
    told = join_by_key(each.select("row", "place", "span", "hash"), owned, "hash", "k")
    kind = F.when(F.col("n_owners") >= wide_owners, "copied").when((F.col("n_owners") == 1) & F.col("span.live"), "live").otherwise("unclear")
    told = told.withColumn("class", kind).groupBy("row").agg(
        F.array_sort(F.collect_list(F.struct("place", "n_owners", "n_repositories", "class"))).alias("owners"),
        F.count(F.when(F.col("class") == "live", 1)).alias("n_live"),
        F.count(F.when(F.col("class") == "copied", 1)).alias("n_copied"),
    )
    out = scanned.join(told, "row", "left")
    return out.select(
        "doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "found",
        F.transform("owners", lambda x: x["class"]).alias("classes"),
        F.coalesce("n_live", F.lit(0)).cast("long").alias("n_live"), F.coalesce("n_copied", F.lit(0)).cast("long").alias("n_copied"),
    )
