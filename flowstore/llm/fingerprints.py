"""Document fingerprints by consistent weighted sampling.

The terms of a text are its five-word shingles (A-Z lower-cased, words between white space; one to four words: the
whole sequence), weighted by how often they occur.  For each of SAMPLES hash functions and each term with weight S,
with r and c drawn from Gamma(2, 1) and b from the uniform distribution, all fixed by term and function,
t = floor(ln S / r + b), y = exp(r (t - b)) and a = c / (y exp(r)); the term and t of least a are the sample.  Two texts
agree on a sample with a probability equal to their generalised Jaccard similarity, sum of min over sum of max weights.

The triples are drawn from 64-bit hashes of (term, function) by three independent exponential draws: A from a product of
the term's hash, B and F from hashes of it.  With c = A + B, E = ln(c / A), r = E + F and b = F / r, r and c are
Gamma(2, 1), b is uniform and all three are independent; and at weight 1, where t = 0, a is A itself, so terms that
occur once are compared by their hashes alone.  A sample is kept as 16 bits of a hash of a's place among 64-bit
numbers, which term, function and t fix, and the fingerprint is their hexadecimal text.

``edited_pairs`` needs each document's successor by doc_id.  Splitters of doc_id cut the table in ranges; the first
document of each range is sent a second time to the range before it (that of the first range to the last), so one
shuffle of the texts is enough, and each range is streamed in order with one row carried over.

Edge cases: null text counts as empty; a text without words has the fingerprint of zeros, and two of these have
likeness 1, one of them and another text 0; ties of doc_id are ordered by text; null doc_id comes before all others; a
single document is its own successor; equal rows give equal results; an empty table gives an empty result; further
columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._text import _odd, buffers, distinct_rows, mix, shingles, texts_words

SAMPLES = 128
U64 = np.uint64
FACTORS = _odd(21, SAMPLES)
OTHER = _odd(22, 2)
#: the largest value below 2^64 in 24 bits
TOP = np.float32(2.0**64 - 2.0**40)


def exponential(h: np.ndarray) -> np.ndarray:
    return -np.log1p(-((h >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53)


def hash_values(h: np.ndarray, log_weight: np.ndarray | float) -> np.ndarray:
    """The value a of each (term, function) with hash ``h`` at a weight, as its place among 64-bit numbers: ``h`` for
    t = 0, else 1 - exp(-a) of their range, in 24 bits so that it doesn't depend on how a sum is rounded."""
    a, f = exponential(h), exponential(mix(h * OTHER[1]))
    c = a + exponential(mix(h * OTHER[0]))
    e = np.log(c / a)
    r = e + f
    t = np.floor((log_weight + f) / r)
    low = -np.expm1(-c * np.exp(f - r * (t + 1)))  # r b = f
    return np.where(t == 0, h, np.minimum((low * 2.0**64).astype(np.float32), TOP).astype(np.uint64))


def samples(terms: np.ndarray, weights: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """(rows, SAMPLES) 16-bit samples from the distinct terms of each row."""
    out = np.zeros((len(sizes), SAMPLES), dtype=np.uint16)
    full = np.flatnonzero(sizes)
    if not len(full):
        return out
    starts = (np.cumsum(sizes) - sizes)[full]
    heavy = np.flatnonzero(weights > 1)
    logs = np.log(weights[heavy])
    for k in range(SAMPLES):
        value = terms * FACTORS[k]
        if len(heavy):
            value[heavy] = hash_values(value[heavy], logs)
        best = np.minimum.reduceat(value, starts)
        out[full, k] = (mix(best) >> U64(48)) | U64(1)  # 0 is kept for texts without terms
    return out


def fingerprints(texts: pa.Array) -> np.ndarray:
    data, offsets = buffers(texts)
    out = [np.zeros((0, SAMPLES), np.uint16)]
    for _, _, words, count, _, _ in texts_words(data, offsets):
        out.append(samples(*distinct_rows(*shingles(words, count))))
    return np.concatenate(out)


def as_text(rows: np.ndarray) -> pa.Array:
    return pa.array([row.astype(">u2").tobytes().hex() for row in rows], pa.string())


def _fingerprint_only(batches):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column(0), as_text(fingerprints(batch.column(1)))], ["doc_id", "fingerprint"])


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint."""
    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), _fingerprint_only, "doc_id long, fingerprint string")


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a == b).mean(axis=1)


def place_among(cuts: list[int], value: Column) -> Column:
    """How many of the sorted cuts are <= value: among every hundredth first, then among the hundred behind it."""
    if not cuts:
        return F.lit(0)
    below = lambda array: F.size(F.filter(array, lambda c: c <= value))
    coarse = below(F.array(*map(F.lit, cuts[99::100]))) if len(cuts) >= 100 else F.lit(0)
    fine = F.array(*[F.array(*map(F.lit, cuts[k : k + 99])) for k in range(0, len(cuts), 100)])
    rest = F.coalesce(below(F.get(fine, coarse)), F.lit(0))
    return coarse * 100 + rest


def successor_ranges(docs: DataFrame, ranges: int) -> DataFrame:
    """(range, last, doc_id, text): the rows of each range of doc_id, and as ``last`` the row that follows the range."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    cuts = rows.agg(F.percentile_approx("doc_id", [k / ranges for k in range(1, ranges)], 20 * ranges)).first()[0] if ranges > 1 else None
    where = F.when(F.col("doc_id").isNull(), 0).otherwise(place_among(sorted(set(cuts or [])), F.col("doc_id"))).cast("int")
    # one row a range, at most ``ranges``
    firsts = rows.select("doc_id", where.alias("range")).groupBy("range").agg(F.min(F.struct("doc_id")).alias("first")).orderBy("range").collect()
    table = [(r["range"], r["first"]["doc_id"], firsts[k - 1]["range"]) for k, r in enumerate(firsts)]  # the first one goes to the last range
    small = docs.sparkSession.createDataFrame(table, "own int, first long, before int")
    tagged = rows.withColumn("range", where).join(F.broadcast(small), (F.col("range") == F.col("own")) & F.col("doc_id").eqNullSafe(F.col("first")), "left")
    here, back = F.struct(F.col("range"), F.lit(False).alias("last")), F.struct(F.col("before").alias("range"), F.lit(True).alias("last"))
    copies = F.when(F.col("before").isNull(), F.array(here)).otherwise(F.array(here, back))
    out = tagged.select("doc_id", "text", F.explode(copies).alias("to")).select("to.range", "to.last", "doc_id", "text")
    return out.repartition(max(ranges, 1), "range").sortWithinPartitions("range", "last", F.col("doc_id").asc_nulls_first(), "text")


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _compare(ids: list, texts: list[str], following: str):
    """Rows for ``texts``; ``following`` is what comes after the last of them."""
    after = [*texts[1:], following]
    changed = [edited(a, b) for a, b in zip(texts, after)]
    own = fingerprints(pa.array([*texts, following], pa.large_string()))
    other = fingerprints(pa.array(changed, pa.large_string()))
    return pa.RecordBatch.from_arrays(
        [
            pa.array(ids, pa.int64()),
            pa.array([len(t) for t in texts], pa.int64()),
            pa.array([hashlib.sha256(t.encode()).hexdigest() for t in changed]),
            as_text(own[:-1]),
            as_text(other),
            pa.array(likeness(own[:-1], other)),
            pa.array(likeness(own[:-1], own[1:])),
        ],
        ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
    )


STEP = 256
#: documents of a range, whatever the table's size, up to this many ranges (their splitters go through the driver)
RANGE_ROWS = 2000
MOST_RANGES = 10_000


def _stream(batches):
    """Ranges in order.  Of a range, the row marked ``last`` with the smallest (doc_id, text) closes it."""
    held_ids, held, current, closed = [], [], None, False
    for batch in batches:
        for start in range(0, batch.num_rows, STEP):
            part = batch.slice(start, STEP)
            for where, last, doc_id, text in zip(*(c.to_pylist() for c in part.columns)):
                if where != current:
                    current, closed = where, False
                if last:
                    if not closed and held:
                        yield _compare(held_ids, held, text)
                        held_ids, held = [], []
                    closed = True
                    continue
                if len(held) >= STEP:
                    yield _compare(held_ids, held, text)
                    held_ids, held = [], []
                held_ids.append(doc_id)
                held.append(text)


def edited_pairs(docs: DataFrame, ranges: int | None = None) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    ranges = ranges or min(MOST_RANGES, docs.count() // RANGE_ROWS + 1)
    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return map_arrow(successor_ranges(docs, ranges), _stream, schema)
