"""Language identification: multinomial logistic regression on TF-IDF of hashed character n-grams (orders 1 to 4),
trained by follow-the-regularised-leader with elastic-net penalties, then calibrated by one temperature.

Text is lower-cased code point by code point and everything but letters becomes a space.  A feature is a hashed n-gram;
its value in a text is (occurrences / n-grams of the text) * idf * SCALE, so a score is a mean over n-gram positions and
needs no counts.  Document frequencies cover every training document; the classifier is fitted on a bounded sample,
``max_docs`` training documents in all (the same number for every label where there are as many), chosen by a hash of
doc_id; a fifth of the sample is left for the temperature.

Edge cases: a null text, or one without letters, gives ``und`` and 0; rows without a label are not learned from; with no
labelled row at all every prediction is ``und``; a single label is predicted with score 1; null doc_id passes through
and is never held out; repeated rows are predicted alike; an empty table gives an empty result; further columns are
ignored by ``predict`` and kept by ``accepted``.
"""

from __future__ import annotations

from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import map_text, materialise
from ._text import buffers, groups

ORDERS = (1, 2, 3, 4)
BITS = 16
FEATURES = 1 << BITS
SCALE = 20.0
PREDICTED = ("lang_pred", "score")
CHUNK = 1024
#: weights are summed as whole multiples of 1 / FIXED, so that a score doesn't depend on the rows that share a batch
FIXED = float(1 << 24)
MULTIPLIER = np.array([0x9E3779B1, 0x85EBCA6B, 0xC2B2AE35, 0x27D4EB2F], dtype=np.uint32)
SALT = np.array([0x165667B1, 0x2545F491, 0x3C6EF372, 0x1B873593], dtype=np.uint32)


@cache
def _letters() -> np.ndarray:
    """For every code point its lower-case letter, or 32 for what isn't a letter."""
    out = np.full(0x110000, 32, dtype=np.uint32)
    for c in range(0x110000):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def feature_groups(column: pa.Array):
    """For each group of rows: first row, end row, code point offsets, symbols, [(order, feature of each position)]."""
    data, offsets = buffers(column)
    for i, j in groups(offsets):
        lo, hi = int(offsets[i]), int(offsets[j])
        part = data[lo:hi]
        points = np.frombuffer(part.tobytes().decode("utf-8").encode("utf-32-le"), dtype=np.uint32)
        starts = np.concatenate(([0], np.cumsum((part & 0xC0) != 0x80)))
        rows = starts[offsets[i : j + 1] - lo]
        symbols = _letters()[points]
        features = []
        for k in ORDERS:
            n = len(symbols) - k + 1
            if n <= 0:
                features.append(np.zeros(0, np.uint16))
                continue
            h = symbols[:n] * MULTIPLIER[0] + SALT[k - 1]
            for d in range(1, k):
                h = (h ^ (h >> np.uint32(15))) * MULTIPLIER[d] + symbols[d : d + n]
            h ^= h >> np.uint32(16)
            h *= np.uint32(0x7FEB352D)
            features.append((h >> np.uint32(32 - BITS)).astype(np.uint16))
        yield i, j, rows, symbols, features


def row_features(rows: np.ndarray, features: list[np.ndarray], r: int) -> np.ndarray:
    """All features of a row, with repeats; n-grams don't cross rows."""
    parts = [f[rows[r] : max(rows[r], rows[r + 1] - k + 1)] for k, f in zip(ORDERS, features)]
    return np.concatenate(parts)


def _frequencies(batches):
    """Per partition: document frequencies in chunks of features, and the number of documents (chunk -1)."""
    df, docs = np.zeros(FEATURES, dtype=np.int64), 0
    for batch in batches:
        for i, j, rows, _, features in feature_groups(batch.column(0)):
            for r in range(j - i):
                seen = np.zeros(FEATURES, dtype=bool)
                seen[row_features(rows, features, r)] = True
                df += seen
            docs += j - i
    if docs:
        chunks = [df[c : c + CHUNK].tobytes() for c in range(0, FEATURES, CHUNK)]
        yield pa.RecordBatch.from_arrays([pa.array([-1, *range(len(chunks))], pa.int32()), pa.array([np.int64(docs).tobytes(), *chunks], pa.binary())], ["chunk", "counts"])


def _sum_chunks(batches):
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for c, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            total[c] = total.get(c, 0) + np.frombuffer(v, dtype=np.int64)
    if total:
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([v.tobytes() for v in total.values()], pa.binary())], ["chunk", "counts"])


def _sparse_rows(batches):
    for batch in batches:
        label, fold = batch.column(1), batch.column(2)
        index, count, at = [], [], []
        for i, j, rows, symbols, features in feature_groups(batch.column(0)):
            for r in range(j - i):
                if (symbols[rows[r] : rows[r + 1]] != 32).any():
                    f, n = np.unique(row_features(rows, features, r), return_counts=True)
                    index.append(f.tobytes())
                    count.append(n.astype(np.int32).tobytes())
                    at.append(i + r)
        take = pa.array(at, pa.int64())
        yield pa.RecordBatch.from_arrays([label.take(take), fold.take(take), pa.array(index, pa.binary()), pa.array(count, pa.binary())], ["label", "fold", "index", "count"])


class Ftrl:
    """Follow-the-regularised-leader (proximal, a learning rate for each coordinate) for softmax regression."""

    def __init__(self, classes: int, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.002, l2: float = 0.01):
        self.z = np.zeros((FEATURES, classes))
        self.n = np.zeros((FEATURES, classes))
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def weights(self, index=slice(None)) -> np.ndarray:
        z, n = self.z[index], self.n[index]
        return np.where(np.abs(z) > self.l1, (np.sign(z) * self.l1 - z) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2), 0.0)

    def learn(self, index: np.ndarray, x: np.ndarray, label: int) -> None:
        w = self.weights(index)
        g = np.outer(x, softmax(x @ w) - np.eye(w.shape[1])[label])
        n = self.n[index]
        self.z[index] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[index] = n + g * g


def softmax(s: np.ndarray) -> np.ndarray:
    e = np.exp(s - s.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def temperature(scores: np.ndarray, labels: np.ndarray) -> float:
    """The temperature of least log loss, by a golden-section search over its logarithm.

    The targets are smoothed by one document in n + 2, so that a sample without errors gives no certainty.
    """
    n, classes = scores.shape
    miss = 1.0 / (n + 2)
    target = np.full((n, classes), miss / max(1, classes - 1))
    target[np.arange(n), labels] = 1 - miss

    def loss(t: float) -> float:
        return -(target * np.log(np.maximum(softmax(scores / np.exp(t)), 1e-30))).sum(axis=1).mean()

    a, b, g = np.log(0.02), np.log(20.0), (np.sqrt(5) - 1) / 2
    for _ in range(40):
        c, d = b - g * (b - a), a + g * (b - a)
        a, b = (a, d) if loss(c) < loss(d) else (c, b)
    return float(np.exp((a + b) / 2))


def _trainer(names: list[str], idf: np.ndarray, epochs: int):
    def train(batches):
        xs, ys, folds = [], [], []
        where = {name: k for k, name in enumerate(names)}
        for batch in batches:
            for label, fold, index, count in zip(*(c.to_pylist() for c in batch.columns)):
                f, n = np.frombuffer(index, np.uint16).astype(np.int64), np.frombuffer(count, np.int32)
                xs.append((f, n / n.sum() * idf[f]))
                ys.append(where[label])
                folds.append(fold)
        order = np.random.default_rng(5).permutation(len(xs))
        fit = [k for k in order if folds[k]] or list(order)
        model = Ftrl(len(names))
        for _ in range(epochs):
            for k in fit:
                model.learn(*xs[k], ys[k])
        w = model.weights()
        held = [k for k in order if not folds[k]] or fit
        t = temperature(np.array([xs[k][1] @ w[xs[k][0]] for k in held]), np.array([ys[k] for k in held])) if held and len(names) > 1 else 1.0
        table = (w * idf[:, None]).astype(np.float32)
        yield pa.RecordBatch.from_arrays([pa.array([t]), pa.array([np.ascontiguousarray(table.T).tobytes()], pa.binary())], ["temperature", "weights"])

    return train


def bucket(doc_id: Column, modulus: int) -> Column:
    """crc32 of doc_id as text, modulo; -1 for null."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus, F.lit(-1))


def fit(training: DataFrame, max_docs: int = 3000, epochs: int = 3, max_labels: int = 1024) -> dict | None:
    """Fit on ``training`` (doc_id, text, lang).  ``max_docs`` bounds the sample, ``max_labels`` the labels: a
    table with more of them is refused, since a label left out could never be predicted.  None if there is nothing to
    learn from."""
    training = training.select("doc_id", "text", F.col("lang").cast("string").alias("lang")).filter(F.col("text").isNotNull() & F.col("lang").isNotNull())
    labels = training.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(max_labels + 1).collect()
    if len(labels) > max_labels:
        raise ValueError(f"more than {max_labels} labels; every label is learned, so max_labels must be raised")
    if not labels:
        return None
    names = sorted(r["lang"] for r in labels)
    chunks = map_arrow(training.select("text"), _frequencies, "chunk int, counts binary").repartition("chunk")
    counts = {r["chunk"]: np.frombuffer(r["counts"], np.int64) for r in map_arrow(chunks, _sum_chunks, "chunk int, counts binary").collect()}
    df = np.concatenate([counts[c] for c in range(FEATURES // CHUNK)])
    idf = SCALE * np.log((1 + counts[-1][0]) / (1 + df)) * (df > 0) + 0.05 * SCALE * (df > 0)
    share = F.lit(0.0)
    for r in labels:
        share = F.when(F.col("lang") == r["lang"], F.lit(min(1.0, max_docs / len(labels) / r["count"]))).otherwise(share)
    h = F.xxhash64(F.lit(17), "doc_id")
    sample = training.filter(F.shiftrightunsigned(h, 12) / F.lit(float(1 << 52)) < share)
    sample = sample.select("text", "lang", F.pmod(h, F.lit(5)).cast("int").alias("fold"))
    rows = materialise(map_arrow(sample, _sparse_rows, "label string, fold int, index binary, count binary"), "langid-sample")
    # the fold is part of the order: equal texts of different folds would otherwise be learned in any order
    rows = rows.repartition(1).sortWithinPartitions("label", "index", "count", "fold")
    model = map_arrow(rows, _trainer(names, idf, epochs), "temperature double, weights binary").first()
    return {"names": names, "temperature": model["temperature"], "weights": np.frombuffer(model["weights"], np.float32).reshape(len(names), FEATURES)}


def _predictor(model: dict | None, text: int, keep: list[int]):
    """Appends lang_pred and score to the columns ``keep``; ``text`` is the place of the text."""
    names = model["names"] if model else []

    def predict(batches):
        weights = np.rint(model["weights"].astype(np.float64) * FIXED).astype(np.int64) if model else None
        for batch in batches:
            lang, score = ["und"] * batch.num_rows, np.zeros(batch.num_rows)
            if model:
                for i, j, rows, symbols, features in feature_groups(batch.column(text)):
                    letters = np.concatenate(([0], np.cumsum(symbols != 32)))
                    lettered = np.diff(letters[rows]) > 0
                    total = np.zeros((j - i, len(names)))
                    grams = np.zeros(j - i)
                    for k, f in zip(ORDERS, features):
                        ends = np.maximum(rows[:-1], rows[1:] - k + 1)
                        grams += ends - rows[:-1]
                        for c in range(len(names)):
                            run = np.concatenate(([0], np.cumsum(weights[c][f])))
                            run = np.concatenate((run, np.full(max(0, int(rows[-1]) + 1 - len(run)), run[-1])))
                            total[:, c] += run[ends] - run[rows[:-1]]
                    p = softmax(total / FIXED / np.maximum(grams, 1)[:, None] / model["temperature"])
                    best = p.argmax(axis=1)
                    for r in np.flatnonzero(lettered):
                        lang[i + r] = names[best[r]]
                        score[i + r] = round(float(p[r, best[r]]), 6)
            columns = [*(batch.column(c) for c in keep), pa.array(lang, pa.string()), pa.array(score)]
            yield pa.RecordBatch.from_arrays(columns, [*(batch.schema.names[c] for c in keep), *PREDICTED])

    return predict


def identify(docs: DataFrame, folds: int = 4, held: int = 2, **parameters) -> DataFrame:
    """doc_id, held_out, lang_pred, score; learned from the documents outside the held-out fold."""
    fold = bucket(F.col("doc_id"), folds)
    model = fit(docs.filter(fold != held), **parameters)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (fold == held).alias("held_out"), "text")
    return map_arrow(rows, _predictor(model, 2, [0, 1]), "doc_id long, held_out boolean, lang_pred string, score double")


def accepted(docs: DataFrame, least: float = 0.5, **parameters) -> DataFrame:
    """The rows of ``docs`` whose language is recognised: not ``und`` and a calibrated score of ``least`` or more."""
    model = fit(docs.filter(bucket(F.col("doc_id"), 4) != 2), **parameters)
    predict = _predictor(model, 0, [])

    def keep(texts: pa.Array):
        out = next(predict(iter([pa.RecordBatch.from_arrays([texts], ["text"])])))
        return None, (out.column(1).to_numpy() >= least) & (out.column(0).to_numpy(zero_copy_only=False) != "und")

    return map_text(docs, keep)
