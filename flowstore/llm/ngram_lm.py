"""N-gram language model in Elias-Fano tries, trained on the whole corpus, and scores of whole texts.

Tokens are words between white space (A-Z lower-cased), then one end token a document.  Every word, pair and triple of
the training documents is kept, so the model grows with the corpus.

1. ``_pieces``: texts become pieces of numbered words, written once to the shared folder; so a task that is run again
   finds the same pieces.
2. ``_dictionary``: each range of word hashes counts its words and numbers them, frequent ones first.  ``_translate``
   rewrites the pieces in these numbers, with the words' counts.
3. ``_ask``: a piece sends each shard its distinct n-grams as a small trie, with how often they occur in training
   documents.  Shards go by the first word; a word with at least HOT of all tokens is spread by its first two, and a pair
   of words with at least BUSY of all tokens each over COPIES shards by the third.
4. ``_answer``: a shard adds up what it got into one buffer that is mapped as a trie: sorted words within their context,
   child ranges as Elias-Fano coded monotone pointers, discounted probabilities and back-offs as 8-bit codes.  Each
   piece's n-grams are looked up by successor search inside their context, and the codes go back.
5. ``_score``: pieces add up the scores of their texts.

A task holds one shard or one piece; their numbers grow with the corpus.  Only what is left for the followers of hot
words, at most 1 / HOT numbers, goes through the driver.

Probabilities are interpolated absolute discounting; before coding they sum to one for every context.  Codes are steps
of 1 / STEPS of a decade, the same at every size and for any number of shards; ``coded=False`` scores with the uncoded
numbers.  ``Trie`` is also a whole model in one buffer, which ``Trie.open`` maps from a file or wraps in memory.

Edge cases: null text counts as empty, one end token; null doc_id trains and is not held out; an empty table gives an
empty result; without training documents N and V are 0 and every token is unknown; repeated rows are scored alike;
further columns are ignored.
"""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import discard
from ..session import map_arrow
from ._common import groups_of, materialise
from ._text import buffers, groups, mix, texts_words
from .langid import bucket

U64 = np.uint64
END = U64(0x9D39247E33776D41)
#: share of all tokens from which a word is spread over the shards
HOT = 1e-4
#: share of all tokens from which a word makes pairs that are spread, and over how many shards
BUSY = 1 / 256
COPIES = 16
#: tokens that a shard gets on average, bytes of text in a piece at most (or one text)
SHARD_TOKENS = 1 << 20
PIECE_BYTES = 4 << 20
DISCOUNT = 0.75
CODES = 256
#: codes of a shard: steps a decade, and the code of what isn't there
STEPS = 24
NONE = 255


def bundle(*arrays: np.ndarray) -> bytes:
    """Arrays byte plane by byte plane, compressed, their lengths in front."""
    raw = b"".join(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), -1).T.tobytes() for x in arrays if len(x))
    return np.array([len(x) for x in arrays], np.uint64).tobytes() + zstandard.ZstdCompressor(level=3).compress(raw)


def unbundle(blob: bytes, *kinds) -> list[np.ndarray]:
    sizes = np.frombuffer(blob, np.uint64, len(kinds)).astype(np.int64)
    data, at, out = zstandard.ZstdDecompressor().decompress(blob[8 * len(kinds) :]), 0, []
    for n, kind in zip(sizes, kinds):
        width = np.dtype(kind).itemsize
        part = np.frombuffer(data, np.uint8, n * width, at)
        out.append(np.ascontiguousarray(part.reshape(width, n).T).view(kind).reshape(-1))
        at += n * width
    return out


def gaps(ascending: np.ndarray) -> np.ndarray:
    return np.diff(ascending, prepend=ascending[:1] * 0)


def batch_tokens(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(token hashes, tokens of each row), every row closed by END."""
    data, offsets = buffers(column)
    words, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for _, _, w, count, _, _ in texts_words(data, offsets):
        words.append(w)
        counts.append(count)
    w, count = np.concatenate(words), np.concatenate(counts)
    out = np.full(len(w) + len(count), END)
    out[np.arange(len(w)) + np.repeat(np.arange(len(count)), count)] = w
    return out, count + 1


class EliasFano:
    """A monotone sequence: low bits packed, high bits in unary, select by running counts of ones in 64-bit words."""

    def __init__(self, parts: list[np.ndarray]):
        self.head, self.high, self.low = parts
        self.n, self.width = int(self.head[0]), int(self.head[1])
        self.ones = np.concatenate(([0], np.cumsum(np.bitwise_count(self.high), dtype=np.int64)))

    @staticmethod
    def encode(values: np.ndarray) -> list[np.ndarray]:
        values = values.astype(np.uint64)
        n = len(values)
        universe = int(values[-1]) + 1 if n else 1
        width = max(0, (universe // max(n, 1)).bit_length() - 1)
        bits = np.zeros(((n + (universe >> width)) // 64 + 1) * 64, dtype=bool)
        bits[(values >> U64(width)).astype(np.int64) + np.arange(n)] = True
        low = np.zeros((n * width) // 64 + 2, dtype=np.uint64)
        for b in range(width):
            at = np.arange(n, dtype=np.int64) * width + b
            np.bitwise_or.at(low, at >> 6, ((values >> U64(b)) & U64(1)) << (at & 63).astype(np.uint64))
        return [np.array([n, width], dtype=np.uint64), np.packbits(bits, bitorder="little").view(np.uint64), low]

    def get(self, i: np.ndarray) -> np.ndarray:
        word = np.searchsorted(self.ones, i, side="right") - 1
        need, bits, place = i - self.ones[word], self.high[word], np.zeros(len(i), dtype=np.int64)
        for step in (32, 16, 8, 4, 2, 1):  # the need-th one of the word, halving what is left
            below = np.bitwise_count(bits & U64((1 << step) - 1)).astype(np.int64)
            go = need >= below
            need = np.where(go, need - below, need)
            bits = np.where(go, bits >> U64(step), bits)
            place += np.where(go, step, 0)
        high = (word * 64 + place - i).astype(np.uint64)
        if not self.width:
            return high.astype(np.int64)
        at = i.astype(np.int64) * self.width
        w, s = at >> 6, (at & 63).astype(np.uint64)
        low = self.low[w] >> s
        low |= np.where(s > 0, self.low[w + 1] << ((U64(64) - s) & U64(63)), U64(0))
        return ((high << U64(self.width)) | (low & U64((1 << self.width) - 1))).astype(np.int64)


def quantise(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(codes, code book): equally filled bins, each with the mean of its values."""
    if not len(values):
        return np.zeros(0, np.uint8), np.zeros(CODES)
    order = np.argsort(values, kind="stable")
    bins = np.empty(len(values), dtype=np.uint8)
    bins[order] = np.arange(len(values)) * CODES // len(values)
    total = np.bincount(bins, weights=values, minlength=CODES)
    return bins, total / np.maximum(np.bincount(bins, minlength=CODES), 1)


class Trie:
    """Levels 1 to 3 of n-grams over word ids, in arrays by name; ``p1`` and ``p2`` are the pointers to children."""

    def __init__(self, arrays: dict[str, np.ndarray]):
        self.arrays = arrays
        self.pointers = [EliasFano([arrays[f"p{k}{part}"] for part in "abc"]) for k in (1, 2)]

    @classmethod
    def build(cls, counts: np.ndarray, pairs: tuple[np.ndarray, np.ndarray], triples: tuple[np.ndarray, np.ndarray], discount: float = DISCOUNT) -> Trie:
        """``counts`` by word id; pairs: sorted (v << 32 | w) and counts; triples: sorted (pair's place << 32 | w)."""
        n = len(counts)
        p1 = (counts + 1) / (counts.sum() + n)
        v, w2 = (pairs[0] >> U64(32)).astype(np.int64), (pairs[0] & U64(0xFFFFFFFF)).astype(np.int64)
        own2 = np.maximum(pairs[1] - discount, 0) / np.maximum(counts[v], 1)
        left1 = np.clip(1 - np.bincount(v, weights=own2, minlength=n), 1e-12, 1)
        p2 = own2 + left1[v] * p1[w2]
        uv, w3 = (triples[0] >> U64(32)).astype(np.int64), (triples[0] & U64(0xFFFFFFFF)).astype(np.int64)
        own3 = np.maximum(triples[1] - discount, 0) / np.maximum(pairs[1][uv], 1)
        left2 = np.clip(1 - np.bincount(uv, weights=own3, minlength=len(v)), 1e-12, 1)
        lower = left1[w2[uv]] * p1[w3]  # the pair (v, w) of a kept triple is kept, too; else this back-off holds
        key = (w2[uv].astype(np.uint64) << U64(32)) | w3.astype(np.uint64)
        at = np.minimum(np.searchsorted(pairs[0], key), max(len(v) - 1, 0))
        if len(key):
            lower = np.where(pairs[0][at] == key, p2[at], lower)
        p3 = own3 + left2[uv] * lower
        arrays: dict[str, np.ndarray] = {"word2": w2.astype(np.uint32), "word3": w3.astype(np.uint32)}
        for name, book, values in (("code1", "book1", p1), ("back1", "bbook1", left1), ("code2", "book2", p2), ("back2", "bbook2", left2), ("code3", "book3", p3)):
            arrays[name], arrays[book] = quantise(np.log10(values))
        for k, child, parents in ((1, v, n), (2, uv, len(v))):
            arrays |= zip((f"p{k}a", f"p{k}b", f"p{k}c"), EliasFano.encode(np.searchsorted(child, np.arange(parents + 1))))
        return cls(arrays)

    def to_bytes(self) -> bytes:
        """Names, kinds and lengths in a header of text, then the arrays, each aligned to eight bytes."""
        head, body = [], []
        for name, x in self.arrays.items():
            head.append(f"{name}:{x.dtype.str}:{len(x)}")
            raw = x.tobytes()
            body.append(raw + b"\0" * (-len(raw) % 8))
        text = ",".join(head).encode()
        text += b" " * (-(len(text) + 8) % 8)
        return len(text).to_bytes(8, "little") + text + b"".join(body)

    @classmethod
    def open(cls, source: bytes | str | os.PathLike) -> Trie:
        raw = np.frombuffer(source, np.uint8) if isinstance(source, bytes) else np.memmap(source, np.uint8, mode="r")
        size = int(raw[:8].view(np.uint64)[0])
        at, arrays = 8 + size, {}
        for item in raw[8:at].tobytes().decode().strip().split(","):
            name, kind, n = item.split(":")
            kind, n = np.dtype(kind), int(n)
            arrays[name] = raw[at : at + n * kind.itemsize].view(kind)
            at += n * kind.itemsize + (-n * kind.itemsize) % 8
        return cls(arrays)

    def child(self, level: int, parent: np.ndarray, word: np.ndarray, children: np.ndarray | None = None) -> np.ndarray:
        """Place of each ``word`` among the children of its parent (a place on ``level``), -1 for none.  With ``children``
        the words come in runs, so many for each parent; parents of -1 have no children."""
        words = self.arrays[f"word{level + 1}"]
        out = np.full(len(word), -1, dtype=np.int64)
        if not len(words) or not len(word):
            return out
        known = np.maximum(parent, 0)
        lo, end = self.pointers[level - 1].get(known), self.pointers[level - 1].get(known + 1)
        end = np.where(parent >= 0, end, lo)
        if children is not None:
            lo, end = np.repeat(lo, children), np.repeat(end, children)
        live, hi = np.flatnonzero(lo < end), end.copy()
        while len(live):  # successor of the word in its context's range
            low, high = lo[live], hi[live]
            middle = (low + high) >> 1
            less = words[middle] < word[live]
            low, high = np.where(less, middle + 1, low), np.where(less, high, middle)
            lo[live], hi[live] = low, high
            live = live[low < high]
        hit = (lo < end) & (words[np.minimum(lo, len(words) - 1)] == word)
        out[hit] = lo[hit]
        return out

    def log10(self, ids: np.ndarray, first: np.ndarray) -> np.ndarray:
        """log10 probability of each token given the two before it; ``first`` tells how many tokens precede it."""
        a = self.arrays
        out = a["book1"][a["code1"][ids]]
        # distinct pairs and triples are looked up once
        two = np.flatnonzero(first >= 1)
        if not len(two):
            return out
        key, which = np.unique((ids[two - 1].astype(np.uint64) << U64(32)) | ids[two].astype(np.uint64), return_inverse=True)
        v, w = (key >> U64(32)).astype(np.int64), (key & U64(0xFFFFFFFF)).astype(np.int64)
        place = self.child(1, v, w)
        p2 = np.where(place >= 0, a["book2"][a["code2"][np.maximum(place, 0)]] if len(a["code2"]) else 0.0, a["bbook1"][a["back1"][v]] + a["book1"][a["code1"][w]])
        pair = np.full(len(ids), -1, dtype=np.int64)
        pair[two], out[two] = place[which], p2[which]
        three = np.flatnonzero((first >= 2) & (np.concatenate(([-1], pair[:-1])) >= 0))
        if len(three):
            key, which = np.unique((pair[three - 1].astype(np.uint64) << U64(32)) | ids[three].astype(np.uint64), return_inverse=True)
            uv, w = (key >> U64(32)).astype(np.int64), (key & U64(0xFFFFFFFF)).astype(np.int64)
            place = self.child(2, uv, w)[which]
            hit = place >= 0
            out[three] += a["bbook2"][a["back2"][uv]][which]
            if hit.any():
                out[three[hit]] = a["book3"][a["code3"][place[hit]]]
        return out


def preceding(count: np.ndarray) -> np.ndarray:
    """How many tokens of the same row stand before each token."""
    return np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)


ROW = "piece long, kind int, number int, blob binary"
#: kinds of rows, in the order in which a piece needs them
TEXT, WORDS, TOTALS, SPREAD = 0, 1, 2, 3
BODY = (np.uint32, np.uint32, np.int64, bool, bool)
TRANSLATED = (np.uint64, np.uint64, *BODY)
ASKED = (np.uint64, np.uint64, np.uint32, np.uint64, np.uint8, np.uint32, np.uint32, np.uint64, np.uint32)
U32 = np.uint32


def batches_of(rows, names: list[str], kinds: list, size: int = 4 << 20):
    """Tuples whose last item is bytes, as record batches of about ``size`` bytes."""
    held, total = [], 0
    for row in rows:
        held.append(row)
        total += len(row[-1]) + 32
        if total >= size:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names)
            held, total = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), kinds)], names)


def to_pieces(rows):
    return batches_of(rows, ["piece", "kind", "number", "blob"], [pa.int64(), pa.int32(), pa.int32(), pa.binary()])


def to_buckets(rows):
    return batches_of(rows, ["bucket", "piece", "blob"], [pa.int32(), pa.int64(), pa.binary()])


def _pieces(batches):
    """(held_out, doc_id, text) -> (piece, tokens, trained, words, body): words are sorted hashes and times in training
    documents, the body holds places in them."""

    def rows():
        for batch in batches:
            _, offsets = buffers(batch.column(2))
            size = int(offsets[-1] - offsets[0])
            for i, j in groups(offsets, size // max(-(-size // PIECE_BYTES), 1) * 21 // 20 + 1):
                part = batch.slice(i, j - i)
                tokens, counts = batch_tokens(part.column(2))
                words, ids = np.unique(tokens, return_inverse=True)
                held, names = part.column(0).to_numpy(zero_copy_only=False).astype(bool), part.column(1)
                times = np.bincount(ids[np.repeat(~held, counts)], minlength=len(words))
                body = bundle(ids.astype(U32), counts.astype(U32), names.fill_null(0).to_numpy(zero_copy_only=False), names.is_null().to_numpy(zero_copy_only=False), held)
                yield int.from_bytes(os.urandom(8), "little", signed=True), len(tokens), int(times.sum()), bundle(gaps(words), times.astype(U32)), body

    return batches_of(rows(), ["piece", "tokens", "trained", "words", "body"], [pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()])


def cuts(bucket_of_each: np.ndarray, buckets: int) -> np.ndarray:
    return np.searchsorted(bucket_of_each, np.arange(buckets + 1))


def _offer(buckets: int):
    """(piece, words) -> words and times by range of their hash."""

    def rows(batches):
        for batch in batches:
            for piece, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                steps, times = unbundle(blob, np.uint64, U32)
                words = np.cumsum(steps, dtype=np.uint64)
                edges = cuts((words >> U64(32)) * U64(buckets) >> U64(32), buckets)
                for b in np.flatnonzero(np.diff(edges)):
                    i, j = edges[b], edges[b + 1]
                    yield int(b), piece, bundle(gaps(words[i:j]), times[i:j])

    return lambda batches: to_buckets(rows(batches))


def _dictionary(buckets: int):
    """Sorted by range: numbers and counts of each piece's words (0 for words of no training document), and the range's types."""

    def rows(batches):
        for (where,), table in groups_of(batches, 1):
            pieces, blobs = table.column(1).to_pylist(), table.column(2).to_pylist()
            parts = [unbundle(b, np.uint64, U32) for b in blobs]
            hashes = [np.cumsum(p[0], dtype=np.uint64) for p in parts]
            words, of = np.unique(np.concatenate(hashes), return_inverse=True)
            count = np.bincount(of, weights=np.concatenate([p[1] for p in parts])).astype(np.int64)
            rank = np.empty(len(words), dtype=np.int64)
            rank[np.argsort(-count, kind="stable")] = np.arange(len(words))
            number = np.where(count > 0, 1 + rank * buckets + where, 0).astype(np.uint64)
            at = 0
            for piece, h in zip(pieces, hashes):
                own = of[at : at + len(h)]
                yield piece, WORDS, where, bundle(number[own], count[own].astype(np.uint64))
                at += len(h)
            yield where, TOTALS, int((count > 0).sum()), b""

    return lambda batches: to_pieces(rows(batches))


def rows_of(batches):
    for batch in batches:
        for k in range(batch.num_rows):
            yield tuple(c[k].as_py() for c in batch.columns)


def pieces_of(batches):
    """Sorted by piece, kind and number: (piece, rows of the piece)."""
    current, held = None, []
    for row in rows_of(batches):
        if held and row[0] != current:
            yield current, held
            held = []
        current = row[0]
        held.append(row)
    if held:
        yield current, held


def _translate(batches):
    """Bodies and the dictionary's answers of each piece -> its texts in the corpus's numbers, sorted, with counts."""

    def rows():
        for piece, group in pieces_of(batches):
            yield from (row for row in group if row[1] == TOTALS)
            texts = [row for row in group if row[1] == TEXT]
            if not texts:
                continue
            ids, *body = unbundle(texts[0][3], *BODY)
            parts = [unbundle(row[3], np.uint64, np.uint64) for row in group if row[1] == WORDS]
            numbers, first, where = np.unique(np.concatenate([p[0] for p in parts]), return_index=True, return_inverse=True)
            counts = np.concatenate([p[1] for p in parts])[first]
            yield piece, TEXT, 0, bundle(gaps(numbers), counts, where.astype(U32)[ids], *body)

    return to_pieces(rows())


def shard_of(key: np.ndarray, buckets: int) -> np.ndarray:
    return ((mix(key.copy()) >> U64(32)) * U64(buckets) >> U64(32)).astype(np.int64)


class Grams:
    """The distinct n-grams of a piece in the order in which shards are asked for them.

    ``word``/``word_shard``: contexts.  ``entry``: pairs, those of busy words COPIES times (``copy``); ``triple``: (place
    of the entry << 32 | word).  ``pair`` and ``third`` are each token's place among pairs and triples, -1 for none.
    """

    def __init__(self, numbers: np.ndarray, counts: np.ndarray, seq: np.ndarray, lengths: np.ndarray, tokens: int, buckets: int):
        before, n = preceding(lengths), len(seq)
        self.known = (numbers > 0)[seq]
        self.hot = counts >= max(1.0, HOT * tokens)
        busy = counts >= max(1.0, BUSY * tokens)
        wide = seq.astype(np.uint64)
        two = np.flatnonzero((before >= 1) & self.known & np.concatenate(([False], self.known[:-1]))[:n])
        self.pairs, which = np.unique((wide[two - 1] << U64(32)) | wide[two], return_inverse=True)
        v, w = (self.pairs >> U64(32)).astype(np.int64), (self.pairs & U64(0xFFFFFFFF)).astype(np.int64)
        self.pair = np.full(n, -1, dtype=np.int32)
        self.pair[two] = which
        del wide, two, which
        both = busy[v] & busy[w]
        times = np.where(both, COPIES, 1)
        self.base = np.cumsum(times) - times
        of = np.repeat(np.arange(len(v)), times)
        copy = np.arange(len(of)) - self.base[of]
        one = shard_of(numbers, buckets)
        where = one[v[of]]
        spread = np.flatnonzero(self.hot[v[of]])
        where[spread] = shard_of(numbers[v[of[spread]]] * U64(0x9E3779B97F4A7C15) + numbers[w[of[spread]]] * U64(COPIES) + copy[spread].astype(np.uint64), buckets)
        order = np.argsort(where, kind="stable")
        self.rank = np.empty(len(order), dtype=np.int64)
        self.rank[order] = np.arange(len(order))
        self.entry, self.copy, self.entry_shard, self.both = of[order], copy[order].astype(np.uint8), where[order], both
        three = np.flatnonzero((before >= 2) & self.known & (np.concatenate(([-1], self.pair[:-1]))[:n] >= 0))
        p = self.pair[three - 1]
        at = self.base[p] + np.where(both[p], (mix(numbers[seq[three]].copy()) % U64(COPIES)).astype(np.int64), 0)
        self.triples, which = np.unique((self.rank[at].astype(np.uint64) << U64(32)) | seq[three].astype(np.uint64), return_inverse=True)
        self.third = np.full(n, -1, dtype=np.int32)
        self.third[three] = which
        del p, at, three, which
        cold = np.flatnonzero(~self.hot & (numbers > 0)).astype(np.uint64)
        held = (where[order].astype(np.uint64) << U64(32)) | v[of[order]].astype(np.uint64)
        words = np.unique(np.concatenate([(one.astype(np.uint64)[cold.astype(np.int64)] << U64(32)) | cold, held]))
        self.word, self.word_shard = (words & U64(0xFFFFFFFF)).astype(np.int64), (words >> U64(32)).astype(np.int64)
        self.children1 = np.diff(np.append(np.searchsorted(held, words), len(held)))
        self.parent = (self.triples >> U64(32)).astype(np.int64)
        self.children2 = np.bincount(self.parent, minlength=len(order))


def read_text(blob: bytes) -> list[np.ndarray]:
    steps, counts, seq, lengths, *rest = unbundle(blob, *TRANSLATED)
    return [np.cumsum(steps, dtype=np.uint64), counts.astype(np.int64), seq, lengths.astype(np.int64), *rest]


def _ask(tokens: int, buckets: int):
    """(piece, kind, number, blob): the n-grams of each piece by shard."""

    def rows(batches):
        for piece, kind, _, blob in rows_of(batches):
            numbers, counts, seq, lengths, _, _, held = read_text(blob)
            g = Grams(numbers, counts, seq, lengths, tokens, buckets)
            trains = np.repeat(~held, lengths)
            times = lambda place, size: np.bincount(place[trains & (place >= 0)], minlength=size).astype(U32)
            n2, n3 = times(g.pair, len(g.pairs))[g.entry], times(g.third, len(g.triples))
            w2 = numbers[(g.pairs & U64(0xFFFFFFFF)).astype(np.int64)][g.entry]
            w3 = numbers[(g.triples & U64(0xFFFFFFFF)).astype(np.int64)]
            total = np.where(g.hot, counts, 0)[g.word].astype(np.uint64)
            edges = [cuts(x, buckets) for x in (g.word_shard, g.entry_shard, g.entry_shard[g.parent])]
            for b in np.flatnonzero(np.diff(edges[0])):
                x, y, z = (slice(e[b], e[b + 1]) for e in edges)
                yield int(b), piece, bundle(gaps(numbers[g.word[x]]), total[x], g.children1[x].astype(U32), w2[y], g.copy[y], n2[y], g.children2[y].astype(U32), w3[z], n3[z])

    return lambda batches: to_buckets(rows(batches))


def codes_of(values: np.ndarray) -> np.ndarray:
    """Steps below 1 on a logarithmic scale; NONE for zero."""
    with np.errstate(divide="ignore"):
        steps = np.round(-np.log10(values) * STEPS)
    return np.where(values > 0, np.clip(steps, 0, NONE - 1), NONE).astype(np.uint8)


DECODED = np.append(10.0 ** (-np.arange(NONE) / STEPS), 0.0)


class Shard:
    """The trie of one shard, from what all pieces sent."""

    def __init__(self, asked: list[list[np.ndarray]], coded: bool):
        words, self.word_of = np.unique(np.concatenate([a[0] for a in asked]), return_inverse=True)
        total = np.zeros(len(words), dtype=np.int64)
        np.maximum.at(total, self.word_of, np.concatenate([a[1] for a in asked]).astype(np.int64))
        parent = np.repeat(self.word_of, np.concatenate([a[2] for a in asked]))
        second = np.concatenate([a[3] for a in asked]) * U64(COPIES) + np.concatenate([a[4] for a in asked])
        word2, count2, first, place = self.level(parent, second, np.concatenate([a[5] for a in asked]))
        parent = np.repeat(place, np.concatenate([a[6] for a in asked]))
        word3, count3, above, _ = self.level(parent, np.concatenate([a[7] for a in asked]), np.concatenate([a[8] for a in asked]))
        own = word2 % U64(COPIES) == 0
        self.words, self.hot, self.followers = words, total > 0, np.bincount(first[own], minlength=len(words))
        # all that follows a cold word is here, and every training token but an end has a follower
        total = np.where(self.hot, total, np.bincount(first[own], weights=count2[own], minlength=len(words)))
        values = {
            "own2": (count2 - DISCOUNT) / total[first], "own3": (count3 - DISCOUNT) / count2[above],
            "left1": DISCOUNT * self.followers / np.maximum(total, 1), "left2": DISCOUNT * np.bincount(above, minlength=len(word2)) / np.maximum(count2, 1),
        }
        arrays = {"word2": word2, "word3": word3} | {k: codes_of(x) if coded else x for k, x in values.items()}
        for k, child, size in ((1, first, len(words)), (2, above, len(word2))):
            arrays |= zip((f"p{k}a", f"p{k}b", f"p{k}c"), EliasFano.encode(np.searchsorted(child, np.arange(size + 1))))
        self.trie = Trie.open(Trie(arrays).to_bytes())
        self.none = NONE if coded else 0.0

    @staticmethod
    def level(parent: np.ndarray, word: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(words, counts, parents) of the n-grams that occur in training documents, in order, and the place of each one given, -1 for none."""
        live = np.flatnonzero((n > 0) & (parent >= 0))
        order = live[np.lexsort((word[live], parent[live]))]
        p, w = parent[order], word[order]
        new = np.concatenate(([True], (p[1:] != p[:-1]) | (w[1:] != w[:-1]))) if len(p) else np.zeros(0, dtype=bool)
        first = np.flatnonzero(new)
        count = np.add.reduceat(n[order].astype(np.int64), first) if len(first) else np.zeros(0, np.int64)
        place = np.full(len(parent), -1, dtype=np.int64)
        place[order] = np.cumsum(new) - 1
        return w[first], count, p[first], place

    def answers(self, asked: list[list[np.ndarray]]):
        """For each piece the codes of its words' back-offs, of its pairs and their back-offs, and of its triples."""
        at, a = 0, self.trie.arrays
        take = lambda name, place: np.where(place >= 0, a[name][place], self.none).astype(a[name].dtype) if len(a[name]) else np.full(len(place), self.none, a[name].dtype)
        for words, _, children1, w2, copy, _, children2, w3, _ in asked:
            one = self.word_of[at : at + len(words)]
            at += len(words)
            two = self.trie.child(1, one, w2 * U64(COPIES) + copy, children1)
            yield take("left1", one), take("own2", two), take("left2", two), take("own3", self.trie.child(2, two, w3, children2))


def _answer(coded: bool):
    """Sorted by shard: the answers to each piece, and the followers of hot words that lie here."""

    def rows(batches):
        for (where,), table in groups_of(batches, 1):
            pieces = table.column(1).to_pylist()
            asked = [unbundle(b, *ASKED) for b in table.column(2).to_pylist()]
            for a in asked:
                a[0] = np.cumsum(a[0], dtype=np.uint64)
            shard = Shard(asked, coded)
            for piece, answer in zip(pieces, shard.answers(asked)):
                yield piece, WORDS, where, bundle(*answer)
            if shard.hot.any():
                yield where, SPREAD, 0, bundle(shard.words[shard.hot], shard.followers[shard.hot])

    return lambda batches: to_pieces(rows(batches))


def _followers(batches):
    for batch in batches:
        for blob in batch.column(0).to_pylist():
            words, n = unbundle(blob, np.uint64, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(words.astype(np.int64)), pa.array(n)], ["word", "n"])


def _score(model: dict):
    """Sorted by piece, kind and number: scores of the piece's texts."""

    def score(batches):
        tokens, types, buckets = model["tokens"], model["types"], model["buckets"]
        kind, value = (np.uint8, DECODED.__getitem__) if model["coded"] else (np.float64, lambda x: x)
        for _, group in pieces_of(batches):
            numbers, counts, seq, lengths, names, null, held = read_text(group[0][3])
            parts = [unbundle(row[3], *[kind] * 4) for row in group[1:]]
            left1, own2, left2, own3 = (value(np.concatenate([p[k] for p in parts] or [np.zeros(0, kind)])) for k in range(4))
            g = Grams(numbers, counts, seq, lengths, tokens, buckets)
            left = np.ones(len(numbers))
            left[g.word] = left1
            hot = np.flatnonzero(g.hot & (numbers > 0))
            if len(hot) and len(model["hot"]):
                at = np.minimum(np.searchsorted(model["hot"], numbers[hot]), len(model["hot"]) - 1)
                left[hot] = np.where(model["hot"][at] == numbers[hot], DISCOUNT * model["followers"][at] / counts[hot], 1.0)
            p = ((counts + 1) / (tokens + types + 1))[seq]
            two = np.flatnonzero((preceding(lengths) >= 1) & np.concatenate(([False], g.known[:-1])))
            second = own2[g.rank[g.base]]
            p[two] = np.where(g.pair[two] >= 0, second[g.pair[two]], 0.0) + left[seq[two - 1]] * p[two] if len(second) else left[seq[two - 1]] * p[two]
            rest = np.bincount(g.entry, weights=left2, minlength=len(second))
            follows = np.flatnonzero((preceding(lengths) >= 2) & (np.concatenate(([-1], g.pair[:-1])) >= 0))
            above = g.pair[follows - 1]
            follows, above = follows[second[above] > 0], above[second[above] > 0]
            third = np.where(g.third[follows] >= 0, own3[g.third[follows]], 0.0) if len(own3) else 0.0
            p[follows] = third + np.clip(rest[above], 1e-12, 1) * p[follows]
            start = np.cumsum(lengths) - lengths
            total = lambda y: np.add.reduceat(y, start)
            base = total(np.log10(counts + 1)[seq]) - lengths * np.log10(tokens + types + 1)
            arrays = [pa.array(names, mask=null), pa.array(held), pa.array(lengths), pa.array(total(g.known.astype(np.int64))), pa.array(np.full(len(lengths), tokens)), pa.array(base), pa.array(total(np.log10(p)))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return score


def score_texts(docs: DataFrame, modulus: int = 7, held: int = 2, coded: bool = True) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    fold = bucket(F.col("doc_id"), modulus)
    rows = docs.select((fold == held).alias("held_out"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    pieces = materialise(map_arrow(rows, _pieces, "piece long, tokens long, trained long, words binary, body binary"), "pieces")
    sums = pieces.agg(F.sum("tokens"), F.sum("trained")).first()
    tokens, buckets = int(sums[1] or 0), 16 + int((sums[0] or 0) // SHARD_TOKENS)
    by_bucket = lambda frame: frame.repartitionById(buckets, F.col("bucket")).sortWithinPartitions("bucket")
    by_piece = lambda frame: frame.repartition("piece").sortWithinPartitions("piece", "kind", "number")
    offered = map_arrow(pieces.select("piece", "words"), _offer(buckets), "bucket int, piece long, blob binary")
    bodies = pieces.select("piece", F.lit(TEXT).alias("kind"), F.lit(0).alias("number"), F.col("body").alias("blob"))
    translated = map_arrow(by_piece(bodies.unionByName(map_arrow(by_bucket(offered), _dictionary(buckets), ROW))), _translate, ROW)
    texts = materialise(translated, "texts")
    discard(pieces)
    types = int(texts.filter(F.col("kind") == TOTALS).agg(F.sum("number")).first()[0] or 0)
    texts = texts.filter(F.col("kind") == TEXT)
    asked = map_arrow(texts, _ask(tokens, buckets), "bucket int, piece long, blob binary")
    answers = materialise(map_arrow(by_bucket(asked), _answer(coded), ROW), "answers")
    left = map_arrow(answers.filter(F.col("kind") == SPREAD).select("blob"), _followers, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()  # at most 1 / HOT
    left.sort()
    model = {"tokens": tokens, "types": types, "buckets": buckets, "coded": coded, "hot": np.array([r[0] for r in left], np.uint64), "followers": np.array([r[1] for r in left], np.int64)}
    scored = by_piece(texts.unionByName(answers.filter(F.col("kind") == WORDS)))
    return map_arrow(scored, _score(model), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
