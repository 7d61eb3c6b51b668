"""Benchmark decontamination with an FM-index per training shard.

Words are runs of digits, letters a-z (A-Z lower-cased) and non-ASCII characters.  A window is ten consecutive words of
a benchmark item, or the whole of a shorter item; a document word inside any occurrence of a window is hit.

A shard is a few documents of one Arrow batch, about SHARD_WORDS words.  Words that no benchmark item has become
separators, and runs between separators that are shorter than the shortest window are left out, which can't lose an
occurrence.  What is left is a text over the benchmark's vocabulary: its suffixes are sorted by prefix doubling, the
Burrows-Wheeler transform goes into a wavelet matrix with rank counts for every 64 bits, all windows are searched
backward together, and occurrences are located by walking to sampled suffix positions.  Hit words are merged to spans.

The benchmark is a stated query set.  Its words are counted first; it is read in blocks of about BLOCK_WORDS words, one
at a time: the driver and a task hold a block, no more.  Each block is a pass over the documents that adds its hits to
those before, written to the shared folder between passes; a benchmark of one block takes a single pass.

Edge cases: a null or empty text has no words; items without words (or null) have no windows; a null item_id takes part
in the hits but is no entry of the list of items; repeated items or item_ids count once; an empty benchmark hits
nothing; an empty table gives an empty result; further columns are ignored by ``scan`` and kept by ``cleaned``, which
cuts hit spans out of the text and leaves out a document of which no word is left.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import map_text, materialise
from ._text import ALNUM, buffers, texts_words

WINDOW = 10
SHARD_WORDS = 1 << 18
BLOCK_WORDS = 1 << 18
SAMPLE = 16
U64 = np.uint64


class WaveletMatrix:
    """Rank and access over a sequence of small whole numbers."""

    def __init__(self, values: np.ndarray, symbols: int):
        self.levels = max(1, int(symbols - 1).bit_length())
        self.words, self.counts, self.zeros = [], [], []
        v = values
        for level in range(self.levels - 1, -1, -1):
            bit = ((v >> level) & 1).astype(bool)
            padded = np.zeros((len(v) // 64 + 1) * 64, dtype=bool)
            padded[: len(v)] = bit
            words = np.packbits(padded, bitorder="little").view(np.uint64)
            self.words.append(words)
            self.counts.append(np.concatenate(([0], np.cumsum(np.bitwise_count(words), dtype=np.int64))))
            self.zeros.append(int(len(v) - bit.sum()))
            v = np.concatenate((v[~bit], v[bit]))
        self.origin = self._trace(np.arange(symbols), np.zeros(symbols, dtype=np.int64))

    def _ones(self, level: int, i: np.ndarray) -> np.ndarray:
        w = i >> 6
        return self.counts[level][w] + np.bitwise_count(self.words[level][w] & ((U64(1) << (i & 63).astype(np.uint64)) - U64(1)))

    def _trace(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        for level in range(self.levels):
            ones = self._ones(level, i)
            i = np.where((symbol >> (self.levels - 1 - level)) & 1, self.zeros[level] + ones, i - ones)
        return i

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """Occurrences of ``symbol`` before position ``i``."""
        return self._trace(symbol, i) - self.origin[symbol]

    def access(self, i: np.ndarray) -> np.ndarray:
        symbol = np.zeros(len(i), dtype=np.int64)
        for level in range(self.levels):
            bit = (self.words[level][i >> 6] >> (i & 63).astype(np.uint64)) & U64(1)
            ones = self._ones(level, i)
            i = np.where(bit, self.zeros[level] + ones, i - ones)
            symbol = (symbol << 1) | bit.astype(np.int64)
        return symbol


def suffix_order(text: np.ndarray) -> np.ndarray:
    """Suffix array of symbols (0: separator); every separator is smaller than a word and differs from the others, the
    earlier the smaller, so that ranks are unique after as many doublings as the longest run between separators takes."""
    n = len(text)
    stop = text == 0
    key = np.where(stop, np.cumsum(stop) - 1, text + int(stop.sum())).astype(np.int64)
    rank = np.empty(n, dtype=np.int64)
    step = 1
    while True:
        order = np.argsort(key, kind="stable")
        rank[order] = np.cumsum(np.concatenate(([False], np.diff(key[order]) != 0)))
        if int(rank[order[-1]]) == n - 1:
            return order
        key = rank * (n + 1)
        key[: n - step] += rank[step:] + 1
        step *= 2


class FmIndex:
    """Count and locate over a text of symbols 1..symbols-1 with separators 0; the text ends with a separator."""

    def __init__(self, text: np.ndarray, symbols: int):
        order = suffix_order(text)
        last = text[order - 1]  # position -1 is the closing separator
        self.rows = WaveletMatrix(last, symbols)
        self.first = np.concatenate(([0], np.cumsum(np.bincount(text, minlength=symbols))))
        # sampled: every SAMPLE-th position, and all that follow a separator, so that no walk crosses one
        self.sampled = (order % SAMPLE == 0) | (last == 0)
        self.place = np.cumsum(self.sampled) - 1
        self.position = order[self.sampled]

    def search(self, windows: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows [lo, hi) of each window; ``windows`` holds symbols, the last one in the last column."""
        lo, hi = self.first[windows[:, -1]], self.first[windows[:, -1] + 1]
        for back in range(2, windows.shape[1] + 1):
            live = np.flatnonzero((lo < hi) & (length >= back))
            if not len(live):
                break
            c = windows[live, -back]
            lo[live] = self.first[c] + self.rows.rank(c, lo[live])
            hi[live] = self.first[c] + self.rows.rank(c, hi[live])
        return lo, hi

    def locate(self, rows: np.ndarray) -> np.ndarray:
        out, steps = np.full(len(rows), -1, dtype=np.int64), np.zeros(len(rows), dtype=np.int64)
        at, live = rows.copy(), np.arange(len(rows))
        while len(live):
            here = self.sampled[at[live]]
            done = live[here]
            out[done] = self.position[self.place[at[done]]] + steps[done]
            live = live[~here]
            c = self.rows.access(at[live])
            at[live] = self.first[c] + self.rows.rank(c, at[live])
            steps[live] += 1
        return out


class QuerySet:
    """Windows of a block of benchmark items over their own vocabulary."""

    def __init__(self, items: list[tuple[str | None, str | None]]):
        ids, texts = [i for i, _ in items], pa.array([t for _, t in items], pa.string())
        words, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        data, offsets = buffers(texts)
        for _, _, h, count, _, _ in texts_words(data, offsets, ALNUM):
            words.append(h)
            counts.append(count)
        words, counts = np.concatenate(words), np.concatenate(counts)
        self.vocabulary = np.unique(words)
        symbols = np.searchsorted(self.vocabulary, words) + 1
        rows, length, owner = [], [], []
        end = np.cumsum(counts)
        for k in np.flatnonzero(counts):
            own = symbols[end[k] - counts[k] : end[k]]
            size = min(WINDOW, len(own))
            for s in range(len(own) - size + 1):
                rows.append(np.concatenate((np.zeros(WINDOW - size, np.int64), own[s : s + size])))
                length.append(size)
                owner.append(k)
        self.windows = np.array(rows, dtype=np.int64).reshape(-1, WINDOW)
        self.length = np.array(length, dtype=np.int64)
        self.windows, which = np.unique(self.windows, axis=0, return_inverse=True) if rows else (self.windows, np.zeros(0, np.int64))
        which = which.reshape(-1)
        self.length = (self.windows > 0).sum(axis=1)
        # items of each distinct window
        self.items: list[list[str]] = [[] for _ in range(len(self.windows))]
        for w, k in zip(which, owner):
            if ids[k] is not None:
                self.items[w].append(ids[k])
        self.shortest = int(self.length.min()) if rows else 0

    def find(self, words: np.ndarray, count: np.ndarray, hit: np.ndarray, items: list[set[str]]) -> None:
        """Marks hit words and the items that hit, for the documents of one shard."""
        if not len(words) or not len(self.windows):
            return
        at = np.minimum(np.searchsorted(self.vocabulary, words), len(self.vocabulary) - 1)
        known = self.vocabulary[at] == words
        # runs of known words inside a document
        begin = np.zeros(len(words), dtype=bool)
        begin[(np.cumsum(count) - count)[count > 0]] = True
        fresh = known & (begin | ~np.concatenate(([False], known[:-1])))
        run = np.cumsum(fresh) - 1
        place = np.flatnonzero(known)
        size = np.bincount(run[place]) if len(place) else np.zeros(0, np.int64)
        place = place[size[run[place]] >= self.shortest] if len(place) else place
        if not len(place):
            return
        opens = np.flatnonzero(np.concatenate(([True], run[place][1:] != run[place][:-1])))
        shift = np.zeros(len(place), dtype=np.int64)
        shift[opens] = 1
        target = np.arange(len(place)) + np.cumsum(shift) - 1
        text = np.zeros(len(place) + len(opens), dtype=np.int64)
        source = np.full(len(text), -1, dtype=np.int64)
        text[target], source[target] = at[place] + 1, place
        index = FmIndex(text, len(self.vocabulary) + 1)
        lo, hi = index.search(self.windows, self.length)
        found = np.flatnonzero(lo < hi)
        if not len(found):
            return
        times = (hi - lo)[found]
        which = np.repeat(found, times)
        rows = np.arange(len(which)) - np.repeat(np.cumsum(times) - times, times) + np.repeat(lo[found], times)
        word = source[index.locate(rows)]
        edge = np.zeros(len(words) + 1, dtype=np.int64)
        np.add.at(edge, word, 1)
        np.add.at(edge, word + self.length[which], -1)
        hit |= np.cumsum(edge[:-1]) > 0
        doc = np.searchsorted(np.cumsum(count), word, side="right")
        for d, w in set(zip(doc.tolist(), which.tolist())):
            items[d].update(self.items[w])


def query_blocks(benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> Iterator[tuple[QuerySet, bool]]:
    """The benchmark as query sets of about ``block_words`` words each, read one after the other, and whether one is the
    last."""
    size = F.coalesce(F.length("text"), F.lit(0)) / 2 + 1
    items = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).distinct()
    blocks = int((items.agg(F.sum(size)).first()[0] or 0) // block_words) + 1
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks))
    for b in range(blocks):
        yield QuerySet([tuple(r) for r in items.filter(part == b).orderBy("item_id", "text").collect()]), b == blocks - 1


FOUND = "struct<words: binary, items: array<string>>"


def shard_hits(column: pa.Array, block: QuerySet, found: pa.Array):
    """For each shard of documents: first row, end row, words in each, word spans (bytes from the shard's first), hit
    words, items of each document.  ``found`` holds what earlier blocks hit: runs of words and items."""
    data, offsets = buffers(column)
    runs, names = found.field(0), found.field(1)
    held: list[tuple] = []

    def flush():
        words, count = np.concatenate([x[2] for x in held]), np.concatenate([x[3] for x in held])
        base = offsets[held[0][0]]
        starts = np.concatenate([x[4] + (offsets[x[0]] - base) for x in held])
        ends = np.concatenate([x[5] + (offsets[x[0]] - base) for x in held])
        hit, items = np.zeros(len(words), dtype=bool), [set() for _ in range(len(count))]
        first = np.cumsum(count) - count
        for d in range(len(count)):
            row = held[0][0] + d
            if runs[row].is_valid:
                for s, e in np.frombuffer(runs[row].as_py(), np.int64).reshape(-1, 2):
                    hit[first[d] + s : first[d] + e] = True
                items[d].update(names[row].as_py())
        block.find(words, count, hit, items)
        return held[0][0], held[-1][1], count, starts, ends, hit, items

    total = 0
    for group in texts_words(data, offsets, ALNUM):
        held.append(group)
        total += len(group[2])
        if total >= SHARD_WORDS:
            yield flush()
            held, total = [], 0
    if held:
        yield flush()


def spans_of(count: np.ndarray, starts: np.ndarray, ends: np.ndarray, hit: np.ndarray):
    """Merged spans of consecutive hit words: (document, first byte, end byte)."""
    doc = np.repeat(np.arange(len(count)), count)
    at = np.flatnonzero(hit)
    if not len(at):
        return
    new = np.flatnonzero(np.concatenate(([True], (np.diff(at) > 1) | (doc[at][1:] != doc[at][:-1]))))
    last = np.concatenate((new[1:] - 1, [len(at) - 1]))
    yield from zip(doc[at[new]].tolist(), starts[at[new]].tolist(), ends[at[last]].tolist())


def _mark(block: QuerySet):
    """Rows that end in a text and in what is found so far, with the hits of one more block."""

    def mark(batches):
        for batch in batches:
            words, names = [], []
            for _, _, count, _, _, hit, items in shard_hits(batch.column(batch.num_columns - 2), block, batch.column(batch.num_columns - 1)):
                runs: list[list] = [[] for _ in count]
                first = np.cumsum(count) - count
                for d, s, e in spans_of(count, np.arange(len(hit)), np.arange(len(hit)) + 1, hit):
                    runs[d] += [s - first[d], e - first[d]]
                words += [np.array(r, np.int64).tobytes() if r else None for r in runs]
                names += [sorted(x) for x in items]
            found = pa.StructArray.from_arrays([pa.array(words, pa.binary()), pa.array(names, pa.list_(pa.string()))], ["words", "items"])
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], found], batch.schema.names)

    return mark


def passes(rows: DataFrame, benchmark: DataFrame, block_words: int) -> tuple[DataFrame, QuerySet]:
    """``rows`` (its last column a text) with what all blocks but the last find, and the last block."""
    found = rows.withColumn(f"found_{uuid.uuid4().hex}", F.lit(None).cast(FOUND))
    for block, last in query_blocks(benchmark, block_words):
        if last:
            return found, block
        found = materialise(map_arrow(found, _mark(block), found.schema), "hits")


def _report(block: QuerySet):
    def scan_batches(batches):
        for batch in batches:
            data, offsets = buffers(batch.column(1))
            n_words, n_hit, names, spans = [], [], [], []
            for i, j, count, starts, ends, hit, items in shard_hits(batch.column(1), block, batch.column(2)):
                run = np.concatenate(([0], np.cumsum(hit)))
                stop = np.cumsum(count)
                n_words += count.tolist()
                n_hit += (run[stop] - run[stop - count]).tolist()
                names += [sorted(x) for x in items]
                own: list[list] = [[] for _ in range(j - i)]
                for d, s, e in spans_of(count, starts, ends, hit):
                    text = data[offsets[i + d] : offsets[i] + e]
                    points = np.cumsum((text & 0xC0) != 0x80)
                    lead = int(offsets[i] + s - offsets[i + d])
                    own[d].append({"start": int(points[lead - 1]) if lead else 0, "end": int(points[-1])})
                spans += own
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(names, pa.list_(pa.string())), pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))],
                ["doc_id", "n_words", "n_hit", "items", "spans"],
            )

    return scan_batches


def scan(docs: DataFrame, benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, n_words, n_hit, items (sorted item_ids with an occurrence), spans (merged, in characters)."""
    rows, block = passes(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), benchmark, block_words)
    schema = "doc_id long, n_words long, n_hit long, items array<string>, spans array<struct<start: long, end: long>>"
    return map_arrow(rows, _report(block), schema)


def cleaned(docs: DataFrame, benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``docs`` with every hit span cut out; a document of which no word is left goes."""
    order = [*(c for c in docs.columns if c != "text"), "text"]
    rows, block = passes(docs.select(*(docs[f"`{c}`"] for c in order)), benchmark, block_words)

    def cut(column: pa.Array, found: pa.Array):
        data, offsets = buffers(column)
        texts, keep = column.to_pylist(), np.ones(len(column), dtype=bool)
        for i, _, count, starts, ends, hit, _ in shard_hits(column, block, found):
            spans: dict[int, list] = {}
            for d, s, e in spans_of(count, starts, ends, hit):
                spans.setdefault(d, []).append((s, e))
            left = np.bincount(np.repeat(np.arange(len(count)), count), weights=~hit, minlength=len(count))
            for d, own in spans.items():
                keep[i + d] = left[d] > 0
                pieces, at = [], int(offsets[i + d])
                for s, e in own:
                    pieces.append(data[at : offsets[i] + s].tobytes())
                    at = int(offsets[i]) + e
                pieces.append(data[at : offsets[i + d + 1]].tobytes())
                texts[i + d] = b"".join(pieces).decode("utf-8")
        return pa.array(texts, column.type), keep

    return map_text(rows, cut, beside=rows.columns[-1]).select(*(f"`{c}`" for c in docs.columns))
