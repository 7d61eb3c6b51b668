"""Exact substring deduplication: every byte covered by a 50-byte string that also starts in a document with a smaller
doc_id is removed.

Suffixes go to ranges by their leading bytes, at splitters from a sample that grows with the ranges; a range sorts its
suffixes by multikey sorting.  Which suffixes stand for the 50-byte windows is an option:

* ``every_suffix=True``: each window is the start of a suffix, and all suffixes take part.
* By default a window is represented by the one suffix that starts at its anchor, the leftmost of its 24-byte grams with
  the least hash: one byte in 14.  Equal windows have their anchor at the same offset, so the results are the same.
  Windows of a gram so frequent that it would fill a range are represented by their own suffixes again, which part
  where the text around the gram differs; so no range grows with a line that is in every document.

1. ``_offer``: every batch sends the 32-bit residues of its anchors' hashes, packed by bucket, once for each block of
   documents; ``_shared`` answers which occur in two documents.  Hits that are false only cost work.
2. ``_contexts``: every block of documents (a hash of doc_id) sends the surroundings of its shared anchors, the bytes of
   all windows that an anchor stands for, once for each distinct surrounding with its smallest and largest doc_id.  So a
   passage in a third of all documents is one entry a block.
3. ``_resolve``: a range sorts its suffixes (eight bytes a step, only what is still tied goes on), then the bytes before
   the anchor, merges equal surroundings, and finds the smallest doc_id of every window; it answers each block with runs
   of windows that a smaller document has.  Grams, or windows where those stand alone, never lie on both sides of a
   splitter: the last suffix of a range and the first of the next are unequal in what is compared, so there is no pair
   to join across a boundary.
4. ``_remove``: blocks apply the runs to their texts.

Texts are shuffled twice, packed and compressed by block, as is all else that moves; the driver gets one splitter a range
and the frequent grams, fewer than ranges.  A block holds ``block_bytes`` of text whatever the corpus: raise it with the
corpus, so that blocks and splitters stay in the hundred thousands (512 MB at 100 TB).

Edge cases: null text counts as empty; texts under 50 bytes keep everything; rows with the same doc_id don't remove
from each other; null doc_id neither removes nor is removed from; repeated rows give equal results; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import groups_of
from ._text import BYTE_CODE, GROUP_BYTES, _odd, buffers, groups, mix, powers

LENGTH = 50
GRAM = 24
LEFT = LENGTH - GRAM  # bytes that a window can hold before its anchor
WIDTH = LEFT + LENGTH
BLOCK_BYTES = 16 << 20
#: sampled suffixes a range
SAMPLE = 64
U64 = np.uint64
TAGS = _odd(91, 4)


class Anchors:
    """Anchors of a group of texts: place, row, hash, first and last window that each stands for."""

    def __init__(self, data: np.ndarray, rows: np.ndarray, every: bool = False):
        n = len(data)
        up, self.down = powers(n + 1)
        self.sums = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(BYTE_CODE[data] * up[:n], out=self.sums[1:])
        self.data, self.rows = data, rows
        empty = np.zeros(0, dtype=np.int64)
        self.at, self.row, self.hash, self.first, self.last, self.alone = empty, empty, empty.astype(np.uint64), empty, empty, empty.astype(bool)
        count = n - LENGTH + 1
        if count <= 0:
            return
        many = np.maximum(np.diff(rows) - LENGTH + 1, 0)  # windows of each row
        for_row = np.repeat(np.arange(len(many)), many)
        windows = np.arange(len(for_row)) - np.repeat(np.cumsum(many) - many, many) + rows[for_row]
        if every:
            self.at = self.first = self.last = windows
            self.row, self.hash, self.alone = for_row, self.hash_of(windows, LENGTH), np.ones(len(windows), dtype=bool)
            return
        grams = self.hash_of(np.arange(n - GRAM + 1), GRAM)
        # (32 bits of hash, place): the least is the leftmost of the least hash
        low = (grams & U64(0xFFFFFFFF00000000)) | np.arange(len(grams), dtype=np.uint64)
        span, width = low, 1
        need = LENGTH - GRAM + 1
        while width * 2 <= need:
            span = np.minimum(span[:-width], span[width:])
            width *= 2
        if width < need:
            span = np.minimum(span[: count], span[need - width : need - width + count])
        place = (span[:count] & U64(0xFFFFFFFF)).astype(np.int64)[windows]
        if not len(place):
            return
        new = np.flatnonzero(np.concatenate(([True], (place[1:] != place[:-1]) | (for_row[1:] != for_row[:-1]))))
        end = np.concatenate((new[1:], [len(place)])) - 1
        self.at, self.row, self.first, self.last = place[new], for_row[new], windows[new], windows[end]
        self.hash, self.alone = grams[self.at], np.zeros(len(new), dtype=bool)

    def hash_of(self, starts: np.ndarray, length) -> np.ndarray:
        return mix((self.sums[starts + length] - self.sums[starts]) * self.down[starts])

    def kept(self, use: np.ndarray) -> None:
        self.at, self.row, self.hash, self.first, self.last, self.alone = (x[use] for x in (self.at, self.row, self.hash, self.first, self.last, self.alone))

    def spread(self, frequent: np.ndarray) -> None:
        """Windows of anchors whose hash is among ``frequent`` stand for themselves."""
        if not len(frequent) or not len(self.at):
            return
        part = np.flatnonzero(frequent[np.minimum(np.searchsorted(frequent, self.hash), len(frequent) - 1)] == self.hash)
        count = self.last[part] - self.first[part] + 1
        of = np.repeat(part, count)
        alone = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count) + self.first[of]
        rest = np.ones(len(self.at), dtype=bool)
        rest[part] = False
        join = lambda x, y: np.concatenate((x[rest], y))
        self.at, self.row, self.first, self.last, self.hash = join(self.at, alone), join(self.row, self.row[of]), join(self.first, alone), join(self.last, alone), join(self.hash, self.hash[of])
        self.alone = np.concatenate((np.zeros(int(rest.sum()), dtype=bool), np.ones(len(of), dtype=bool)))

    def keys(self) -> np.ndarray:
        """What a range is chosen by: the window where one stands alone, else the gram at the anchor."""
        size = np.where(self.alone, LENGTH, GRAM)
        return keys_of(self.data[np.minimum(self.at[:, None] + np.arange(LENGTH), max(len(self.data) - 1, 0))], size)

    def surroundings(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(name, most, least) of each anchor's surrounding: a hash of the bytes of its windows, and how many bytes its
        first and last window hold before it."""
        most, least = self.at - self.first, self.at - self.last
        return name_of(self.hash_of(self.first, self.last + LENGTH - self.first), most, least), most, least


def keys_of(suffixes: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Rows of LENGTH bytes as strings, of which the first ``size`` bytes count."""
    return np.where(np.arange(LENGTH) < size[:, None], suffixes, 0).astype(np.uint8).view(f"S{LENGTH}").reshape(-1)


def name_of(h: np.ndarray, most: np.ndarray, least: np.ndarray) -> np.ndarray:
    return mix(h + (most * 64 + least).astype(np.uint64) * TAGS[0])


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays of equal length, byte plane by byte plane (matrices row by row), compressed."""
    n = len(arrays[0])
    parts = [x.tobytes() if x.ndim == 2 else np.ascontiguousarray(x).view(np.uint8).reshape(n, -1).T.tobytes() for x in arrays]
    return n.to_bytes(8, "little") + zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unpack(blob: bytes, *kinds) -> list[np.ndarray]:
    """The arrays again; a kind is a type, or a number of bytes for the rows of a matrix."""
    n, data, at, out = int.from_bytes(blob[:8], "little"), zstandard.ZstdDecompressor().decompress(blob[8:]), 0, []
    for kind in kinds:
        width = kind if isinstance(kind, int) else np.dtype(kind).itemsize
        part = np.frombuffer(data, np.uint8, n * width, at)
        at += n * width
        out.append(part.reshape(n, width) if isinstance(kind, int) else np.ascontiguousarray(part.reshape(width, n).T).view(kind).reshape(-1))
    return out


def steps(sorted_values: np.ndarray) -> np.ndarray:
    return np.diff(sorted_values, prepend=sorted_values[:1] * 0)


def pack_texts(batches):
    """(block, doc_id, text) -> (block, packed): the documents of a batch that go to one block."""
    for batch in batches:
        block, null = batch.column(0).to_numpy(), batch.column(1).is_null().to_numpy(zero_copy_only=False)
        ids = batch.column(1).fill_null(0).to_numpy()
        data, offsets = buffers(batch.column(2))
        size = np.diff(offsets)
        order = np.argsort(block, kind="stable")
        edges = np.flatnonzero(np.concatenate(([True], np.diff(block[order]) != 0, [True]))) if len(order) else []
        for a, b in zip(edges, edges[1:]):
            rows = order[a:b]
            text = b"".join(data[offsets[r] : offsets[r + 1]].tobytes() for r in rows)
            packed = len(rows).to_bytes(8, "little") + ids[rows].tobytes() + null[rows].tobytes() + size[rows].tobytes() + text
            blob = pa.array([len(packed).to_bytes(8, "little") + zstandard.ZstdCompressor(level=3).compress(packed)], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array([int(block[rows[0]])], pa.int32()), blob], ["block", "packed"])


def unpack_texts(blob: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(doc_ids, which are null, bytes, offsets)."""
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob[8:]), np.uint8)
    n = int(raw[:8].view(np.uint64)[0])
    ids, null, size = raw[8 : 8 + 8 * n].view(np.int64), raw[8 + 8 * n : 8 + 9 * n].astype(bool), np.frombuffer(raw[8 + 9 * n : 8 + 17 * n].tobytes(), np.int64)
    return ids, null, raw[8 + 17 * n :], np.concatenate(([0], np.cumsum(size)))


def row_groups(data: np.ndarray, offsets: np.ndarray, every: bool):
    for i, j in groups(offsets, GROUP_BYTES // 4 if every else GROUP_BYTES):
        lo = int(offsets[i])
        yield i, j, Anchors(data[lo : int(offsets[j])], offsets[i : j + 1] - lo, every)


def bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    return ((h >> U64(32)) % U64(buckets)).astype(np.int64)


def _offer(buckets: int, every: bool):
    """(block, doc_id, text) -> (bucket, packed residues, blocks, whether several documents): a value once a block."""

    def offer(batches):
        for batch in batches:
            block = batch.column(0).to_numpy()
            data, offsets = buffers(batch.column(2))
            hashes, rows = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
            for i, _, anchors in row_groups(data, offsets, every):
                hashes.append(anchors.hash)
                rows.append(anchors.row + i)
            h, row = np.concatenate(hashes), np.concatenate(rows)
            order = np.lexsort((row, h))
            h, row = h[order], row[order]
            fresh = np.concatenate(([True], (h[1:] != h[:-1]) | (row[1:] != row[:-1]))) if len(h) else np.zeros(0, bool)
            h, own = h[fresh], block[row[fresh]]
            order = np.lexsort((own, h))
            h, own = h[order], own[order]
            new = np.concatenate(([True], h[1:] != h[:-1])) if len(h) else np.zeros(0, bool)
            several = np.bincount(np.cumsum(new) - 1)[np.cumsum(new) - 1] > 1 if len(h) else new
            once = new | np.concatenate(([True], own[1:] != own[:-1])) if len(h) else new
            h, own, several = h[once], own[once].astype(np.uint32), several[once]
            bucket, h = bucket_of(h, buckets), (h & U64(0xFFFFFFFF)).astype(np.uint32)
            order = np.lexsort((h, bucket))
            h, own, several, bucket = h[order], own[order], several[order], bucket[order]
            edges = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1], [True]))) if len(h) else []
            cut = [slice(a, b) for a, b in zip(edges, edges[1:])]
            packed = [pack(steps(h[c]), own[c], several[c]) for c in cut]
            yield pa.RecordBatch.from_arrays([pa.array([int(bucket[c.start]) for c in cut], pa.int32()), pa.array(packed, pa.binary())], ["bucket", "packed"])

    return offer


def _shared(batches):
    """Sorted by bucket: the residues that two documents have, as (block, bucket, packed)."""
    for (bucket,), table in groups_of(batches, 1):
        pieces = [unpack(p, np.uint32, np.uint32, bool) for p in table.column(1).to_pylist()]
        h, own, several = np.concatenate([np.cumsum(p[0], dtype=np.uint32) for p in pieces]), *(np.concatenate([p[k] for p in pieces]) for k in (1, 2))
        order = np.lexsort((own, h))
        h, own, several = h[order], own[order], several[order]
        group = np.cumsum(np.concatenate(([False], h[1:] != h[:-1])))
        shared = (np.bincount(group) > 1) | (np.bincount(group, weights=several) > 0)
        keep = shared[group] & np.concatenate(([True], (h[1:] != h[:-1]) | (own[1:] != own[:-1])))
        h, own = h[keep], own[keep]
        order = np.argsort(own, kind="stable")
        h, own = h[order], own[order]
        edges = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1], [True]))) if len(h) else []
        cut = list(zip(edges, edges[1:]))
        yield pa.RecordBatch.from_arrays([pa.array([int(own[a]) for a, _ in cut], pa.int32()), pa.array([bucket] * len(cut), pa.int32()), pa.array([pack(steps(h[a:b])) for a, b in cut], pa.binary())], ["block", "number", "packed"])


def block_rows(batches):
    """(block, kind, number, packed) of rows sorted by block and kind, then a closing (None, ...)."""
    for batch in batches:
        for k in range(batch.num_rows):
            yield tuple(c[k].as_py() for c in batch.columns)
    yield None, 0, 0, b""


def window_bytes(data: np.ndarray, at: np.ndarray, most: np.ndarray, least: np.ndarray) -> np.ndarray:
    """Surroundings as rows of WIDTH bytes, the anchor at LEFT, zeros where no window of the anchor lies."""
    offset = np.arange(WIDTH) - LEFT
    inside = (offset >= -most[:, None]) & (offset < LENGTH - least[:, None])
    return np.where(inside, data[np.clip(at[:, None] + offset, 0, max(len(data) - 1, 0))], 0).astype(np.uint8)


def distinct_surroundings(parts: list[tuple]) -> tuple:
    """(name, low, high, most, least, text, alone), one row a name, from pieces of such."""
    name, low, high, most, least, text, alone = (np.concatenate(x) for x in zip(*parts))
    order = np.argsort(name, kind="stable")
    edge = np.flatnonzero(np.concatenate(([True], name[order][1:] != name[order][:-1])))
    first = order[edge]
    return name[first], np.minimum.reduceat(low[order], edge), np.maximum.reduceat(high[order], edge), most[first], least[first], text[first], alone[first]


def _contexts(buckets: int, splitters: np.ndarray, frequent: np.ndarray, every: bool):
    """(block, kind, number, packed): kind 0 holds shared residues, kind 1 documents.  Emits, at the end of a block, its
    distinct surroundings of shared anchors by range."""

    def emit(block: int, parts: list[tuple]):
        _, low, high, most, least, text, alone = distinct_surroundings(parts)
        where = np.searchsorted(splitters, keys_of(text[:, LEFT : LEFT + LENGTH], np.where(alone, LENGTH, GRAM)), side="right")
        order = np.argsort(where, kind="stable")
        where = where[order]
        edges = np.flatnonzero(np.concatenate(([True], where[1:] != where[:-1], [True])))
        packed = [pack(*(x[order[a:b]] for x in (low, high, most, least, text))) for a, b in zip(edges, edges[1:])]
        return pa.RecordBatch.from_arrays([pa.array(where[edges[:-1]], pa.int32()), pa.array([block] * len(packed), pa.int32()), pa.array(packed, pa.binary())], ["range", "block", "packed"])

    def contexts(batches):
        current, keys, known, parts = None, [], None, []
        for block, kind, number, packed in block_rows(batches):
            if block != current:
                if parts:
                    yield emit(current, parts)
                current, keys, known, parts = block, [], None, []
            if block is None:
                break
            if kind == 0:
                keys.append((U64(number) << U64(32)) | np.cumsum(unpack(packed, np.uint32)[0], dtype=np.uint32))
                continue
            if known is None:
                known, keys = np.sort(np.concatenate([np.zeros(0, np.uint64), *keys])), []
            if not len(known):
                continue
            ids, _, data, offsets = unpack_texts(packed)
            for i, _, anchors in row_groups(data, offsets, every):
                key = (bucket_of(anchors.hash, buckets).astype(np.uint64) << U64(32)) | (anchors.hash & U64(0xFFFFFFFF))
                anchors.kept(known[np.minimum(np.searchsorted(known, key), len(known) - 1)] == key)
                anchors.spread(frequent)
                if len(anchors.at):
                    name, most, least = anchors.surroundings()
                    doc = ids[anchors.row + i]
                    text = window_bytes(anchors.data, anchors.at, most, least)
                    parts.append(distinct_surroundings([(name, doc, doc, most.astype(np.uint8), least.astype(np.uint8), text, anchors.alone)]))
            if sum(len(part[0]) for part in parts[1:]) > 100_000:
                parts = [distinct_surroundings(parts)]

    return contexts


def multikey_order(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, group of each in that order) of rows of whole numbers, compared left to right: a step sorts by one column,
    and only rows still tied take part in the next."""
    n = len(words)
    order = np.argsort(words[:, 0], kind="stable")
    group = np.cumsum(np.concatenate(([False], words[order[1:], 0] != words[order[:-1], 0])))
    for k in range(1, words.shape[1]):
        size = np.bincount(group)
        tied = np.flatnonzero(size[group] > 1)
        if not len(tied):
            break
        rows, own = order[tied], group[tied]
        step = np.lexsort((words[rows, k], own))
        order[tied] = rows[step]
        value, own = words[order[tied], k], own[step]
        split = np.zeros(n, dtype=bool)
        split[tied[1:]] = (value[1:] != value[:-1]) & (own[1:] == own[:-1])
        split[1:] |= group[1:] != group[:-1]
        group = np.cumsum(split)
    return order, group


def as_words(rows: np.ndarray) -> np.ndarray:
    """Bytes as big-endian 64-bit numbers, padded with zeros."""
    wide = np.zeros((len(rows), -(-rows.shape[1] // 8) * 8), dtype=np.uint8)
    wide[:, : rows.shape[1]] = rows
    return wide.view(">u8").astype(np.uint64)


CHUNK_ROWS = 60_000


def names_of(text: np.ndarray, most: np.ndarray, least: np.ndarray) -> np.ndarray:
    """The name of each surrounding, from its bytes."""
    up, down = powers(WIDTH + 1)
    out = [np.zeros(0, np.uint64)]
    for a in range(0, len(text), CHUNK_ROWS):
        m, n = most[a : a + CHUNK_ROWS].astype(np.int64), least[a : a + CHUNK_ROWS].astype(np.int64)
        sums = np.zeros((len(m), WIDTH + 1), dtype=np.uint64)
        np.cumsum(BYTE_CODE[text[a : a + CHUNK_ROWS]] * up[:WIDTH], axis=1, out=sums[:, 1:])
        row = np.arange(len(m))
        out.append(name_of(mix((sums[row, LEFT + LENGTH - n] - sums[row, LEFT - m]) * down[LEFT - m]), m, n))
    return np.concatenate(out)


def smaller_windows(text: np.ndarray, most: np.ndarray, least: np.ndarray, low: np.ndarray, gram: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, offset of the anchor in the window, smallest document) of every window of the rows of some equal grams."""
    most, least = most.astype(np.int64), least.astype(np.int64)
    count = most - least + 1
    row = np.repeat(np.arange(len(text)), count)
    lead = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(least, count)
    up, down = powers(WIDTH + 1)
    sums = np.zeros((len(text), WIDTH + 1), dtype=np.uint64)
    np.cumsum(BYTE_CODE[text] * up[:WIDTH], axis=1, out=sums[:, 1:])
    start = LEFT - lead
    key = mix((sums[row, start + LENGTH] - sums[row, start]) * down[start] + lead.astype(np.uint64) * TAGS[1] + gram[row].astype(np.uint64) * TAGS[2])
    order = np.argsort(key, kind="stable")
    new = np.concatenate(([True], key[order][1:] != key[order][:-1]))
    best = np.minimum.reduceat(low[row[order]], np.flatnonzero(new))
    out = np.empty(len(row), dtype=np.int64)
    out[order] = best[np.cumsum(new) - 1]
    return row, lead, out


def _resolve(batches):
    """Sorted by range: for each block, runs of windows that a smaller document holds: (block, names, leads, documents)."""
    for _, table in groups_of(batches, 1):
        pieces = [unpack(p, np.int64, np.int64, np.uint8, np.uint8, WIDTH) for p in table.column(2).to_pylist()]
        blocks = np.repeat(table.column(1).to_numpy(), [len(p[0]) for p in pieces])
        low, high, most_of, least_of, text = (np.concatenate(x) for x in zip(*pieces))
        del pieces
        name = names_of(text, most_of, least_of)
        # the suffix from the anchor on, then the bytes before it, nearest first, then the shape
        shape = (most_of.astype(np.uint64) << U64(8)) | least_of
        words = np.concatenate((as_words(text[:, LEFT:]), as_words(np.ascontiguousarray(text[:, LEFT - 1 :: -1])), shape[:, None]), axis=1)
        order, group = multikey_order(words)
        lead_in = words[order, : GRAM // 8]
        gram = np.cumsum(np.concatenate(([False], (lead_in[1:] != lead_in[:-1]).any(axis=1))))
        del words, lead_in
        first = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
        class_row, class_gram = order[first], gram[first]
        class_low = np.minimum.reduceat(low[order], first)
        edges = np.flatnonzero(np.concatenate(([True], class_gram[1:] != class_gram[:-1], [True])))
        members = np.concatenate((first, [len(order)]))
        a = 0
        out: dict[str, list] = {k: [] for k in ("block", "name", "least", "most", "doc")}
        while a < len(first):
            b = int(edges[max(np.searchsorted(edges, a, side="right"), np.searchsorted(edges, a + CHUNK_ROWS, side="right") - 1)])
            rows = class_row[a:b]
            row, lead, doc = smaller_windows(text[rows], most_of[rows], least_of[rows], class_low[a:b], class_gram[a:b])
            # runs of equal documents over consecutive windows of a class
            new = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (doc[1:] != doc[:-1]))))
            end = np.concatenate((new[1:], [len(row)])) - 1
            of, least, most, doc = row[new], lead[new], lead[end], doc[new]
            # to every entry of the class
            per = (members[a + 1 : b + 1] - members[a:b])[of]
            entry = order[np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per) + np.repeat(members[a:b][of], per)]
            least, most, doc = (np.repeat(x, per) for x in (least, most, doc))
            use = doc < high[entry]
            for k, x in zip(out, (blocks[entry], name[entry], least, most, doc)):
                out[k].append(x[use])
            a = b
        block, name, least, most, doc = (np.concatenate(x) for x in out.values())
        order = np.argsort(block, kind="stable")
        block = block[order]
        edges = np.flatnonzero(np.concatenate(([True], block[1:] != block[:-1], [True]))) if len(block) else []
        cut = [order[x:y] for x, y in zip(edges, edges[1:])]
        data = [pack(name[c], doc[c], least[c].astype(np.uint8), most[c].astype(np.uint8)) for c in cut]
        yield pa.RecordBatch.from_arrays([pa.array(block[edges[:-1]] if len(cut) else [], pa.int32()), pa.array([0] * len(cut), pa.int32()), pa.array(data, pa.binary())], ["block", "number", "packed"])


def removal_mask(anchors: Anchors, ids: np.ndarray, first: int, table: tuple) -> np.ndarray:
    names, docs, least, most = table
    mask = np.zeros(len(anchors.data) + 1, dtype=np.int64)
    if len(anchors.at) and len(names):
        name, _, _ = anchors.surroundings()
        lo, hi = np.searchsorted(names, name, side="left"), np.searchsorted(names, name, side="right")
        count = hi - lo
        k = np.repeat(np.arange(len(name)), count)
        run = np.arange(len(k)) - np.repeat(np.cumsum(count) - count, count) + np.repeat(lo, count)
        use = docs[run] < ids[anchors.row[k] + first]
        k, run = k[use], run[use]
        mask += np.bincount(anchors.at[k] - most[run], minlength=len(mask)) - np.bincount(anchors.at[k] - least[run] + LENGTH, minlength=len(mask))
    return np.cumsum(mask[:-1]) > 0


def _remove(batches, frequent: np.ndarray, every: bool):
    """(block, kind, number, packed): kind 0 holds runs, kind 1 documents."""
    current, held, table = None, [], None
    for block, kind, _, packed in block_rows(batches):
        if block != current:
            current, held, table = block, [], None
        if block is None:
            break
        if kind == 0:
            held.append(packed)
            continue
        if table is None:
            pieces = [unpack(p, np.uint64, np.int64, np.uint8, np.uint8) for p in held]
            table = [np.concatenate([np.zeros(0, t), *(p[k] for p in pieces)]) for k, t in enumerate((np.uint64, np.int64, np.uint8, np.uint8))]
            order = np.argsort(table[0], kind="stable")
            table, held = tuple(x[order].astype(np.int64) if k > 1 else x[order] for k, x in enumerate(table)), []
        ids, null, data, offsets = unpack_texts(packed)
        compare = np.where(null, np.iinfo(np.int64).min, ids)
        size, gone, spans, digest = [], [], [], []
        for i, j, anchors in row_groups(data, offsets, every):
            anchors.spread(frequent)
            mask = removal_mask(anchors, compare, i, table)
            rows = anchors.rows
            rise = mask & ~np.concatenate(([False], mask[:-1]))
            edge = rows[:-1][np.diff(rows) > 0]
            rise[edge] = mask[edge]
            for values, total in ((mask, gone), (rise, spans)):
                run = np.concatenate(([0], np.cumsum(values)))
                total += np.diff(run[rows]).tolist()
            size += np.diff(rows).tolist()
            for r in range(j - i):
                own = anchors.data[rows[r] : rows[r + 1]]
                if gone[i + r]:
                    own = own[~mask[rows[r] : rows[r + 1]]]
                digest.append(hashlib.sha256(own.tobytes()).hexdigest())
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64(), mask=null), pa.array(size, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, pa.int64()), pa.array(digest)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _sample(rate: float, frequent: np.ndarray | None, every: bool):
    """(doc_id, text) -> the keys of a share of the anchors, or their grams where the frequent ones aren't known yet."""

    def sample(batches):
        for batch in batches:
            ids = batch.column(0).fill_null(0).to_numpy().astype(np.uint64)
            data, offsets = buffers(batch.column(1))
            for i, _, anchors in row_groups(data, offsets, every):
                if frequent is not None:
                    anchors.spread(frequent)
                # by document and place, so that no gram is left out everywhere
                anchors.kept(mix(ids[anchors.row + i] * TAGS[3] + anchors.at.astype(np.uint64)) < U64(min(int(rate * 2.0**64), 2**64 - 1)))
                found = anchors.keys() if frequent is not None else keys_of(anchors.data[anchors.at[:, None] + np.minimum(np.arange(LENGTH), GRAM - 1)], np.full(len(anchors.at), GRAM))
                yield pa.RecordBatch.from_arrays([pa.array(found.tolist(), pa.binary()), pa.array(anchors.hash.view(np.int64))], ["key", "hash"])

    return sample


def _each(step: int):
    """Every ``step``-th key of a sorted partition."""

    def pick(batches):
        seen = 0
        for batch in batches:
            keys = batch.column(0)
            yield pa.RecordBatch.from_arrays([keys.take(pa.array(np.arange((-seen - 1) % step, len(keys), step)))], ["key"])
            seen += len(keys)

    return pick


def sampled_splitters(rows: DataFrame, suffixes: float, ranges: int, every: bool) -> tuple[np.ndarray, np.ndarray]:
    """(splitters, hashes of frequent grams).  The sample holds about SAMPLE suffixes a range and stays on the executors;
    a gram is frequent if it would fill a range."""
    rate = min(1.0, SAMPLE * ranges / max(suffixes, 1))
    share = min(1.0, rate * 16)  # of documents, and of the anchors in them
    few = rows.filter(F.shiftrightunsigned(F.xxhash64(F.lit(31), "doc_id"), 12) / F.lit(float(1 << 52)) < share).select("doc_id", "text")
    sampled = lambda frequent: map_arrow(few, _sample(rate / share, frequent, every), "key binary, hash long")
    frequent = np.zeros(0, np.uint64)
    if not every:
        most = sampled(None).groupBy("hash").count().filter(F.col("count") >= 2 * SAMPLE).select("hash").collect()  # fewer than ranges
        frequent = np.sort(np.array([r[0] for r in most], np.int64).view(np.uint64))
    keys = sampled(frequent).select("key")
    parts = 1 + SAMPLE * ranges // 1_000_000
    picked = map_arrow(keys.repartitionByRange(parts, "key").sortWithinPartitions("key"), _each(SAMPLE), "key binary").collect()  # one a range
    return np.unique(np.array([bytes(r[0]) for r in picked], dtype=f"S{LENGTH}")), frequent


def deduplicate(docs: DataFrame, block_bytes: int = BLOCK_BYTES, every_suffix: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = int(total // block_bytes) + 8
    ranges = 4 * blocks
    splitters, frequent = sampled_splitters(rows, total if every_suffix else total / 14, ranges, every_suffix)
    ranges = len(splitters) + 1
    # a null doc_id takes no part, so its block is any
    number = F.when(F.col("doc_id").isNull(), F.monotonically_increasing_id()).otherwise(F.xxhash64("doc_id"))
    placed = rows.withColumn("block", F.pmod(number, F.lit(blocks)).cast("int"))
    with_id = placed.filter("doc_id IS NOT NULL")
    offered = map_arrow(with_id.select("block", "doc_id", "text"), _offer(blocks, every_suffix), "bucket int, packed binary")
    shared = map_arrow(offered.repartitionById(blocks, F.col("bucket")).sortWithinPartitions("bucket"), _shared, "block int, number int, packed binary")

    def beside(packed: DataFrame, texts: DataFrame) -> DataFrame:
        texts = map_arrow(texts.select("block", "doc_id", "text"), pack_texts, "block int, packed binary")
        both = packed.select("block", F.lit(0).alias("kind"), "number", "packed").unionByName(texts.select("block", F.lit(1).alias("kind"), F.lit(0).alias("number"), "packed"))
        return both.repartitionById(blocks, F.col("block")).sortWithinPartitions("block", "kind")

    entries = map_arrow(beside(shared, with_id), _contexts(blocks, splitters, frequent, every_suffix), "range int, block int, packed binary")
    runs = map_arrow(entries.repartitionById(ranges, F.col("range")).sortWithinPartitions("range"), _resolve, "block int, number int, packed binary")
    return map_arrow(beside(runs, placed), lambda batches: _remove(batches, frequent, every_suffix), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
