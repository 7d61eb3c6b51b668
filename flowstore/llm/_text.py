"""Vectorised text kernels on UTF-8 bytes: words, word hashes, word shingles.  Pure numpy over Arrow buffers.

A column of texts is cut in groups of about ``GROUP_BYTES`` (a longer document forms a group of its own), so that the
temporaries, some 60 bytes for each input byte, stay small however long a batch is.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

GROUP_BYTES = 1 << 20
SHINGLE = 5
U64 = np.uint64


def _rng(tag: int) -> np.random.Generator:
    return np.random.Generator(np.random.PCG64(tag))


def _odd(tag: int, n: int) -> np.ndarray:
    return _rng(tag).integers(0, 1 << 63, n, dtype=np.uint64) * U64(2) + U64(1)


BYTE_CODE = _rng(11).integers(0, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
BASE = int(_odd(12, 1)[0])
INVERSE = pow(BASE, -1, 1 << 64)
POSITION = _odd(13, 64)
SHORT = _odd(14, 8)

FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
#: word bytes: anything but space and \t \n \v \f \r
SPACED = np.ones(256, dtype=bool)
SPACED[[9, 10, 11, 12, 13, 32]] = False
#: word bytes after folding: digits, a-z and every byte of a non-ASCII character
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (xor-shift, multiply); works in place."""
    h ^= h >> U64(30)
    h *= U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


@cache
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    out = []
    for base in (BASE, INVERSE):
        p = np.full(size, base, dtype=np.uint64)
        p[0] = 1
        np.multiply.accumulate(p, out=p)
        out.append(p)
    return out[0], out[1]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(21, int(n).bit_length())
    return _powers(size)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets of rows) of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "").cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], dtype=np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data, offsets


def groups(offsets: np.ndarray, size: int = GROUP_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts hold about ``size`` bytes together."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + size, side="right")) - 1
        j = min(n, max(i + 1, j))
        yield i, j
        i = j


def word_spans(data: np.ndarray, rows: np.ndarray, kind: np.ndarray = SPACED) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, words in each row) of the maximal runs of word bytes; ``rows`` are offsets into ``data`` and a word
    never crosses one.  ``data`` must be folded already where that matters."""
    lo, hi = int(rows[0]), int(rows[-1])
    inside = kind[data[lo:hi]]
    first = np.empty(len(inside) + 1, dtype=bool)
    first[-1] = False
    first[:-1] = inside
    last = first[:-1].copy()
    first[1:-1] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    first = first[:-1]
    cut = rows[1:-1] - lo
    cut = cut[(cut > 0) & (cut < len(inside))]
    if len(cut):
        first[cut] |= inside[cut]
        last[cut - 1] |= inside[cut - 1]
    starts = np.flatnonzero(first) + lo
    ends = np.flatnonzero(last) + lo + 1
    return starts, ends, np.diff(np.searchsorted(starts, rows))


def word_hashes(data: np.ndarray, lo: int, hi: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each word from one running sum of byte codes times powers of an odd base."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    up, down = powers(hi - lo + 1)
    total = np.zeros(hi - lo + 1, dtype=np.uint64)
    np.cumsum(BYTE_CODE[data[lo:hi]] * up[: hi - lo], out=total[1:])
    s, e = starts - lo, ends - lo
    return mix((total[e] - total[s]) * down[s] + (ends - starts).astype(np.uint64) * SHORT[7])


def texts_words(data: np.ndarray, offsets: np.ndarray, kind: np.ndarray = SPACED) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For each group of rows: first row, end row, word hashes (A-Z lower-cased), words in each row, starts, ends."""
    for i, j in groups(offsets):
        rows = offsets[i : j + 1]
        lo, hi = int(rows[0]), int(rows[-1])
        part = FOLD[data[lo:hi]]
        starts, ends, count = word_spans(part, rows - lo, kind)
        yield i, j, word_hashes(part, 0, hi - lo, starts, ends), count, starts, ends


def shingles(words: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the five-word shingles of each row, with repeats, and their number in each row.

    A row of one to four words has one shingle, the whole sequence; a row without words has none.
    """
    begin = np.concatenate(([0], np.cumsum(count)))
    n = len(words)
    number = np.where(count >= SHINGLE, count - (SHINGLE - 1), (count > 0).astype(count.dtype))
    if not n:
        return np.zeros(0, np.uint64), number
    out = np.zeros(n, dtype=np.uint64)
    for j in range(min(SHINGLE, n)):
        out[: n - j] += words[j:] * POSITION[j]
    left = np.repeat(begin[1:], count) - np.arange(n)  # words from here to the row's end
    valid = left >= SHINGLE
    for m in range(1, SHINGLE):
        for r in np.flatnonzero(count == m):
            b = begin[r]
            out[b : b + 1] = np.sum(words[b : b + m] * POSITION[:m], keepdims=True, dtype=np.uint64) + SHORT[m : m + 1]
            valid[b] = True
    return mix(out[valid]), number


def distinct_rows(values: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct values of each row, how often each occurs, and their number in each row."""
    end = np.cumsum(number)
    sets, times, sizes = [], [], np.zeros(len(number), dtype=np.int64)
    for r in np.flatnonzero(number):
        v = np.sort(values[end[r] - number[r] : end[r]])
        at = np.flatnonzero(np.concatenate(([True], v[1:] != v[:-1])))
        sets.append(v[at])
        times.append(np.diff(np.append(at, len(v))))
        sizes[r] = len(at)
    if not sets:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), sizes
    return np.concatenate(sets), np.concatenate(times), sizes
