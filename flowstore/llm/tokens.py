"""Token counts by section: whole documents are encoded once and tokens are attributed through their offsets.

A byte-level BPE gives tokens whose bytes concatenate to the text, so token spans are running sums of token lengths.
Sections cut the same text in consecutive spans: its lines (each with the line feed that ends it), or the fields of a
record joined by line feeds.  Token spans are interval-joined to sections by binary search; a token that crosses a
boundary goes to the section of its first character (``first``), of its last (``last``), or of most of its bytes, the
earlier one if equal (``most``).  So counts of the sections always sum to the count of the document.

The vocabulary is a file given by its path, read by each worker once; nothing is trained.

Edge cases: null text or field counts as empty; an empty text has one section without tokens; repeated rows give equal
results; an empty table gives an empty result; null doc_id passes through; further columns are ignored.
"""

from __future__ import annotations

import base64
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow

RULES = ("first", "last", "most")


def default_vocabulary() -> str:
    from flowstore import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@cache
def encoding(path: str):
    """(encoder, bytes of each token)."""
    from flowstore import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    size = np.zeros(max(ranks.values()) + 1, dtype=np.int64)
    for token, rank in ranks.items():
        size[rank] = len(token)
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}), size


def token_spans(text: str, path: str) -> tuple[np.ndarray, np.ndarray]:
    """First and end byte of each token."""
    encoder, size = encoding(path)
    ends = np.cumsum(size[np.array(encoder.encode_ordinary(text), dtype=np.int64)])
    return np.concatenate(([0], ends[:-1]))[: len(ends)], ends


def attribute(starts: np.ndarray, ends: np.ndarray, sections: np.ndarray, rule: str) -> np.ndarray:
    """Tokens in each section; ``sections`` holds the first byte of each."""
    first = np.searchsorted(sections, starts, side="right") - 1
    if rule != "first":
        last = np.searchsorted(sections, ends - 1, side="right") - 1
        if rule == "last":
            first = last
        else:
            for k in np.flatnonzero(first != last):
                edges = np.concatenate(([starts[k]], sections[first[k] + 1 : last[k] + 1], [ends[k]]))
                first[k] += int(np.argmax(np.diff(edges)))
    return np.bincount(first, minlength=len(sections))


def _count(path: str, rule: str, fields: int):
    def count(batches):
        for batch in batches:
            ids, rows, place, start, end, tokens = batch.column(0), [], [], [], [], []
            parts = [c.to_pylist() for c in batch.columns[1:]]
            for r in range(batch.num_rows):
                own = [p[r] or "" for p in parts]
                text = "\n".join(own)
                data = np.frombuffer(text.encode("utf-8"), dtype=np.uint8)
                if fields > 1:
                    sections = np.concatenate(([0], np.cumsum([len(x.encode("utf-8")) + 1 for x in own])[:-1]))
                else:
                    sections = np.concatenate(([0], np.flatnonzero(data == 10) + 1))
                    if len(sections) > 1 and sections[-1] == len(data):
                        sections = sections[:-1]
                points = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))
                bounds = points[np.concatenate((sections, [len(data)]))]
                rows.append(np.full(len(sections), r))
                place.append(np.arange(len(sections)))
                start.append(bounds[:-1])
                end.append(bounds[1:])
                tokens.append(attribute(*token_spans(text, path), sections, rule))
            if rows:
                cat = lambda x: pa.array(np.concatenate(x).astype(np.int64))
                out = pa.RecordBatch.from_arrays([ids.take(cat(rows)), cat(place), cat(start), cat(end), cat(tokens)], ["doc_id", "section", "start", "end", "n_tokens"])
                for at in range(0, out.num_rows, 20000):
                    yield out.slice(at, 20000)

    return count


def count_tokens(docs: DataFrame, fields: tuple[str, ...] = ("text",), vocabulary: str | None = None, rule: str = "first") -> DataFrame:
    """doc_id, section (from 0), start, end (characters of the encoded text), n_tokens: a row for each section."""
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *[F.col(f).cast("string").alias(f"f{i}") for i, f in enumerate(fields)])
    return map_arrow(rows, _count(vocabulary or default_vocabulary(), rule, len(fields)), "doc_id long, section long, start long, end long, n_tokens long")
