"""Personal data: plain detectors, and the same detectors on a deobfuscated text whose spans are mapped back.

Deobfuscation is a chain of transducers.  Each rewrites parts of the text and keeps, for every character it puts out,
the range of source characters it came from; so a span found in the last text is a span of the source:

1. ``fold``: look-alike letters of other scripts, compatibility forms (full width, mathematical), digits of other
   scripts, special at signs and full stops become ASCII; zero-width characters go.
2. ``disguises``: "[at]", "(dot)", character entities and the like, and "name at host dot tld" written out, become @ and full
   stops. Without a spelled full stop the name must look like an identifier ("j.doe at host.tld", "j.doe @ host.tld").
3. ``spelled``: runs of three or more spelled digits (English, German, French, Spanish), with "plus" before, "dot"
   between, "double" and "triple", become digits.
4. ``lettered``: O, o, l and I inside long runs of digits become 0 and 1.

A detection counts as added if its source reads otherwise and it overlaps no plain span of its kind; plain spans
always stay.  Texts are first screened by linear-time expressions over whole Arrow columns, so that only those that can
hold something reach the detectors.

Edge cases: null text counts as empty (and stays null in ``redacted``); empty texts have no spans; repeated rows give
equal results; an empty table gives an empty result; null doc_id passes through; further columns are ignored by
``scan`` and kept by ``redacted``.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import map_arrow
from ._common import map_text

KINDS = ("email", "ip", "card", "phone")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
ADDRESS = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")

# Letters of other scripts that look like the ASCII letter after them.
LOOK_ALIKES = {
    "Cyrillic": "аaвbсcԁdеeһhіiјjкkӏlмmнhоoрpԛqѕsтtуyхxԝwАAВBСCЕEНHІIЈJКKМMОOРPЅSТTУYХXԜW",
    "Greek": "αaεeιiκkνvοoρpτtυuχxωwΑAΒBΕEΖZΗHΙIΚKΜMΝNΟOΡPΤTΥYΧX",
    "Armenian and Latin": "օoսuհhցgոnւlıiɡgʏyᴏo",
}
# Other at signs and full stops, and characters without width.
AT_SIGNS = "\uff20\ufe6b"
FULL_STOPS = "\uff0e\u3002\uff61\u2024\u2027\ufe52"
PLUS_SIGNS = "\uff0b\ufe62\u207a"
DASHES = "\u2010\u2011\u2012\u2013\u2014\u2015\u2212\uff0d\ufe63"
NO_WIDTH = "\u00ad\u200b\u200c\u200d\u2060\ufeff"
# Digits as words.
DIGIT_WORDS = {
    "en": "zero one two three four five six seven eight nine",
    "de": "null eins zwei drei vier fünf sechs sieben acht neun",
    "fr": "zéro un deux trois quatre cinq six sept huit neuf",
    "es": "cero uno dos tres cuatro cinco seis siete ocho nueve",
}
# Words that no host name after a spelled "at" starts with.
NO_HOST = frozenset("a an the this that these those my your his her our their its all any some least last first once".split())

SPELLED = {w: str(k) for words in DIGIT_WORDS.values() for k, w in enumerate(words.split())} | {"oh": "0"}
NUMBER = "(?:" + "|".join(sorted(SPELLED, key=len, reverse=True)) + ")"
ITEM = rf"(?:(?:\b(?:double|triple)\s+)?\b{NUMBER}\b|[0-9]+)"
RUN = re.compile(rf"(?:\bplus\b[\s-]*|\+\s*)?{ITEM}(?:(?:\s+(?:dot|point|punkt|punto)\s+|[\s.()-]+){ITEM})+", re.I)
PIECE = re.compile(rf"\b(?:double|triple)\b|\b{NUMBER}\b|\bplus\b|\b(?:dot|point|punkt|punto)\b|[0-9]+|\.|\+", re.I)
BRACKET_AT = re.compile(r"\s*[\[({<]\s*(?:at|@|arroba|ät)\s*[\])}>]\s*", re.I)
BRACKET_DOT = re.compile(r"\s*[\[({<]\s*(?:dot|\.|point|punkt|punto)\s*[\])}>]\s*", re.I)
LABEL = r"[A-Za-z0-9-]+"
STOP = r"(?:\s+dot\s+|[_*]dot[_*]|\.)"
WRITTEN = re.compile(rf"\b([A-Za-z0-9_%+-]+?(?:{STOP}[A-Za-z0-9_%+-]+?)*)(?:\s+at\s+|[_*]at[_*]|\s*@\s*)({LABEL}(?:{STOP}{LABEL})+)", re.I)
DOT_WORD = re.compile(r"\s+dot\s+|[_*]dot[_*]", re.I)
#: a local part that no plain word is: a digit, full stop or sign inside
IDENTIFIER = re.compile(r"[A-Za-z0-9]*[0-9._%+-][A-Za-z0-9._%+-]*")
ENTITIES = (re.compile(r"&(?:#0*64|#[xX]0*40|commat);"), re.compile(r"&(?:#0*46|#[xX]0*2[eE]|period);"))
#: digits in which letters stand for 0 and 1
LETTERED = re.compile(r"(?<![A-Za-z0-9])\+?[0-9OolI](?:[ ().-]{0,2}[0-9OolI]){7,22}(?![A-Za-z0-9])")
LETTER_DIGITS = {"O": "0", "o": "0", "l": "1", "I": "1"}
#: screens over whole columns (linear time)
SCREEN = {
    "email": "@",
    "ip": r"[0-9]\.[0-9]+\.[0-9]+\.[0-9]",
    "card": r"[0-9](?:[ -]?[0-9]){12}",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
#: white space of Python's expressions in those of Arrow
WHITE = r"[\s\x0b\x1c-\x1f\x{85}\pZ]"
#: What a text must match for a transducer behind ``fold`` to be the first that changes it: a numeral, white space or
#: signs, digits and the words that a run may hold, three times; a bracketed sign; a full stop written as a word; space
#: around an at sign; an entity; "at" or "dot" between signs; an identifier before "at" and a host behind it.
SCREEN_WORDS = rf"(?i){NUMBER}(?:(?:{WHITE}|[0-9.()-]|dot|point|punkt|punto|double|triple)+{NUMBER}){{2}}|[\[({{<]{WHITE}*(?:at|@|arroba|ät|dot|\.|point|punkt|punto){WHITE}*[\])}}>]|{WHITE}dot{WHITE}|{WHITE}@|@{WHITE}|&(?:#|commat|period)|[_*](?:at|dot)[_*]|[0-9._%+-][a-z0-9]*{WHITE}+at{WHITE}+[a-z0-9-]+\."
#: For ``lettered`` both must match: eight characters of a number, and two digits in a row before or behind a letter.
#: A run has two digits a letter at least, so with eight characters some digits are not alone between letters.
SCREEN_LETTERED = (r"[0-9OolI](?:[ ().-]{0,2}[0-9OolI]){7}", r"[0-9][ ().-]{0,2}[0-9][ ().-]{0,2}[OolI]|[OolI][ ().-]{0,2}[0-9][ ().-]{0,2}[0-9]")


@cache
def folding() -> dict[int, str | None]:
    table: dict[int, str | None] = {}
    for c in range(0xA0, 0x20000):
        ch = chr(c)
        digit = unicodedata.decimal(ch, None)
        if digit is not None:
            table[c] = str(digit)
            continue
        plain = unicodedata.normalize("NFKC", ch)
        if len(plain) == 1 and plain != ch and plain.isascii() and plain.isalnum():
            table[c] = plain
    for pairs in LOOK_ALIKES.values():
        table |= {ord(a): b for a, b in zip(pairs[::2], pairs[1::2])}
    for signs, plain in ((AT_SIGNS, "@"), (FULL_STOPS, "."), (PLUS_SIGNS, "+"), (DASHES, "-")):
        table |= {ord(c): plain for c in signs}
    return table | {ord(c): None for c in NO_WIDTH}


@cache
def odd_characters() -> np.ndarray:
    """For each code point, whether ``fold`` changes it."""
    odd = np.zeros(0x110000, dtype=bool)
    odd[list(folding())] = True
    return odd


def odd_places(text: str) -> np.ndarray:
    return np.flatnonzero(odd_characters()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)])


def emails(text: str) -> list[tuple[int, int]]:
    """Around each at sign: the run of local characters before it (after the last match) and a dotted name behind it."""
    found, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            found.append((start, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    return found


def addresses(text: str) -> list[tuple[int, int]]:
    small = lambda part: len(p := part.lstrip("0")) < 3 or len(p) == 3 and p <= "255"
    return [m.span() for m in ADDRESS.finditer(text) if all(map(small, m[0].split(".")))]


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else 2 * d - 9 * (d > 4)
    return total % 10 == 0


def cards(text: str) -> list[tuple[int, int]]:
    found = []
    for m in CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 13 <= len(digits) <= 19 and luhn(digits):
            found.append(m.span())
    return found


def phones(text: str) -> list[tuple[int, int]]:
    return [m.span() for m in PHONE.finditer(text) if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15]


DETECTORS = dict(zip(KINDS, (emails, addresses, cards, phones)))


class Traced:
    """A text in which every character knows its range in the source."""

    def __init__(self, text: str):
        self.text = text
        self.start = np.arange(len(text))
        self.end = self.start + 1

    def rewrite(self, edits: list[tuple[int, int, str]]) -> None:
        """Replace disjoint ranges, in order; what is put in comes from the whole range."""
        if not edits:
            return
        text, start, end, at = [], [], [], 0
        for a, b, put in edits:
            text += [self.text[at:a], put]
            start += [self.start[at:a], np.full(len(put), self.start[a])]
            end += [self.end[at:a], np.full(len(put), self.end[b - 1])]
            at = b
        self.text = "".join([*text, self.text[at:]])
        self.start, self.end = np.concatenate([*start, self.start[at:]]), np.concatenate([*end, self.end[at:]])


def fold(traced: Traced) -> None:
    table = folding()
    traced.rewrite([(k, k + 1, table[ord(traced.text[k])] or "") for k in odd_places(traced.text).tolist()])


def disguises(traced: Traced) -> None:
    for pattern, put in ((ENTITIES[0], "@"), (ENTITIES[1], "."), (BRACKET_AT, "@"), (BRACKET_DOT, ".")):
        traced.rewrite([(*m.span(), put) for m in pattern.finditer(traced.text)])
    edits = []
    for m in WRITTEN.finditer(traced.text):
        host = DOT_WORD.sub(".", m[2])
        plain = f"{DOT_WORD.sub('.', m[1])}@{host}"
        if plain == m[0] or not re.search(r"[A-Za-z]{2,}$", host):
            continue
        named = IDENTIFIER.fullmatch(m[1])
        if "@" in m[0]:  # white space around the sign, or a spelled full stop
            if not named and not DOT_WORD.search(m[0]):
                continue
        elif host.split(".")[0].lower() in NO_HOST or not (DOT_WORD.search(m[2]) or named and "_at_" not in m[0]):
            continue
        edits.append((*m.span(), plain))
    traced.rewrite(edits)


def spelled(traced: Traced) -> None:
    edits = []
    for m in RUN.finditer(traced.text):
        pieces = [p.lower() for p in PIECE.findall(m[0])]
        if sum(p in SPELLED for p in pieces) >= 3:
            put, times = [], 1
            for p in pieces:
                if p in ("double", "triple"):
                    times = 2 if p == "double" else 3
                    continue
                put.append(times * SPELLED[p] if p in SPELLED else "+" if p in ("plus", "+") else p if p.isdigit() else ".")
                times = 1
            edits.append((*m.span(), "".join(put)))
    traced.rewrite(edits)


def lettered(traced: Traced) -> None:
    edits = []
    for m in LETTERED.finditer(traced.text):
        letters = sum(c in LETTER_DIGITS for c in m[0])
        if 0 < letters <= sum(c.isdigit() for c in m[0]) // 2:
            edits += [(m.start() + k, m.start() + k + 1, LETTER_DIGITS[c]) for k, c in enumerate(m[0]) if c in LETTER_DIGITS]
    traced.rewrite(edits)


def plain_spans(text: str, kinds=KINDS) -> dict[str, list[tuple[int, int]]]:
    return {kind: DETECTORS[kind](text) if kind in kinds else [] for kind in KINDS}


def added_spans(text: str, plain: dict[str, list[tuple[int, int]]]) -> dict[str, list[tuple[int, int]]]:
    traced = Traced(text)
    for step in (fold, disguises, spelled, lettered):
        step(traced)
    added: dict[str, list[tuple[int, int]]] = {kind: [] for kind in KINDS}
    if traced.text == text:
        return added
    for kind, detect in DETECTORS.items():
        for a, b in detect(traced.text):
            s, e = int(traced.start[a]), int(traced.end[b - 1])
            if text[s:e] != traced.text[a:b] and not any(s < y and x < e for x, y in plain[kind] + added[kind]):
                added[kind].append((s, e))
    return added


def screened(column: pa.Array):
    """(row, text, plain spans, added spans) for the rows that may hold anything."""
    column = pc.fill_null(column.cast(pa.large_string()), "")
    matches = lambda pattern: pc.match_substring_regex(column, pattern).to_numpy(zero_copy_only=False)
    may = {kind: matches(pattern) for kind, pattern in SCREEN.items()}
    ascii_only = pc.string_is_ascii(column).to_numpy(zero_copy_only=False)
    words = matches(SCREEN_WORDS) | matches(SCREEN_LETTERED[0]) & matches(SCREEN_LETTERED[1])
    for r in np.flatnonzero(np.logical_or.reduce([*may.values(), words, ~ascii_only])):
        text = column[int(r)].as_py()
        plain = plain_spans(text, [k for k in KINDS if may[k][r]])
        if words[r] or not ascii_only[r] and len(odd_places(text)):
            added = added_spans(text, plain)
        else:
            added = {kind: [] for kind in KINDS}
        yield int(r), text, plain, added


def joined(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{kind}:{s}:{e}" for kind in KINDS for s, e in sorted(spans[kind]))


def _report(batches):
    nothing = hashlib.sha256(b"").hexdigest()
    for batch in batches:
        n = batch.num_rows
        counts, digest, spans, extra = np.zeros((len(KINDS), n), dtype=np.int64), [nothing] * n, [""] * n, np.zeros(n, dtype=np.int64)
        for r, _, plain, added in screened(batch.column(1)):
            counts[:, r] = [len(plain[kind]) for kind in KINDS]
            extra[r] = sum(map(len, added.values()))
            base = joined(plain)
            digest[r] = hashlib.sha256(base.encode()).hexdigest()
            spans[r] = joined({kind: plain[kind] + added[kind] for kind in KINDS}) if extra[r] else base
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *map(pa.array, counts), pa.array(digest), pa.array(spans), pa.array(extra)], ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"]
        )


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone (plain spans), base_sha256 (of the plain spans), spans (all), n_added."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_arrow(rows, _report, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")


def redact(text: str, spans: dict[str, list[tuple[int, int]]]) -> str:
    """Every span becomes its kind in angle brackets; overlapping spans become the first one's."""
    pieces, at = [], 0
    for s, e, kind in sorted((s, -e, kind) for kind in KINDS for s, e in spans[kind]):
        e = -e
        if s >= at:
            pieces += [text[at:s], f"<{kind.upper()}>"]
        at = max(at, e)
    return "".join([*pieces, text[at:]])


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with personal data replaced in the texts."""

    def hide(column: pa.Array):
        texts = None
        for r, text, plain, added in screened(column):
            spans = {kind: plain[kind] + added[kind] for kind in KINDS}
            if any(spans.values()):
                texts = texts or column.to_pylist()
                texts[r] = redact(text, spans)
        return (None if texts is None else pa.array(texts, column.type)), None

    return map_text(docs, hide)
