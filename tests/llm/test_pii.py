from __future__ import annotations

import random
import re

import pyarrow as pa
import pytest
from flowstore.llm import pii

BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def digits(s):
    return re.sub("[^0-9]", "", s)


KEEP = {
    "email": lambda s: True,
    "ip": lambda s: all(int(p) <= 255 for p in s.split(".")),
    "card": lambda s: 13 <= len(digits(s)) <= 19 and pii.luhn(digits(s)),
    "phone": lambda s: 9 <= len(digits(s)) <= 15,
}


def base_spans(text):
    return {k: [m.span() for m in re.finditer(p, text) if KEEP[k](m[0])] for k, p in BASE.items()}


def scan(texts):
    out = {r: (text, plain, added) for r, text, plain, added in pii.screened(pa.array(texts))}
    none = {k: [] for k in pii.KINDS}
    return [out.get(r, (t or "", none, none)) for r, t in enumerate(texts)]


def test_plain_spans_equal_the_expressions():
    rng = random.Random(1)
    alphabet = ["1", "2", "4111111111111111", "+1 555", ".", "@", "a", "b-c", " ", "-", "(", ")", "x.y", "255", "256", "é", "+", "0"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(6000)]
    for text, (_, plain, _) in zip(texts, scan(texts)):
        assert plain == base_spans(text), text


@pytest.mark.parametrize(
    ("text", "kind", "found"),
    [
        ("contact john [at] mail (dot) example (dot) com ok", "email", "john [at] mail (dot) example (dot) com"),
        ("write to anna dot lee at example dot org today", "email", "anna dot lee at example dot org"),
        ("jоhn＠exаmple．com x", "email", "jоhn＠exаmple．com"),
        ("é call plus four nine one five one two three four five six seven eight nine now", "phone", "plus four nine one five one two three four five six seven eight nine"),
        ("ip one nine two dot one six eight dot zero dot one done", "ip", "one nine two dot one six eight dot zero dot one"),
        ("card 4111​1111​1111​1111 end", "card", "4111​1111​1111​1111"),
        ("１９２.168.0.1", "ip", "１９２.168.0.1"),
        ("to john.doe at mail.example.com or not", "email", "john.doe at mail.example.com"),
        ("to hein.19 @ mail5.example.com or", "email", "hein.19 @ mail5.example.com"),
        ("j.doe AT mail DOT example DOT com", "email", "j.doe AT mail DOT example DOT com"),
        ("so hein_at_mail_dot_example_dot_com is", "email", "hein_at_mail_dot_example_dot_com"),
        ("x john&#64;mail&#46;example&period;com y", "email", "john&#64;mail&#46;example&period;com"),
        ("card 4111 1l11 11I1 1111 ok", "card", "4111 1l11 11I1 1111"),
        ("ip l92.168.O.1", "ip", "l92.168.O.1"),
        ("call +1 (743) 555-O1O4 now", "phone", "+1 (743) 555-O1O4"),
        ("plus one double five five oh triple one two three four", "phone", "plus one double five five oh triple one two three four"),
    ],
)
def test_disguises_map_to_source(text, kind, found):
    ((_, plain, added),) = scan([text])
    assert [text[s:e] for s, e in added[kind]] == [found]
    assert found not in pii.redact(text, {k: plain[k] + added[k] for k in pii.KINDS})


def unscreened(text):
    plain = pii.plain_spans(text)
    return plain, pii.added_spans(text, plain)


@pytest.mark.parametrize(
    ("text", "kind"),
    [
        ("4111 1111 1111 111l", "card"),
        ("l234 5678 9012 3452 ok", "card"),
        ("call +12345678O", "phone"),
        ("plus four 1 five 2 six 3 seven 4 eight 5", "phone"),
        ("ip one 9 two.168 dot three dot four", "ip"),
        ("to a_ at b dot com", "email"),
        ("to a.b\x1fat\x1fb.com", "email"),
    ],
)
def test_screen_lets_disguises_pass(text, kind):
    ((_, plain, added),) = scan([text])
    assert (plain, added) == unscreened(text) and added[kind]


def test_screened_and_unscreened_results_agree():
    rng, texts = random.Random(9), []
    numbers = ["4111 1111 1111 1111", "+49 151 23456780", "192.168.0.1", "5500-0000-0000-0004", "+1 (743) 555-0104"]
    alphabet = ["at", "dot", "punkt", "@", ".", "[at]", "( dot )", "_at_", "*dot*", "a_", "j.doe", "x1", "mail", "com", "&#64;", "&period;", *pii.SPELLED, "double", "triple", "plus", "+", "1", "22", "3.4", "O", "l", "é", "Zéro", ", "]
    for _ in range(6000):
        if rng.random() < 0.5:
            text = "".join(rng.choice((" ", " ", " ", "", "-", "\x0b", "\xa0")) + rng.choice(alphabet) for _ in range(rng.randint(1, 12)))
        else:
            text = "".join({"0": rng.choice("Oo"), "1": rng.choice("lI")}[c] if c in "01" and rng.random() < 0.2 else c for c in rng.choice(numbers))
            text = rng.choice(("", "to ", "é ")) + text + rng.choice(("", " ok", "."))
        texts.append(text)
    assert sum(any(unscreened(t)[1].values()) for t in texts) > 500
    for text, (_, plain, added) in zip(texts, scan(texts)):
        assert (plain, added) == unscreened(text), text


def test_clean_texts_stay():
    texts = ["look at the dot com era", "one two three", "We met at noon. A dot is a dot.", "seven eight nine ten", "Ünïcödé nothing here", "the at sign (at) alone", "see you at example.com soon", "look_at_this.value = 3", "meet us @ noon. fine", "Il y a 10 loIlI ooo 1 0", "section 1.1 at page 3.2"]
    for _, plain, added in scan(texts):
        assert not any(plain.values()) and not any(added.values())


def test_plain_spans_stay_beside_disguised_ones():
    text = "a@b.co and c [at] d [dot] org and 10.0.0.1"
    ((_, plain, added),) = scan([text])
    assert plain["email"] == [(0, 6)] and len(plain["ip"]) == 1 and len(added["email"]) == 1


def test_frames(odd, make):
    assert pii.scan(odd).count() == odd.count() and pii.scan(odd.limit(0)).count() == 0
    out = pii.redacted(make([(1, "mail a@b.co now", "s"), (2, None, "s"), (3, "clean", "s")])).orderBy("doc_id").collect()
    assert [r["text"] for r in out] == ["mail <EMAIL> now", None, "clean"] and out[0]["n_chars"] == len("mail <EMAIL> now")
    assert pii.redacted(odd).columns == odd.columns and pii.redacted(odd).count() == odd.count()
