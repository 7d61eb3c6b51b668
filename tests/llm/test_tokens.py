from __future__ import annotations

import random

import numpy as np
import pytest
from flowstore.llm import tokens

TEXTS = ["a line\nanother line\n\nthe end", "Ünï\ncödé 漢字漢字\n", "", None, "no break", "\n\n\n", "x" * 500 + "\n" + "y z" * 200]


def test_sections_cover_the_text_and_sum_to_its_tokens(make):
    encoder, _ = tokens.encoding(tokens.default_vocabulary())
    for rule in tokens.RULES:
        got = tokens.count_tokens(make(TEXTS), rule=rule).orderBy("doc_id", "section").collect()
        for k, text in enumerate(TEXTS):
            own = [r for r in got if r["doc_id"] == k]
            text = text or ""
            assert sum(r["n_tokens"] for r in own) == len(encoder.encode_ordinary(text))
            assert "".join(text[r["start"] : r["end"]] for r in own) == text
            assert len(own) == max(1, len(text.splitlines(keepends=True)))


def test_attribution_equals_a_walk_over_tokens():
    rng = random.Random(2)
    for _ in range(300):
        ends = np.cumsum([rng.randint(1, 6) for _ in range(rng.randint(1, 20))])
        starts = np.concatenate(([0], ends[:-1]))
        sections = np.array(sorted({0, *(rng.randint(0, int(ends[-1]) - 1) for _ in range(rng.randint(0, 6)))}))
        edges = [*sections.tolist(), int(ends[-1])]
        for rule in tokens.RULES:
            want = [0] * len(sections)
            for s, e in zip(starts, ends):
                share = [max(0, min(e, edges[k + 1]) - max(s, edges[k])) for k in range(len(sections))]
                inside = [k for k, x in enumerate(share) if x]
                want[inside[0] if rule == "first" else inside[-1] if rule == "last" else share.index(max(share))] += 1
            assert tokens.attribute(starts, ends, sections, rule).tolist() == want


def test_fields_and_odd_rows(odd):
    got = tokens.count_tokens(odd, fields=("text", "source")).collect()
    assert len(got) == 2 * odd.count()
    assert tokens.count_tokens(odd).filter("n_tokens < 0").count() == 0 and tokens.count_tokens(odd.limit(0)).count() == 0
    with pytest.raises(ValueError):
        tokens.count_tokens(odd, rule="any")
