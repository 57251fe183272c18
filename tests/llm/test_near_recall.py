"""Recall of near duplicates whose passages are repeated on one side only."""

from __future__ import annotations

import random

from label_resolver.llm import near_dedup
from label_resolver.llm.support import ROW, with_row


def test_repeats_do_not_hide_a_link(spark):
    """Pairs at a set similarity of 0.8 to 0.85, half of one text's shingles repeated 200 times."""
    rnd = random.Random(11)
    rows, n = [], 80
    for i in range(n):
        w = [f"w{i}_{k}" for k in range(100)]
        other = list(w)
        other[70] = other[73] = f"x{rnd.random()}"
        rows += [" ".join(w[:50] * 200 + w[50:]), " ".join(other)]
    sets = [set(zip(*[t.split()[k:] for k in range(5)])) for t in rows]
    assert all(0.8 <= len(a & b) / len(a | b) <= 0.85 for a, b in zip(sets[::2], sets[1::2]))
    df = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    cls = {r["_id"]: r["class"] for r in near_dedup.classes(with_row(df)).select(ROW, "_id", "class").collect()}
    found = sum(cls[2 * i] == cls[2 * i + 1] for i in range(n))
    assert found == n, f"{found} of {n} pairs found"
