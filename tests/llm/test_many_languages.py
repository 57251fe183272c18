"""Training keeps every language, however many there are."""

from __future__ import annotations

import random

from label_resolver.llm import language


def test_rare_languages_are_learnt(spark):
    rnd = random.Random(8)
    rows, names = [], [f"l{k:02d}" for k in range(32)]
    for k, name in enumerate(names):
        letters = [chr(0x4E00 + 40 * k + j) for j in range(12)]
        rows += [(1000 * k + i, " ".join("".join(rnd.choice(letters) for _ in range(5)) for _ in range(12)), name) for i in range(40 + k)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    want = {i: x for i, _, x in rows}
    got = language.report(df).filter("held_out").collect()
    assert {want[r.doc_id] for r in got if r.lang_pred == want[r.doc_id]} == set(names)
    assert sum(r.lang_pred == want[r.doc_id] for r in got) > 0.97 * len(got)
    # A bound that leaves each language one text or none still drops no language.
    assert language.fit(df, total=35).names == names and language.fit(df, total=10).names == names
