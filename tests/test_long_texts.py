"""Labels in long texts: nothing wide is shuffled, nothing is lost."""

from __future__ import annotations

import random

from label_resolver.operators import labels, matchers


def test_labels_in_texts_against_all_pairs(spark):
    rnd = random.Random(8)
    words = [f"w{i}" for i in range(60)]
    lab = [(str(i), rnd.sample(words, rnd.randint(1, 4))) for i in range(40)]
    texts = [(f"t{i % 90}", " ".join(rnd.choices(words, k=rnd.choice((0, 5, 200))))) for i in range(100)] + [("none", "")]
    raw = spark.createDataFrame([(k, "passage", sorted(t)) for k, t in lab] + [("copy", "passage", sorted(lab[0][1]))], "entity_key string, origin string, tokens array<string>")
    rec = spark.createDataFrame(texts, "record_id string, title string")
    ids = labels.assign_entity_ids(raw)
    want = sorted((r, " ".join(sorted(t))) for r, x in texts for _, t in [*lab, lab[0]] if set(t) <= set(x.split()))
    for limit in (matchers.POSTING_ROWS, 0):
        found = matchers.in_texts(rec, ids, limit)
        assert sorted((r.record_id, r.label_key) for r in found.collect()) == want
    wide = [line for line in matchers.in_texts(rec, ids)._jdf.queryExecution().executedPlan().toString().split("\n") if "Exchange hashpartitioning(_t" in line or "Exchange hashpartitioning(title" in line]
    assert want and not wide
