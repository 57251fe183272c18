"""Hits that are counted when most labels share a token."""

from __future__ import annotations

import pytest

from label_resolver.operators import encode, matchers


@pytest.mark.parametrize("limit", [0, matchers.POSTING_ROWS])
def test_shared_tokens_give_no_hits_of_their_own(spark, limit):
    lab = encode.with_anchor(spark.createDataFrame([(i, i, 1, [i, 9000, 9001]) for i in range(1, 301)] + [(301, 301, 1, [9001])], "label_id long, entity_id long, tier int, toks array<int>"))
    sets = spark.createDataFrame([(f"s{i}", [i, 8000 + i, 9000, 9001]) for i in range(1, 101)] + [("long", [*range(1, 31), 9000])], "set_id string, toks array<int>")
    short = sets.filter("size(toks) < 10")
    assert matchers.hits(short, lab, limit).count() == 300  # two pairs and a label of one token each; single tokens gave 60,300
    got = {(r.set_id, r.label_id) for r in matchers.counting(sets, lab, limit).collect()}
    assert got == {(f"s{i}", x) for i in range(1, 101) for x in (i, 301)}
