"""Entities linked through a long chain of shared labels fall together."""

from __future__ import annotations

from label_resolver.operators import labels


def test_a_long_chain_is_one_entity(spark):
    n = 60
    rows = [(f"e{i}", "synonym", [f"t{j:03d}"]) for i in range(n) for j in (i, i + 1)] + [("other", "synonym", ["zz"])]
    got = labels.alias_groups(spark.createDataFrame(rows, "entity_key string, origin string, tokens array<string>"))
    groups = {r.entity_key: r.group_key for r in got.collect()}
    assert len(groups) == n + 1 and len(set(groups.values())) == 2, len(set(groups.values()))
