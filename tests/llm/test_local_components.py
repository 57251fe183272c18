"""Components in one task against components in rounds."""

from __future__ import annotations

import random

from label_resolver.llm import near_dedup


def test_one_task_and_rounds_agree(spark):
    rnd = random.Random(5)
    pairs = [(rnd.randrange(400) * 7, rnd.randrange(400) * 7) for _ in range(260)] + [(10_000 + i, 10_001 + i) for i in range(60)] + [(20_000 + (i * 37) % 101, 20_000 + (i * 37 + 37) % 101) for i in range(100)]
    edges = spark.createDataFrame(pairs, "a long, b long").repartition(5)
    key = lambda d: sorted((r.node, r.root) for r in d.collect())
    want = key(near_dedup.components(edges, local_edges=0))
    assert key(near_dedup.components(edges)) == want and {r for n, r in want if n >= 20_000} == {20_000}
    assert near_dedup.components(edges.limit(0)).count() == 0
