"""Pairs of large clusters."""

from __future__ import annotations

from pyspark.sql import functions as F

from label_resolver.operators import clusters
from label_resolver.storage import dropped, stored


def rows(spark, n, by):
    return spark.range(n).select(F.col("id").cast("string").alias("record_id"), F.pmod("id", F.lit(by)).alias("entity_id"))


def test_small_blocks_send_a_record_to_few_places(spark):
    a = rows(spark, 600, 3)
    left, right = clusters._sides(a, 1)
    assert left.count() + right.count() <= 600 * (clusters.MAX_BLOCKS + 1)
    key = lambda d: sorted((r.left_id, r.right_id) for r in d.collect())
    assert key(clusters.pairs(a, block_rows=1)) == key(clusters.pairs(a, block_rows=None)) == key(clusters.pairs(a, block_rows=90))


def test_placed_members_are_not_broadcast(spark):
    # On a table whose files are small, the members' many places must not pass through the driver.
    a = stored(rows(spark, 6000, 10), "assigned")
    limit = "spark.sql.maxBroadcastTableSize"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "4m")
    try:
        got = clusters.pairs(a, block_rows=3)
        assert "SortMergeJoin [entity_id" in got._jdf.queryExecution().executedPlan().toString()
        assert got.count() == got.distinct().count() == 10 * 600 * 599 // 2
    finally:
        spark.conf.set(limit, before)
        dropped(a)


def test_clusters_of_one_block_keep_their_pairs(spark):
    # One, three and four records: below, at and above a block; records without an entity pair with none.
    a = spark.createDataFrame([(f"{e}-{i}", e) for e, n in ((1, 1), (2, 3), (3, 4)) for i in range(n)] + [("x", None), ("y", None)], "record_id string, entity_id long")
    key = lambda d: sorted((r.left_id, r.right_id) for r in d.collect())
    assert key(clusters.pairs(a, block_rows=3)) == key(clusters.pairs(a, block_rows=None)) and clusters.pairs(a, block_rows=3).count() == 9
