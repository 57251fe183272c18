"""Scores from pairs of classes against scores from pairs of records."""

from __future__ import annotations

from pyspark.sql import functions as F

from label_resolver.operators import clusters, measures


def test_weighted_pairs_score_like_all_pairs(spark):
    kind = F.pmod("id", F.lit(7))
    r = spark.range(200).select(F.col("id").cast("string").alias("record_id"), F.when(kind > 0, kind % 3).alias("entity_id"), (kind % 2).alias("true_id"))
    true = r.select("record_id", F.col("true_id").alias("entity_id"))
    want = measures.pair_scores_explicit(clusters.pairs(r), clusters.pairs(true)).first()
    kinds = r.groupBy("entity_id", "true_id").agg(F.min("record_id").alias("record_id"), F.count("*").alias("n"))
    out = clusters.weighted_pairs(kinds.select("record_id", "entity_id", "n"))
    got = measures.pair_scores_explicit(out, clusters.weighted_pairs(kinds.select("record_id", F.col("true_id").alias("entity_id"), "n"))).first()
    assert got == want and want.tp > 0 and out.count() < 30
