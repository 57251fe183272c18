"""Clusters and the matching pairs that follow from them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import dropped, stored

#: Blocks of one cluster: a record is sent to as many places, and their pairs to half the square of it in tasks.
MAX_BLOCKS = 32


def members(assigned: DataFrame) -> DataFrame:
    """``entity_id, record_id`` of resolved records; the others belong to no cluster."""
    return assigned.filter(F.col("entity_id").isNotNull()).select("entity_id", "record_id")


def sizes(assigned: DataFrame) -> DataFrame:
    return members(assigned).groupBy("entity_id").agg(F.count("*").alias("n"))


def pair_count(assigned: DataFrame) -> DataFrame:
    """One row: the number of pairs, from cluster sizes alone."""
    return sizes(assigned).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).cast("long").alias("pairs"))


def _sides(m: DataFrame, block_rows: int) -> tuple[DataFrame, DataFrame]:
    """Members as ``_x`` and as ``_y``, each at the pairs of blocks ``_i <= _j`` that hold its own: ``MAX_BLOCKS + 1`` places at most."""
    # Clusters of one block are most of them in many tables and need no row here.
    blocks = sizes(m).filter(F.col("n") > block_rows).select("entity_id", F.least(F.ceil(F.col("n") / block_rows), F.lit(MAX_BLOCKS)).cast("int").alias("_k"))
    placed = m.join(blocks, "entity_id", "left").withColumn("_k", F.coalesce("_k", F.lit(1))).withColumn("_b", F.pmod(F.xxhash64("record_id"), F.col("_k")).cast("int"))
    left = placed.select("entity_id", F.col("record_id").alias("_x"), F.col("_b").alias("_i"), F.explode(F.sequence(F.col("_b"), F.col("_k") - 1)).alias("_j"))
    right = placed.select("entity_id", F.col("record_id").alias("_y"), F.explode(F.sequence(F.lit(0), F.col("_b"))).alias("_i"), F.col("_b").alias("_j"))
    return left, right


def pairs(assigned: DataFrame, block_rows: int | None = 10_000) -> DataFrame:
    """``left_id < right_id`` of each pair within a cluster.

    With ``block_rows`` a cluster is cut into blocks by a hash of the record, ``MAX_BLOCKS`` at
    most, and each record goes once to every pair of blocks that holds its own, so the pairs
    of a large cluster are made by many tasks. The number of pairs stays quadratic: for huge
    clusters keep ``members`` and make pairs on demand. ``None`` leaves clusters whole.
    """
    m = members(assigned)
    if block_rows is None:
        left, right = m.withColumnRenamed("record_id", "left_id"), m.withColumnRenamed("record_id", "right_id")
        return left.join(right, "entity_id").filter("left_id < right_id").select("left_id", "right_id")
    left, right = _sides(m, block_rows)
    # Sizes are estimated from the compressed members, without the places each is sent to, so a
    # side that looks small enough to broadcast may not fit in the driver: both are shuffled.
    # Two blocks meet once, so their records pair in either order; a block meets itself in both.
    met = left.join(right.hint("merge"), ["entity_id", "_i", "_j"]).filter("_x < _y OR (_i < _j AND _x > _y)")
    return met.select(F.least("_x", "_y").alias("left_id"), F.greatest("_x", "_y").alias("right_id"))


def weighted_pairs(kinds: DataFrame) -> DataFrame:
    """``left_id, right_id, n`` from ``record_id, entity_id, n``, where a row stands for ``n`` records of one cluster.

    ``n`` is the number of record pairs that a pair of rows stands for; a row beside itself
    stands for the pairs among its own records.
    """
    size = kinds.select("record_id", "n")
    apart = pairs(kinds).join(size.toDF("left_id", "_x"), "left_id").join(size.toDF("right_id", "_y"), "right_id").select("left_id", "right_id", (F.col("_x") * F.col("_y")).alias("n"))
    within = kinds.filter("entity_id IS NOT NULL AND n > 1").select(F.col("record_id").alias("left_id"), F.col("record_id").alias("right_id"), F.expr("n * (n - 1) div 2").alias("n"))
    return apart.unionByName(within)


def components(pair_rows: DataFrame) -> DataFrame:
    """``record_id, component`` (smallest id in reach) by transitive closure of pairs.

    Labels move along the edges and then jump over themselves, until none changes, however
    long the chains are; each round is written down and the driver sees one number.
    """
    edges = pair_rows.select(F.col("left_id").alias("a"), F.col("right_id").alias("b"))
    both = stored(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "closure-edges")
    label = stored(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("c")), "closure")
    while True:
        near = both.join(label.select(F.col("a").alias("b"), F.col("c").alias("_n")), "b").groupBy("a").agg(F.min("_n").alias("_n"))
        moved = label.join(near, "a").select("a", F.least("c", "_n").alias("c"))
        jumped = moved.alias("x").join(moved.select(F.col("a").alias("_p"), F.col("c").alias("_q")), F.col("x.c") == F.col("_p")).select("a", F.least("c", "_q").alias("c"))
        jumped = stored(jumped, "closure")
        changed = jumped.join(label.select("a", F.col("c").alias("_c")), "a").filter("c <> _c").limit(1).count()
        dropped(label)
        label = jumped
        if not changed:
            dropped(both)
            return label.select(F.col("a").alias("record_id"), F.col("c").alias("component"))
