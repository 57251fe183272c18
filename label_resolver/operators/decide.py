"""From matches to decisions: maximal labels, then one entity or none."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .matchers import OUT, anchor


def _grouped(matches: DataFrame, labels: DataFrame, keep: str) -> DataFrame:
    """One row per set and tier with its matches and, of these, the maximal ones.

    A set has as many matches as labels it contains, which is what bounds the list.
    """
    if "_l" not in matches.columns:  # not every matcher hands the label sets on
        matches = matches.join(labels.select("label_id", "tier", F.col("toks").alias("_l")), ["label_id", "tier"])
    found = matches.groupBy("set_id", "tier").agg(F.collect_set(F.struct("label_id", "entity_id", F.col("_l").alias("l"))).alias("_m"))
    if keep == "all":
        return found.withColumn("_top", F.col("_m"))
    smaller = lambda x, y: (F.size(x["l"]) < F.size(y["l"])) & (F.size(F.array_except(x["l"], y["l"])) == 0)
    return found.withColumn("_top", F.filter("_m", lambda x: ~F.exists("_m", lambda y: smaller(x, y))))


def maximal(matches: DataFrame, labels: DataFrame, keep: str = "maximal") -> DataFrame:
    """Matches that are no proper subset of another match of the same set and tier; equal sets stay."""
    top = _grouped(matches, labels, keep).select("set_id", "tier", F.explode("_top").alias("_x"))
    return top.select("set_id", F.col("_x.label_id").alias("label_id"), F.col("_x.entity_id").alias("entity_id"), "tier")


def maximal_by_lattice(matches: DataFrame, lattice: DataFrame) -> DataFrame:
    """The same by an anti-join with the precomputed subset pairs of labels."""
    beaten = matches.select("set_id", "tier", F.col("label_id").alias("super_id")).join(lattice, ["super_id", "tier"]).select("set_id", "tier", F.col("sub_id").alias("label_id"))
    return matches.join(beaten, ["set_id", "tier", "label_id"], "left_anti").select(*OUT)


def label_lattice(labels: DataFrame) -> DataFrame:
    """``sub_id, super_id, tier``: labels that are proper subsets of others in their tier."""
    as_sets = labels.select(F.col("label_id").alias("set_id"), "toks")
    pairs = anchor(as_sets, labels).select(F.col("label_id").alias("sub_id"), F.col("set_id").alias("super_id"), "tier")
    size = labels.select("label_id", "tier", "size")
    sized = pairs.join(size.select(F.col("label_id").alias("sub_id"), "tier", F.col("size").alias("_a")), ["sub_id", "tier"]).join(size.select(F.col("label_id").alias("super_id"), "tier", F.col("size").alias("_b")), ["super_id", "tier"])
    return sized.filter("_a < _b").select("sub_id", "super_id", "tier")


def unique_entity(matches: DataFrame, labels: DataFrame, keep: str = "maximal") -> DataFrame:
    """``set_id, tier, entity_id, status, n_match, n_maximal`` for each set with a match.

    The entity is given if the maximal labels name exactly one; the grouping that finds the
    maximal labels decides at once.
    """
    g = _grouped(matches, labels, keep)
    ids = F.array_distinct(F.col("_top.entity_id"))
    one = F.size(ids) == 1
    return g.select("set_id", "tier", F.when(one, ids[0]).alias("entity_id"), F.when(one, "unique").otherwise("ambiguous").alias("status"), F.size("_m").alias("n_match"), F.size("_top").alias("n_maximal"))


def explain(top: DataFrame, label_rows: DataFrame) -> DataFrame:
    """``set_id, tier, surviving``: the surviving labels as text, in order."""
    named = top.join(label_rows.select("label_id", "entity_id", F.array_join("tokens", " ").alias("_t")), ["label_id", "entity_id"])
    return named.groupBy("set_id", "tier").agg(F.array_join(F.array_sort(F.collect_set("_t")), " | ").alias("surviving"))
