"""Reduced labels: non-critical tokens removed, for titles that the full labels miss."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .encode import with_anchor


def critical_rule(brands: Iterable[str], model_regex: str = r"(?=.*\p{L})(?=.*\p{N})") -> Callable[[Column], Column]:
    """Keeps brand names and tokens that mix letters and digits."""
    named = list(brands)
    return lambda t: t.isin(named) | t.rlike(model_regex) if named else t.rlike(model_regex)


def reduce(labels: DataFrame, non_critical: Iterable[str] | Callable[[Column], Column] | None = None, keep: Callable[[Column], Column] | None = None, keep_unaffected: bool = False) -> DataFrame:
    """Label rows without non-critical tokens, given as a list or by a rule for what to keep.

    Only labels that lost a token and still have one remain; ids are unchanged.
    """
    if keep is not None:
        rest = F.filter("tokens", keep)
    else:
        rest = F.array_except("tokens", F.array(*[F.lit(w) for w in non_critical or ()]).cast("array<string>"))
    cut = labels.withColumn("_rest", rest).filter(F.size("_rest") > 0)
    if not keep_unaffected:
        cut = cut.filter(F.size("_rest") < F.size("tokens"))
    return cut.withColumn("tokens", F.col("_rest")).drop("_rest")


def reduce_listed(labels: DataFrame, non_critical: DataFrame) -> DataFrame:
    """The same with a table of tokens (column ``token``) of any size."""
    words = labels.select("label_id", "entity_id", F.explode("tokens").alias("token"))
    rest = words.join(non_critical.select("token"), "token", "left_anti").groupBy("label_id", "entity_id").agg(F.array_sort(F.collect_set("token")).alias("_rest"))
    return labels.join(rest, ["label_id", "entity_id"]).filter(F.size("_rest") < F.size("tokens")).withColumn("tokens", F.col("_rest")).drop("_rest")


def reduce_encoded(encoded: DataFrame, vocab: DataFrame, non_critical: Iterable[str]) -> DataFrame:
    """Reduction of encoded labels with the original dictionary; tier 2."""
    ids = vocab.filter(F.col("token").isin(list(non_critical))).agg(F.collect_list("token_id").alias("_drop"))
    cut = encoded.join(F.broadcast(ids)).withColumn("_rest", F.array_except("toks", "_drop"))
    cut = cut.filter((F.size("_rest") > 0) & (F.size("_rest") < F.size("toks")))
    return with_anchor(cut.select("label_id", "entity_id", F.lit(2).alias("tier"), F.array_sort("_rest").alias("toks")))


def collisions(reduced: DataFrame) -> DataFrame:
    """Reduced sets that several entities own: ``toks, n_entities``."""
    return reduced.groupBy("toks").agg(F.count_distinct("entity_id").alias("n_entities")).filter("n_entities > 1")
