"""Resolution end to end: encode, match, decide, fall back to reduced labels, assign."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import text
from ..operators import decide, encode, matchers, simplify, vocab
from ..storage import stored

ASSIGNED = ("record_id", "entity_id", "tier", "status", "n_match", "n_maximal")


#: Which tier's answer a set takes, by fallback: the answer of the smallest rank.
_UNIQUE_FIRST = "CASE WHEN tier = 2 THEN 1 WHEN status = 'unique' THEN 0 ELSE 2 END"


def decide_sets(sets: DataFrame, labels: DataFrame, reduced: DataFrame | None = None, matcher: str = "anchor_pairs", fallback_on: str = "no_match", keep: str = "maximal", together: bool = True, **options) -> DataFrame:
    """One decision per set that matches in some tier.

    The reduced labels answer for sets without a match among the full labels, or with
    ``fallback_on='unresolved'`` also for the ambiguous ones. Tiers never mix. With
    ``together`` both tiers are probed at once and a set takes the answer that counts, so
    sets dealt by their id are not moved again; without, the second tier only meets the
    sets that the first one left, at the price of an anti-join.
    """
    match = matchers.MATCHERS[matcher]
    if matcher in matchers.WITH_TOKENS:
        options = options | {"tokens": True}
    one_tier = lambda some, tier: decide.unique_entity(match(some, tier, **options), tier, keep)
    if reduced is None:
        return one_tier(sets, labels)
    if together:
        rank = F.col("tier") if fallback_on == "no_match" else F.expr(_UNIQUE_FIRST)
        answer = F.min_by(F.struct("tier", "entity_id", "status", "n_match", "n_maximal"), rank)
        return one_tier(sets, labels.unionByName(reduced)).groupBy("set_id").agg(answer.alias("_a")).select("set_id", "_a.*")
    first = one_tier(sets, labels)
    settled = first if fallback_on == "no_match" else first.filter("status = 'unique'")
    left = sets.join(settled.select("set_id"), "set_id", "left_anti")
    second = one_tier(left, reduced)
    if fallback_on == "no_match":
        return first.unionByName(second)
    # A set that stays unresolved in both tiers keeps its first answer.
    other = first.filter("status <> 'unique'").join(second.select("set_id"), "set_id", "left_anti")
    return settled.unionByName(second).unionByName(other)


def resolve(records: DataFrame, labels: DataFrame, reduced: DataFrame | None = None, **options) -> DataFrame:
    """``record_id, entity_id, tier, status, n_match, n_maximal`` for every encoded record.

    Distinct token sets are decided once and joined back. Records without a known token
    never enter a join on their (empty) set, so they can't crowd one task. Record ids must
    be unique; ``resolve_titles`` has no such need.
    """
    sets, record_sets = encode.distinct_sets(records)
    decided = decide_sets(sets.select("set_id", "toks"), labels, reduced, **options)
    return _assigned(record_sets.join(decided, "set_id", "left"))


def _assigned(rows: DataFrame) -> DataFrame:
    return rows.select("record_id", "entity_id", "tier", F.coalesce("status", F.lit("none")).alias("status"), F.coalesce("n_match", F.lit(0)).alias("n_match"), F.coalesce("n_maximal", F.lit(0)).alias("n_maximal"))


def distinct_titles(records: DataFrame) -> DataFrame:
    """``_key``: the distinct titles, dealt by their text."""
    return records.select(F.col("title").alias("_key")).filter("_key is not null").distinct()


def resolve_titles(records: DataFrame, vocab: DataFrame, labels: DataFrame, reduced: DataFrame | None = None, encoder: Callable[..., DataFrame] = encode.exact, words: Callable[[str], Column] = text.token_set, **options) -> DataFrame:
    """The same from ``record_id, title``: each distinct title is cleaned, encoded and decided once.

    Distinct titles are dealt by their text and stay there: with
    dictionary and labels broadcast, encoding, matching and deciding add no shuffle. Rows
    are read again to hand the decisions out. Every input row gives one row, whatever its
    ``record_id``; a null title is resolved to nothing.
    """
    titles = distinct_titles(records)
    sets = encoder(titles.select("_key", words("_key").alias("_w")), vocab).withColumnRenamed("_key", "set_id")
    told = decide_sets(sets, labels, reduced, **options).withColumnRenamed("set_id", "title")
    return _assigned(records.select("record_id", "title").join(told, "title", "left"))


@dataclass
class Prepared:
    """Everything that follows from the label lines: dictionary, encoded labels, reduced labels."""

    labels: DataFrame
    vocab: DataFrame
    encoded: DataFrame
    reduced: DataFrame | None


def prepare(labels: DataFrame, non_critical: tuple[str, ...] = (), order: str = "rare_first") -> Prepared:
    """Encode label rows once; the dictionary of the original labels serves both tiers."""
    tokens = vocab.build(labels, order)
    return Prepared(labels, tokens, *tiers(labels, tokens, simplify.reduce(labels, non_critical) if non_critical else None))


def tiers(labels: DataFrame, tokens: DataFrame, reduced: DataFrame | None = None) -> tuple[DataFrame, DataFrame | None]:
    """Encoded labels and encoded reduced labels, written as one table."""
    first = encode.labels(labels, tokens)
    if reduced is None:
        return stored(first, "encoded-labels"), None
    both = stored(first.unionByName(encode.labels(reduced, tokens, tier=2)), "encoded-labels")
    return both.filter("tier = 1"), both.filter("tier = 2")
