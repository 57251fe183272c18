"""Completing labels by hand: what matched nothing, and what changed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text
from .ranking import running_sum


def unmatched_report(assigned: DataFrame, records: DataFrame, k: int = 20, tokens: str | None = None) -> DataFrame:
    """The ``k`` most frequent token sets among unmatched records: ``title_key, n``. A top-k report."""
    key = text.key_of(tokens) if tokens else text.key_of(text.token_set("title"))
    missed = assigned.filter("status = 'none'").select("record_id")
    return records.join(missed, "record_id", "left_semi").groupBy(key.alias("title_key")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "title_key").limit(k)


def diff(before: DataFrame, after: DataFrame) -> DataFrame:
    """Records whose entity differs between two assignments: ``record_id, was, now``."""
    a, b = before.select("record_id", F.col("entity_id").alias("was")), after.select("record_id", F.col("entity_id").alias("now"))
    return a.join(b, "record_id", "full_outer").filter(~F.col("was").eqNullSafe(F.col("now")))


def coverage_curve(assigned: DataFrame) -> DataFrame:
    """``rank, entity_id, n, covered``: records covered when entities are added by size."""
    sizes = assigned.filter(F.col("entity_id").isNotNull()).groupBy("entity_id").agg(F.count("*").alias("n"))
    curve = running_sum(sizes, [F.desc("n"), "entity_id"], "n", "covered", "rank")
    return curve.select(F.col("rank").cast("int").alias("rank"), "entity_id", "n", "covered")
