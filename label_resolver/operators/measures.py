"""Accuracy and cost measures."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import stored
from . import matchers


def _pairs_in(cells: DataFrame, *by: str, name: str) -> DataFrame:
    """Pairs within the groups of ``by``, from counted cells."""
    n = cells.groupBy(*by).agg(F.sum("n").alias("n"))
    return n.agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).cast("long").alias(name))


def _scored(counts: DataFrame) -> DataFrame:
    ratio = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(F.lit(0.0))
    p, r = ratio("tp", "n_out"), ratio("tp", "n_true")
    f = F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(F.lit(0.0))
    return counts.select("tp", "n_out", "n_true", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f"))


def pair_scores(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision, recall and F over record pairs, from group counts; no pair is made."""
    both = assigned.select("record_id", "entity_id").join(truth.select("record_id", "true_id"), "record_id", "full_outer")
    cells = stored(both.groupBy("entity_id", "true_id").agg(F.count("*").alias("n")), "cells")  # all three sums come from these counts
    out, known = cells.filter(F.col("entity_id").isNotNull()), cells.filter(F.col("true_id").isNotNull())
    counts = _pairs_in(out.filter(F.col("true_id").isNotNull()), "entity_id", "true_id", name="tp").join(_pairs_in(out, "entity_id", name="n_out")).join(_pairs_in(known, "true_id", name="n_true"))
    return _scored(counts)


def pair_scores_explicit(pairs: DataFrame, true_pairs: DataFrame) -> DataFrame:
    """The same from the pairs themselves; with a column ``n`` a pair counts ``n`` times."""
    cols = ["left_id", "right_id", *(["n"] if "n" in pairs.columns else [])]
    a, b = pairs.select(*cols).distinct(), true_pairs.select(*cols).distinct()
    one = lambda d, n: d.agg((F.coalesce(F.sum("n"), F.lit(0)).cast("long") if "n" in cols else F.count("*")).alias(n))
    return _scored(one(a.intersect(b), "tp").join(one(a, "n_out")).join(one(b, "n_true")))


def label_counts(labels: DataFrame) -> DataFrame:
    """Label rows by origin, with the total as origin ``all``."""
    return labels.rollup("origin").agg(F.count("*").alias("n")).select(F.coalesce("origin", F.lit("all")).alias("origin"), "n")


def coverage(assigned: DataFrame, by: tuple[str, ...] = ("status", "tier")) -> DataFrame:
    """Records by every combination of the given columns; a null column stands for all."""
    return assigned.cube(*by).agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


def work(sets: DataFrame, labels: DataFrame, decided: DataFrame) -> DataFrame:
    """One row: tests by scan and by index, matches, and matches removed as subsets."""
    done = decided.agg(F.coalesce(F.sum("n_match"), F.lit(0)).cast("long").alias("matches"), F.coalesce(F.sum(F.col("n_match") - F.col("n_maximal")), F.lit(0)).cast("long").alias("removed"))
    return matchers.candidates(sets, labels).join(done)


def label_purity(assigned: DataFrame, truth: DataFrame, labels: DataFrame) -> DataFrame:
    """Entities of the labels by how many true entities their records belong to."""
    found = assigned.filter(F.col("entity_id").isNotNull()).join(truth, "record_id").groupBy("entity_id").agg(F.count_distinct("true_id").alias("k"))
    k = labels.select("entity_id").distinct().join(found, "entity_id", "left").select(F.coalesce("k", F.lit(0)).alias("k"))
    return k.groupBy(F.when(F.col("k") == 0, "none").when(F.col("k") == 1, "one").otherwise("several").alias("covers")).agg(F.count("*").alias("n"))


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def time_resolution(fn: Callable[[], DataFrame], repeats: int = 3, write_pairs: Callable[[DataFrame], None] | None = None) -> dict:
    """Seconds of a resolution, median of ``repeats``; ``write_pairs`` is inside the clock where given."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        (write_pairs or noop)(fn())
        took.append(time.perf_counter() - began)
    return {"median_s": statistics.median(took), "all_s": took}


def phase_times(phases: dict[str, Callable[[], DataFrame]]) -> dict[str, float]:
    """Seconds of growing prefixes of a plan, by name; the differences are the phases."""
    out = {}
    for name, fn in phases.items():
        began = time.perf_counter()
        noop(fn())
        out[name] = time.perf_counter() - began
    return out


def ratio(seconds: dict[str, float], to: str) -> dict[str, float]:
    """Each time relative to that of ``to``."""
    return {k: v / seconds[to] for k, v in seconds.items()}
