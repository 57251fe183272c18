"""The experiments: ablations, representations, matcher sweep, reading share and clocks."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text
from ..operators import clusters, decide, encode, matchers, measures, simplify, vocab
from ..sources import sinks, tables
from ..storage import stored
from . import resolve, workloads


def resolve_strings(load: workloads.Workload) -> DataFrame:
    """The resolution with sets of strings: no dictionary, the initial token is the first by name."""

    def sets(rows: DataFrame, tier: int) -> DataFrame:
        return encode.with_anchor(rows.select("label_id", "entity_id", F.lit(tier).alias("tier"), F.array_sort(F.array_distinct("tokens")).alias("toks")))

    reduced = None if load.non_critical is None else sets(simplify.reduce_listed(load.labels, load.non_critical), 2)
    return resolve.resolve_titles(load.records, load.labels, sets(load.labels, 1), reduced, encoder=encode.strings)


def as_written(title: str) -> Column:
    """A title's words split at blanks, neither lower-cased nor cleaned."""
    return F.array_distinct(F.split(title, " "))


def ablation(spark: SparkSession, sf_dir: str, workload: str = "w1") -> DataFrame:
    """Pair scores of the full method and with one part left out: ``variant`` and the scores."""
    load = workloads.WORKLOADS[workload](spark, sf_dir)
    tokens, first, second = load.model()
    runs: dict[str, Callable[[], DataFrame]] = {
        "full": lambda: resolve.resolve_titles(load.records, tokens, first, second),
        "all_matches_kept": lambda: resolve.resolve_titles(load.records, tokens, first, second, keep="all"),
        "no_cleaning": lambda: resolve.resolve_titles(load.records, tokens, first, second, words=as_written),
    }
    if second is not None:
        runs["one_tier"] = lambda: resolve.resolve_titles(load.records, tokens, first)
    out = None
    for name, run in runs.items():
        row = measures.pair_scores(run(), load.truth).withColumn("variant", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def _seconds(fn: Callable[[], DataFrame]) -> float:
    began = time.perf_counter()
    sinks.noop(fn())
    return round(time.perf_counter() - began, 3)


def resolution_clock(load: workloads.Workload, runs: int = 3, pairs_path: str | None = None) -> list[float]:
    """Seconds of each run of the resolution step from label rows and raw records, nothing kept between runs.

    Dictionary, encoding, reduction, titles, matching and decisions are inside the clock; with
    ``pairs_path`` also the writing of the matching pairs.
    """
    out = []
    for _ in range(runs):
        load.records.sparkSession.catalog.clearCache()
        began = time.perf_counter()
        assigned = load.resolved()
        sinks.noop(assigned) if pairs_path is None else sinks.write_pairs(clusters.pairs(assigned, block_rows=2_000), pairs_path)
        out.append(round(time.perf_counter() - began, 3))
    return out


def phases(load: workloads.Workload) -> dict[str, float]:
    """Seconds of growing prefixes of the resolution step: read, clean, encode, match, decide and assign."""
    tokens, first, second = load.model()
    titles = resolve.distinct_titles(load.records).select("_key", text.token_set("_key").alias("_w"))
    encoded = lambda: encode.exact(titles, tokens).withColumnRenamed("_key", "set_id")
    return measures.phase_times({
        "read": lambda: load.records, "read_clean": lambda: load.records.select("record_id", text.token_set("title").alias("t")), "distinct_titles_encoded": encoded,
        "matched": lambda: matchers.anchor_pairs(encoded(), first), "decided": lambda: resolve.decide_sets(encoded(), first, second), "assigned": lambda: resolve.resolve_titles(load.records, tokens, first, second),
    })


def sweep(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("anchor", "anchor_pairs", "anchor_ranges", "counting", "trie", "trie_levels"), scan: bool = False) -> dict[str, float]:
    """Seconds per matcher on the flagship's encoded sets, strings against integers, and the work that the index saves."""
    load = workloads.w1(spark, sf_dir)
    tokens, first, _ = load.model()
    sets = stored(encode.distinct_sets(encode.titles(load.records.select(F.col("title").alias("record_id"), "title").distinct(), tokens))[0].select("set_id", "toks"), "sweep-sets")
    out = {m: _seconds(lambda m=m: matchers.MATCHERS[m](sets, first)) for m in (*names, *(("scan",) if scan else ()))}
    words = stored(encode.distinct_sets(encode.keep_strings(load.records.select(F.col("title").alias("record_id"), "title").distinct()))[0].select("set_id", "toks"), "sweep-strings")
    named = stored(encode.with_anchor(load.labels.select("label_id", "entity_id", F.lit(1).alias("tier"), F.array_sort("tokens").alias("toks"))), "sweep-string-labels")
    lexical = stored(encode.labels(load.labels, vocab.build(load.labels, "lexical")), "sweep-lexical")
    by_name = stored(encode.distinct_sets(encode.titles(load.records.select(F.col("title").alias("record_id"), "title").distinct(), vocab.build(load.labels, "lexical")))[0].select("set_id", "toks"), "sweep-lexical-sets")
    out["strings"], out["integers_same_order"] = _seconds(lambda: matchers.anchor(words, named)), _seconds(lambda: matchers.anchor(by_name, lexical))
    work = measures.work(sets, first, decide.unique_entity(matchers.anchor_pairs(sets, first), first)).first().asDict()
    return out | {f"n_{k}": v for k, v in work.items()} | {"sets": sets.count(), "labels": first.count()}


def reading_share(spark: SparkSession, sf_dir: str, folder: str, readers: tuple[int, ...] = (1, 8)) -> dict[str, float]:
    """Pages as one JSON file each: seconds to read them with few and many readers, and shares of reading and cleaning.

    The files are written below ``folder`` first, a site to a folder, outside the clock.
    """
    pages = workloads.pages(spark, sf_dir)
    rows = pages.select("site", "record_id", F.to_json(F.create_map(F.lit("page title"), F.col("title"), F.lit("n"), F.col("record_id"))).alias("value"))
    n = rows.count()
    rows.select("site", "value").repartitionByRange(max(n, 1), "site", "value").write.mode("overwrite").option("maxRecordsPerFile", 1).partitionBy("site").text(folder)
    specs = lambda: tables.read_specs(spark, f"{folder}/*/*.txt")
    out: dict[str, float] = {"files": n}
    for r in readers:
        out[f"read_{r}"] = _seconds(lambda r=r: specs().coalesce(r))
    out["clean_literal"] = _seconds(lambda: specs().select("record_id", text.clean("title").alias("t")))
    out["clean_regex"] = _seconds(lambda: specs().select("record_id", text.clean("title", "regex").alias("t")))
    out["parquet_titles"] = _seconds(lambda: pages)
    load = workloads.w2(spark, sf_dir)
    own = workloads.Workload(load.labels, specs().select("record_id", "title"), None, load.non_critical)
    out["resolved_from_files"] = _seconds(own.resolved)
    return out
