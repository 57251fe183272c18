"""Numbering, closure and encoding at sizes and in shapes that small examples don't reach."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from label_resolver import registry, storage
from label_resolver.operators import clusters, curate, decide, encode, labels, matchers, measures, ranking, vocab
from label_resolver.plans import experiments, resolve, workloads
from label_resolver.sources import sinks, tables
from label_resolver.streaming import stream


def test_numbers_survive_a_lost_cache(spark):
    df = spark.range(5000).select(F.pmod(F.col("id") * 7919, F.lit(5003)).alias("v"))
    numbered = ranking.number_rows(df, ["v"], "n")
    first = {r.v: r.n for r in numbered.collect()}
    spark.catalog.clearCache()
    assert {r.v: r.n for r in numbered.collect()} == first and sorted(first.values()) == list(range(1, 5001))
    assert [first[v] for v in sorted(first)] == list(range(1, 5001))
    summed = ranking.running_sum(df, [F.desc("v")], "v", "total", "rank").orderBy("rank").collect()
    run = 0
    for i, r in enumerate(summed, 1):
        run += r.v
        assert (r["rank"], r.total) == (i, run)
    assert ranking.number_rows(df.limit(0), ["v"], "n").count() == 0


def test_stored_tables_are_short_plans_and_can_be_dropped(spark):
    out = storage.stored(spark.range(10).withColumn("x", F.col("id") * 2), "t")
    assert out.count() == 10 and "Range" not in out._jdf.queryExecution().toString()
    storage.dropped(out)
    import os

    assert not os.path.exists(out._lr_path)


def test_curated_workload_plan_stays_small(spark, sf):
    load = workloads.w1t(spark, sf)
    more = load.labels.select(F.col("label_key").alias("entity_key"), "origin", "tokens")
    for _ in range(3):  # labels made from labels made from labels
        more = labels.assign_entity_ids(labels.add_labels(more, load.labels.limit(5).select("tokens"))).select(F.col("label_key").alias("entity_key"), "origin", "tokens")
    plan = resolve.resolve_titles(load.records, vocab.build(load.labels), *resolve.tiers(load.labels, vocab.build(load.labels)))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") < 20 and more._jdf.queryExecution().optimizedPlan().toString().count("Join") < 5
    auto = measures.pair_scores(load.resolved(), load.truth).first()
    curated = registry.queries()["w1t_pair_scores_curated"](spark, sf).first()
    assert curated.f > auto.f


def test_a_chain_of_a_hundred_links(spark):
    pairs = spark.createDataFrame([(f"r{i:03d}", f"r{i + 1:03d}") for i in range(100)] + [("s1", "s2")], "left_id string, right_id string")
    got = {r.record_id: r.component for r in clusters.components(pairs).collect()}
    assert len(got) == 103 and set(got.values()) == {"r000", "s1"}


def test_repeated_record_ids_keep_their_own_titles(spark):
    lab = labels.assign_entity_ids(labels.parse_label_lines(spark.createDataFrame([("a b",), ("c",)], "value string")))
    v = vocab.build(lab, "lexical")
    rows = spark.createDataFrame([("1", "A b"), ("1", "c x"), (None, "b"), ("2", None), ("3", "nothing")], "record_id string, title string")
    for mode in ("join", "map"):
        assert sorted((r.record_id or "", tuple(r.toks)) for r in encode.titles(rows, v, mode).collect()) == [("", (2,)), ("1", (1, 2)), ("1", (3,)), ("2", ()), ("3", ())]
    got = resolve.resolve_titles(rows, v, *resolve.tiers(lab, v)).collect()
    assert sorted((r.record_id or "", r.status) for r in got) == [("", "none"), ("1", "unique"), ("1", "unique"), ("2", "none"), ("3", "none")]
    assert len({r.entity_id for r in got if r.record_id == "1"}) == 2


def _case(spark, seed):
    r = random.Random(seed)
    ls = [(i, r.randint(1, 5), 1 + i % 2, sorted(r.sample(range(1, 40), r.randint(1, 4)))) for i in range(25)]
    ts = [(str(i), sorted(r.sample(range(1, 40), r.choice((0, 3, 8, 30, 36))))) for i in range(80)]
    return encode.with_anchor(spark.createDataFrame(ls, "label_id long, entity_id long, tier int, toks array<int>")), spark.createDataFrame(ts, "set_id string, toks array<int>"), ls, ts


@pytest.mark.parametrize("seed", range(2))
def test_matchers_on_long_sets_and_in_shuffled_form(spark, seed):
    lab, st, ls, ts = _case(spark, seed)
    want = {(s, i) for s, t in ts for i, _, _, x in ls if set(x) <= set(t)}
    got = lambda d: {(r.set_id, r.label_id) for r in d.collect()}
    assert any(len(t) > matchers.PAIR_TOKENS for _, t in ts)
    assert got(matchers.anchor_pairs(st, lab)) == want == got(matchers.anchor_pairs(st, lab, broadcast=False)) == got(matchers.counting(st, lab, limit=0)) == got(matchers.counting(st, lab))


@pytest.mark.parametrize("fallback", ["no_match", "unresolved"])
def test_both_tiers_at_once_decide_like_one_after_the_other(spark, fallback):
    lab, st, _, _ = _case(spark, 5)
    first, second = lab.filter("tier = 1"), lab.filter("tier = 2")
    key = lambda d: sorted((r.set_id, r.tier, r.entity_id or 0, r.status, r.n_match, r.n_maximal) for r in d.collect())
    forms = [resolve.decide_sets(st, first, second, fallback_on=fallback, together=t, matcher=m) for t in (True, False) for m in ("anchor_pairs", "counting", "trie_levels")]
    assert all(key(f) == key(forms[0]) for f in forms[1:]) and {r[1] for r in key(forms[0])} == {1, 2}


def test_strings_and_integers_agree(spark, sf):
    load = workloads.w1(spark, sf)
    key = lambda d: sorted((r.record_id, r.entity_id or 0, r.status, r.n_match) for r in d.collect())
    assert key(experiments.resolve_strings(load)) == key(load.resolved())


def test_one_shuffle_of_titles(spark, sf):
    load = workloads.w1(spark, sf)
    told = resolve.decide_sets(encode.exact(resolve.distinct_titles(load.records).select("_key", F.split("_key", " ").alias("_w")), (m := load.model())[0]).withColumnRenamed("_key", "set_id"), m[1], m[2])
    plan = told._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "SortMergeJoin" not in plan


def test_reading_from_files(spark, sf, tmp_path):
    got = experiments.reading_share(spark, sf, str(tmp_path / "pages"), (1, 4))
    assert got["files"] == workloads.pages(spark, sf).count() and got["read_1"] > 0 and got["resolved_from_files"] > 0
    specs = tables.read_specs(spark, str(tmp_path / "pages" / "*" / "*.txt"))
    want = workloads.pages(spark, sf)
    assert sorted(r.title for r in specs.collect()) == sorted(r.title for r in want.collect())
    blobs = tables.read_blobs(spark, str(tmp_path / "pages" / "*" / "*.txt"), binary=True)
    assert blobs.count() == got["files"] and bytes(blobs.first().content).startswith(b"{")
    sinks.save_by_site(specs, str(tmp_path / "sites"))
    site = specs.first().site.split("=")[-1]
    pruned = spark.read.parquet(str(tmp_path / "sites")).filter(F.col("site") == specs.first().site)
    assert pruned.count() >= 1 and "PartitionFilters: [isnotnull(site" in pruned._jdf.queryExecution().executedPlan().toString() and site


def test_clock_keeps_nothing(spark, sf):
    load = workloads.w3(spark, sf)
    assert len(experiments.resolution_clock(load, 2)) == 2 and spark.sparkContext._jsc.getPersistentRDDs().isEmpty()
    assert set(experiments.phases(load)) >= {"read", "matched", "assigned"}


def test_explanations_name_the_surviving_labels(spark):
    lab = labels.assign_entity_ids(labels.parse_label_lines(spark.createDataFrame([("a",), ("a b",), ("c",)], "value string")))
    v = vocab.build(lab)
    first, _ = resolve.tiers(lab, v)
    sets = encode.titles(spark.createDataFrame([("1", "a b c")], "record_id string, title string"), v).withColumnRenamed("record_id", "set_id")
    assert [(r.tier, r.surviving) for r in decide.explain(decide.maximal(matchers.anchor(sets, first), first), lab).collect()] == [(1, "a b | c")]


def test_curve_over_many_entities(spark):
    rows = spark.range(3000).select(F.col("id").cast("string").alias("record_id"), F.pmod("id", F.lit(700)).alias("entity_id"))
    curve = curate.coverage_curve(rows).orderBy("rank").collect()
    assert [r["rank"] for r in curve] == list(range(1, 701)) and curve[-1].covered == 3000 and all(a.n >= b.n for a, b in zip(curve, curve[1:]))


def test_streams_meet_within_the_gap(spark, tmp_path):
    import datetime as dt

    t = lambda m: dt.datetime(2024, 1, 1, 1, m)
    spark.createDataFrame([(1, t(0), 7), (2, t(5), 7), (3, t(30), 7), (4, t(5), 8)], "event_id long, ts timestamp, entity_id long").write.parquet(str(tmp_path / "in"))
    read = lambda: stream.event_stream(spark, str(tmp_path / "in"), "event_id long, ts timestamp, entity_id long", 10)
    q = stream.pair_stream(read(), read()).writeStream.format("memory").queryName("met").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert sorted((r.left_id, r.right_id) for r in spark.table("met").collect()) == [(1, 2)]
