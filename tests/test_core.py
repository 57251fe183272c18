"""Worked miniature example, matcher equality, properties, plans and sinks."""

from __future__ import annotations

import itertools
import random

import pytest
from pyspark.sql import functions as F

from label_resolver.functions import sets, sqlapi, text, udx
from label_resolver.operators import baselines, clusters, curate, decide, encode, labels, matchers, measures, simplify, vocab
from label_resolver.plans import resolve, workloads
from label_resolver.sources import sinks, tables

LINES = ["acme nova 7", "acme nova 7 mark two", "acme pix 75,acme digi 75", "zen d70"]
NON_CRITICAL = ("nova", "pix", "digi")
TITLES = {"acme nova 7 mark two kit": ("e2", 1), "two acme 7 bag nova": ("e1", 1), "acme 75 black": ("e3", 2), "zen d70 acme digi 75": (None, 1), "tripod": (None, None), "": (None, None), "acme acme nova 7": ("e1", 1)}


@pytest.fixture(scope="module")
def mini(spark):
    lines = spark.createDataFrame([(x,) for x in LINES], "value string")
    tagged = labels.assign_entity_ids(labels.parse_label_lines(lines)).persist()
    names = {r.entity_id: f"e{LINES.index(next(x for x in LINES if r.label_key in [' '.join(sorted(a.split())) for a in x.split(',')])) + 1}" for r in tagged.collect()}
    records = spark.createDataFrame([(str(i), t) for i, t in enumerate(TITLES)], "record_id string, title string")
    return tagged, names, records


@pytest.fixture(scope="module")
def prepared(mini):
    """The encoded miniature catalogue by order of its dictionary."""
    tagged, _, records = mini
    out = {}
    for order in ("rare_first", "lexical"):
        p = resolve.prepare(tagged, NON_CRITICAL, order)
        out[order] = p, encode.titles(records, p.vocab).persist()
    return out


@pytest.mark.parametrize("matcher", ["scan", "anchor", "anchor_pairs", "anchor_ranges", "counting", "trie", "trie_levels"])
@pytest.mark.parametrize("order", ["rare_first", "lexical"])
def test_miniature_example(mini, prepared, matcher, order):
    _, names, _ = mini
    p, described = prepared[order]
    got = {r.record_id: r for r in resolve.resolve(described, p.encoded, p.reduced, matcher=matcher).collect()}
    for i, (title, (entity, tier)) in enumerate(TITLES.items()):
        r = got[str(i)]
        assert (names.get(r.entity_id), r.tier) == (entity, tier), title
        assert r.status == ("unique" if entity else "ambiguous" if tier else "none")


def test_aliases_share_an_id(mini):
    tagged, _, _ = mini
    ids = {r.label_key: r.entity_id for r in tagged.collect()}
    assert ids["75 acme digi"] == ids["75 acme pix"] and len(set(ids.values())) == 4


def test_reduced_labels(mini):
    tagged, _, _ = mini
    p = resolve.prepare(tagged, NON_CRITICAL)
    reduced = simplify.reduce(tagged, NON_CRITICAL)
    assert sorted(" ".join(sorted(r.tokens)) for r in reduced.collect()) == ["7 acme", "7 acme mark two", "75 acme", "75 acme"]
    assert simplify.collisions(p.reduced).count() == 0  # equal sets, one entity
    by_rule = simplify.reduce(tagged, keep=simplify.critical_rule(["acme", "zen"]))
    assert {" ".join(sorted(r.tokens)) for r in by_rule.collect()} == {"acme"}  # plain numbers aren't mixed tokens
    again = simplify.reduce_encoded(p.encoded, p.vocab, NON_CRITICAL)
    key = lambda d: sorted((r.label_id, tuple(r.toks)) for r in d.collect())
    assert key(again) == key(p.reduced)
    assert simplify.reduce(tagged, ("zen", "d70")).count() == 0  # emptied labels vanish


def random_case(spark, seed, n_labels=6, n_titles=60, tokens=8):
    r = random.Random(seed)
    ls = [(i, r.randint(1, 4), 1, sorted(r.sample(range(1, tokens + 1), r.randint(1, 4)))) for i in range(n_labels)]
    ts = [(str(i), sorted(r.sample(range(1, tokens + 1), r.randint(0, 7)))) for i in range(n_titles)]
    lab = encode.with_anchor(spark.createDataFrame(ls, "label_id long, entity_id long, tier int, toks array<int>"))
    return ls, ts, lab, spark.createDataFrame(ts, "set_id string, toks array<int>")


@pytest.mark.parametrize("seed", range(3))
def test_matchers_agree_with_brute_force(spark, seed):
    ls, ts, lab, st = random_case(spark, seed)
    want = {(s, i) for (s, t), (i, _, _, x) in itertools.product(ts, ls) if set(x) <= set(t)}
    for name, m in matchers.MATCHERS.items():
        assert {(r.set_id, r.label_id) for r in m(st, lab).collect()} == want, name
    voc = spark.createDataFrame([(str(i), i, 9 - i) for i in range(1, 9)], "token string, token_id int, df long")
    assert {(r.set_id, r.label_id) for r in matchers.anchor(st, lab, anchor_policy="rarest", vocab=voc).collect()} == want
    greedy, restart = ({(r.set_id, r.label_id) for r in matchers.trie(st, lab, m).collect()} for m in ("greedy", "greedy_restart"))
    assert greedy <= restart <= want
    found = matchers.anchor(st, lab)
    sub = {(s, i) for s, i in want if not any(j != i and (s, j) in want and set(ls[i][3]) < set(ls[j][3]) for j in range(len(ls)))}
    assert {(r.set_id, r.label_id) for r in decide.maximal(found, lab).collect()} == sub
    assert {(r.set_id, r.label_id) for r in decide.maximal_by_lattice(found, decide.label_lattice(lab)).collect()} == sub
    dec = {r.set_id: r for r in decide.unique_entity(found, lab).collect()}
    for s in {s for s, _ in want}:
        ents = {ls[i][1] for t, i in sub if t == s}
        assert dec[s].entity_id == (min(ents) if len(ents) == 1 else None) and dec[s].n_maximal == sum(t == s for t, _ in sub)


def test_trie_walks_lose_what_they_should():
    root = matchers.build_trie([(1, 1, 1, [1, 3]), (2, 2, 1, [1, 2, 4])])
    assert matchers.walk(root, [1, 2, 3]) == [(1, 1, 1)] and not matchers.walk(root, [1, 2, 3], "greedy") and not matchers.walk(root, [1, 2, 3], "greedy_restart")
    root = matchers.build_trie([(1, 1, 1, [1, 2]), (2, 2, 1, [3, 4])])
    assert matchers.walk(root, [1, 3, 4]) == [(2, 2, 1)] == matchers.walk(root, [1, 3, 4], "greedy_restart") and not matchers.walk(root, [1, 3, 4], "greedy")


def test_reduced_collection_may_leave_unaffected_labels_out(mini):
    tagged, _, records = mini
    p = resolve.prepare(tagged, NON_CRITICAL)
    full = encode.labels(simplify.reduce(tagged, NON_CRITICAL, keep_unaffected=True), p.vocab, tier=2)
    d = encode.titles(records, p.vocab)
    key = lambda r2: sorted((r.record_id, r.entity_id, r.status) for r in resolve.resolve(d, p.encoded, r2).collect())
    assert key(p.reduced) == key(full)


def test_encoding_forms_agree(mini):
    tagged, _, records = mini
    v = vocab.build(tagged)
    rows = lambda d: sorted((r.record_id, tuple(r.toks)) for r in d.collect())
    assert rows(encode.titles(records, v)) == rows(encode.titles(records, v, mode="map"))
    more = vocab.extend(v, tagged.limit(1).withColumn("tokens", F.array(F.lit("brandnew"), F.lit("acme"))))
    old = {r.token: r.token_id for r in v.collect()}
    new = {r.token: r.token_id for r in more.collect()}
    assert new == old | {"brandnew": max(old.values()) + 1}


def test_fuzzy_and_ngrams(spark, mini):
    tagged, names, _ = mini
    p = resolve.prepare(tagged, NON_CRITICAL)
    rec = spark.createDataFrame([("a", "acme novva 7"), ("b", "acmee nova 7 markk two")], "record_id string, title string")
    got = {r.record_id: names.get(r.entity_id) for r in resolve.resolve(encode.fuzzy_titles(rec, p.vocab), p.encoded).collect()}
    assert got == {"a": "e1", "b": "e2"}
    one = spark.createDataFrame([("red car blue",), ("x",), ("",)], "t string").select(text.token_set("t", (1, 2)).alias("s")).collect()
    assert [r.s for r in one] == [["blue", "car", "car_blue", "red", "red_car"], ["x"], []]


def test_text_functions(spark):
    df = spark.createDataFrame([("<html><TITLE>A &amp; B %%% 2x*</title>", '{"page title": "T 1", "brand": "b"}', "https://m.shop.example.org/x?y")], "h string, j string, u string")
    r = df.select(text.title_from_html("h").alias("t"), text.title_from_json("j").alias("j"), text.site("u").alias("s"), text.has("h", "TITLE").alias("has")).first()
    assert (r.t, r.j, r.s, r.has) == ("A & B %%% 2x*", "T 1", "m.shop.example.org", True)
    both = df.select(text.clean("h").alias("a"), text.clean("h", "regex").alias("b")).first()
    assert both.a == both.b and "%" not in both.a
    assert spark.createDataFrame([("16 MP zoom",)], "t string").select(text.token_set(text.normalise_rules("t", [(r"(\d+) MP", "$1mp")])).alias("s")).first().s == ["16mp", "zoom"]


def test_set_predicates(spark):
    r = spark.sql("select array(1,2) a, array(1,2,3) b, cast(array() as array<int>) e").select(sets.is_subset("a", "b").alias("p"), sets.is_proper_subset("b", "b").alias("q"), sets.is_subset("e", "b").alias("x"), sets.disjoint("a", "e").alias("d"), sets.jaccard("a", "b").alias("j")).first()
    assert (r.p, r.q, r.x, r.d, round(r.j, 3)) == (True, False, False, True, 0.667)
    sqlapi.register(spark)
    r = spark.sql("select lr_tokens('Brand#2 x X') t, lr_is_subset(array('a'), array('a','b')) s, lr_is_proper_subset(array('a'), array('a')) p, lr_clean('A%b') c").first()
    assert (r.t, r.s, r.p, r.c) == (["brand#2", "x"], True, False, "a b")


def test_scores_and_clusters(spark, sf):
    load = workloads.w3(spark, sf)
    _, first, second, d = load.encoded()
    a = resolve.resolve(d, first, second).persist()
    by_count, = measures.pair_scores(a, load.truth).collect()
    pairs = clusters.pairs(a)
    explicit, = measures.pair_scores_explicit(pairs, clusters.pairs(load.truth.withColumnRenamed("true_id", "entity_id"))).collect()
    assert by_count == explicit
    key = lambda p: sorted((r.left_id, r.right_id) for r in p.collect())
    assert key(pairs) == key(clusters.pairs(a, block_rows=2)) and len(key(pairs)) == clusters.pair_count(a).first().pairs
    comp = clusters.components(pairs).groupBy("component").count().count()
    assert comp == clusters.sizes(a).filter("n > 1").count()
    assert measures.pair_scores(a.limit(0), load.truth.limit(0)).first().f == 0


def test_flagship_scores(spark):
    """Both tiers on the middle scale, and what the tiers and curated labels change."""
    sf = "/root/testdata/sf0.01"
    load = workloads.w1(spark, sf)
    _, first, second, d = load.encoded()
    d = d.persist()
    one = measures.pair_scores(resolve.resolve(d, first), load.truth).first()
    two = measures.pair_scores(resolve.resolve(d, first, second), load.truth).first()
    assert (round(one.f, 4), round(two.f, 4)) == (0.7910, 0.9676) and round(two.precision, 4) == 0.9984


def test_baselines(spark, sf):
    load = workloads.w3(spark, sf)
    rec = load.records.limit(80).persist()
    rows = [(r.record_id, set(r.title.lower().split())) for r in rec.collect()]
    want = sorted((min(a, b), max(a, b)) for (a, x), (b, y) in itertools.combinations(rows, 2) if len(x & y) / len(x | y) >= 0.6)
    key = lambda p: sorted((r.left_id, r.right_id) for r in p.collect())
    members = {r.record_id: r.set_id for r in baselines.set_members(rec).collect()}
    assert want == key(baselines.pairwise(rec, "jaccard", 0.6))
    reps = sorted({tuple(sorted((members[a], members[b]))) for a, b in want if members[a] != members[b]})
    assert key(baselines.similarity_pairs(rec, 0.6)) == reps
    assert set(key(baselines.minhash_pairs(rec, 16, 1, 0.6))) <= set(reps)
    v = spark.read.parquet(f"{sf}/embeddings.parquet")
    assert baselines.kmeans(v, 5).select("cluster").distinct().count() == 5
    assert baselines.rules(rec, [("widget", "w")]).filter("entity_key = 'w'").count() == rec.filter("title like '%widget%'").count()


def test_user_defined_forms(spark, mini):
    tagged, names, records = mini
    p = resolve.prepare(tagged, NON_CRITICAL)
    d = encode.titles(records, p.vocab).persist()
    probe = udx.trie_probe(spark, p.encoded)
    want = {}
    for r in matchers.anchor(d.select(F.col("record_id").alias("set_id"), "toks"), p.encoded).collect():
        want.setdefault(r.set_id, []).append(r.label_id)
    assert {r.record_id: list(r.m) for r in d.select("record_id", probe("toks").alias("m")).collect() if r.m} == {k: sorted(v) for k, v in want.items()}
    local = d.select("record_id", udx.row_local_match(p.encoded, "toks").alias("m")).collect()
    assert {r.record_id: sorted(x.label_id for x in r.m) for r in local if r.m} == {k: sorted(v) for k, v in want.items()}
    udx.register_match_labels(spark, p.encoded)
    d.createOrReplaceTempView("described")
    n = spark.sql("select count(*) n from described, lateral match_labels(toks)").first().n
    assert n == sum(map(len, want.values()))
    model = udx.LabelResolver(NON_CRITICAL).fit(tagged)
    assert model.transform(records).filter("status = 'unique'").count() == 4
    g = spark.createDataFrame([(1, [1, 2, 3]), (1, [2, 3]), (2, [5])], "k int, toks array<int>")
    agg = {r.k: (list(r.u), list(r.i)) for r in g.groupBy("k").agg(udx.set_union_agg("toks").alias("u"), udx.set_intersect_agg("toks").alias("i")).collect()}
    assert agg == {1: ([1, 2, 3], [2, 3]), 2: ([5], [5])} and {r.k: list(r.core) for r in udx.common_core(g, "k").collect()} == {1: [2, 3], 2: [5]}


def test_label_training(spark):
    rec = spark.createDataFrame([("1", "a.shop", "Acme X1 sale"), ("2", "a.shop", "Acme X2 sale"), ("3", "b.shop", "%%% junk ***")], "record_id string, site string, title string")
    assert [r.site for r in labels.clean_sites(rec).collect()] == ["a.shop"]
    stops = labels.derive_stop_words(rec, 2)
    key = lambda d: sorted(" ".join(r.tokens) for r in d.collect())
    assert key(labels.clean_site_labels(rec, ["a.shop"], ["sale"])) == ["acme x1", "acme x2"] and key(labels.clean_site_labels(rec, labels.clean_sites(rec), stops)) == ["x1", "x2"]
    ragged = spark.createDataFrame([("1", {"brand": "A", "model": "M1"}), ("2", {"brand": "B"})], "record_id string, attrs map<string,string>")
    assert key(labels.attribute_labels(ragged)) == ["a m1"] and key(labels.attribute_labels(ragged, require_all=False)) == ["a m1", "b"]
    syn = labels.synonym_labels(spark.createDataFrame([("e1", "one a"), ("e1", "one b"), ("e2", "one b"), ("e3", "z")], "entity_key string, alias string"))
    merged = labels.assign_entity_ids(syn, merge_aliases=True)
    assert merged.select("entity_id").distinct().count() == 2 and labels.assign_entity_ids(syn, method="hash").select("entity_id").distinct().count() == 3
    assert {r.origin: r.n for r in measures.label_counts(labels.merge_labels(syn, labels.clean_site_labels(rec, ["a.shop"]))).collect()} == {"synonym": 4, "clean_site": 2, "all": 6}


def test_sinks_and_sources(spark, mini, tmp_path):
    tagged, _, records = mini
    labels.write_label_lines(tagged, str(tmp_path / "lines"))
    key = lambda d: sorted(" ".join(r.tokens) for r in d.collect())
    assert key(labels.read_label_lines(spark, str(tmp_path / "lines"))) == sorted(tagged.select("label_key").toPandas().label_key)
    from label_resolver.sources import label_lines

    label_lines.register(spark)
    assert key(spark.read.format("label_lines").load(str(tmp_path / "lines"))) == sorted(tagged.select("label_key").toPandas().label_key)
    labels.label_lines(tagged).select("value").write.format("label_lines").mode("append").save(str(tmp_path / "own"))
    assert labels.read_label_lines(spark, str(tmp_path / "own")).count() == tagged.count()
    p = resolve.prepare(tagged, NON_CRITICAL)
    a = resolve.resolve(encode.titles(records, p.vocab), p.encoded, p.reduced)
    sinks.write_pairs(clusters.pairs(a), str(tmp_path / "pairs"))
    assert tables.read_any(spark, str(tmp_path / "pairs"), "csv", "left_id string, right_id string").count() == clusters.pair_count(a).first().pairs
    sinks.save_labels(p.encoded, "saved_labels", 4)
    assert spark.table("saved_labels").count() == p.encoded.count()
    for s, n, doc in (("shop", "1", '{"page title": "A x", "brand": "B"}'), ("web", "2", '{"page title": "C", "zoom": "3x", "n": 4}')):
        (tmp_path / "specs" / s).mkdir(parents=True)
        (tmp_path / "specs" / s / f"{n}.json").write_text(doc)
    got = {r.record_id: r for r in tables.read_specs(spark, str(tmp_path / "specs" / "*" / "*.json")).collect()}
    assert got["shop/1"].title == "A x" and got["shop/1"].attrs == {"brand": "B"} and got["web/2"].attrs["n"] == "4" and got["web/2"].site == "web"


def test_plans(spark, sf):
    load = workloads.w1(spark, sf)
    _, first, _, d = load.encoded()
    plan = matchers.anchor(d.select(F.col("record_id").alias("set_id"), "toks"), first)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoop" not in plan and "Python" not in plan
    scan = load.records._jdf.queryExecution().executedPlan().toString()
    assert "l_comment" not in scan and "l_tax" not in scan
    titles = workloads.pages(spark, sf).select("site")._jdf.queryExecution().executedPlan().toString()
    assert "html" not in titles


def test_curation(spark, sf):
    load = workloads.w1t(spark, sf)
    _, first, second, d = load.encoded()
    a = resolve.resolve(d, first)
    top = curate.unmatched_report(a, load.records, 5).collect()
    assert len(top) == 5 and top[0].n >= top[4].n
    curve = curate.coverage_curve(a).orderBy("rank").collect()
    assert curve[-1].covered == a.filter("entity_id is not null").count()
    assert measures.ratio({"a": 2.0, "b": 1.0}, "b") == {"a": 2.0, "b": 1.0}
    assert set(measures.phase_times({"titles": lambda: d})) == {"titles"} and measures.time_resolution(lambda: a, 1)["median_s"] > 0
