"""Queries for variants, ablations and baselines beside the main registry, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import registry as R
from .functions import text
from .operators import baselines, decide, encode, labels, matchers, measures, simplify, vocab
from .plans import experiments, resolve, workloads
from .sources.tables import table

_Q = chr(39)
UNIT_RULES = [(r"\bsz(\d+)\b", "$1in")]
#: Similarities at which the unsupervised baseline is run against the labels.
SIMILARITIES = (0.7, 0.75, 0.9)


def _as_text(ids: str) -> F.Column:
    return F.concat_ws(",", F.col(ids).cast("array<string>"))


def label_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Label rows by source after merging the three of them: clean titles, synonyms, attribute pairs."""
    raw = [w.labels.select(F.col("label_key").alias("entity_key"), "origin", "tokens") for w in (workloads.w1(spark, sf_dir), workloads.w2(spark, sf_dir), workloads.w4(spark, sf_dir))]
    return measures.label_counts(labels.merge_labels(*raw))


def merged_entities(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Alias chains: a nation shares one alias with the nation before and one with the nation after, five to a chain."""
    n = F.col("n_nationkey").cast("int")
    link = F.when(n % 5 < 4, F.concat(F.lit("link "), n + 1))
    own = F.when(n % 5 > 0, F.concat(F.lit("link "), n))
    names = table(spark, sf_dir, "nation").select(n.cast("string").alias("entity_key"), F.explode(F.array("n_name", own, link)).alias("alias")).filter("alias is not null")
    merged = labels.assign_entity_ids(labels.synonym_labels(names), merge_aliases=True)
    return merged.select("label_id", "entity_id", "alias_no", "label_key")


def listed_stop_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clean-site labels with a stop list given by hand."""
    raw = labels.clean_site_labels(workloads.pages(spark, sf_dir), None, ("the", "and", "of"), prefix="blog.")
    return raw.select("entity_key")


def reduced_by_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels cut to what mixes letters and digits."""
    w = workloads.w1(spark, sf_dir)
    return simplify.reduce(w.labels, keep=simplify.critical_rule([])).select("label_id", "entity_id", text.key_of("tokens").alias("reduced_key"))


def vocab_extended(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dictionary of the nation names with the tokens of the event labels added."""
    return vocab.extend(vocab.build(workloads.w4(spark, sf_dir).labels), workloads.w9(spark, sf_dir).labels)


def encoded_titles(mode: str) -> R.Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = workloads.w3(spark, sf_dir)
        return encode.titles(w.records, vocab.build(w.labels, "lexical"), mode).select("record_id", _as_text("toks").alias("toks"))

    return query


def string_assign(w: str) -> R.Query:
    """The same resolution on sets of strings instead of integers."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        load = workloads.WORKLOADS[w](spark, sf_dir)
        return experiments.resolve_strings(load)

    return query


def explained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The surviving labels of every matched set as text."""
    w = workloads.w3(spark, sf_dir)
    _, first, _, described = w.encoded()
    sets = encode.distinct_sets(described)[0].select("set_id", "toks")
    return decide.explain(decide.maximal(matchers.anchor_pairs(sets, first), first), w.labels).select("set_id", "surviving")


def clean_titles(mode: str) -> R.Query:
    return lambda spark, sf_dir: workloads.pages(spark, sf_dir).select("record_id", text.clean("title", mode).alias("clean"))


def literal_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").groupBy(text.has("html", "<article>").alias("found")).agg(F.count("*").alias("n"))


def normalised_titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Titles with the size written as a number and its unit, by rule."""
    w = workloads.w1(spark, sf_dir)
    return w.records.select("record_id", text.key_of(text.token_set(text.normalise_rules("title", UNIT_RULES))).alias("title_key"))


def similarity_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unsupervised clusters at several similarities against the labels: F of each."""
    w = workloads.w3(spark, sf_dir)
    out = measures.pair_scores(w.resolved(), w.truth).withColumn("method", F.lit("labels"))
    for s in SIMILARITIES:
        grouped = w.records.join(baselines.similarity_clusters(w.records, s), "record_id", "left").select("record_id", F.col("component").alias("entity_id"))
        out = out.unionByName(measures.pair_scores(grouped, w.truth).withColumn("method", F.lit(f"similarity {s}")))
    return out


def kmeans_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k-means on the vectors with as many clusters as classes, as pairs against the classes."""
    v = table(spark, sf_dir, "embeddings")
    k = v.select("label").distinct().count()
    found = baselines.kmeans(v, k).select(F.col("vec_id").alias("record_id"), F.col("cluster").alias("entity_id"))
    return measures.pair_scores(found, v.select(F.col("vec_id").alias("record_id"), F.col("label").alias("true_id")))


def queries() -> dict[str, R.Query]:
    return {
        "w_label_sources": label_sources, "w4_merged_entities": merged_entities, "w2_labels_listed_stops": listed_stop_words, "w1_reduced_by_rule": reduced_by_rule, "w4_vocab_extended": vocab_extended,
        "w3_encoded_titles_join": encoded_titles("join"), "w3_encoded_titles_map": encoded_titles("map"), "w1_assign_strings": string_assign("w1"), "w3_explained": explained,
        "w2_clean_literal": clean_titles("literal"), "w2_clean_regex": clean_titles("regex"), "w2_literal_search": literal_search, "w1_normalised_titles": normalised_titles,
        "w1_match_anchor_pairs": R._matches("w1", "anchor_pairs"), "w1n_ablation": lambda s, d: experiments.ablation(s, d, "w1n"), "w1_ablation": lambda s, d: experiments.ablation(s, d, "w1"),
        "w3_similarity_scores": similarity_scores, "w8_kmeans_scores": kmeans_scores,
    }


# --- SQL -----------------------------------------------------------------------
def _ids(lab: str) -> str:
    """``v(token, id)`` in rare-first order over ``lab``."""
    return f"lt_ AS (SELECT label_id, unnest(lt) AS token FROM {lab}), v AS (SELECT token, row_number() OVER (ORDER BY count(*), token) AS id FROM lt_ GROUP BY token)"


def walks_sql() -> str:
    """The three walks over the trie of nested labels, as recursive queries over paths."""
    lab, rec, _ = R._SQL_W["w1n"]
    enc = f"WITH RECURSIVE {lab}, {rec}, {_ids('lab')}, el AS (SELECT label_id, list(id ORDER BY id) AS p FROM lt_ JOIN v USING (token) GROUP BY label_id), nodes AS (SELECT DISTINCT array_to_string(p[1:k], ',') AS path FROM (SELECT p, unnest(range(1, len(p) + 1)) AS k FROM el)), ends AS (SELECT label_id, array_to_string(p, ',') AS path FROM el), "
    sets = "kn AS (SELECT DISTINCT list(DISTINCT id ORDER BY id) AS t FROM (SELECT record_id, unnest(tt) AS token FROM rec) JOIN v USING (token) GROUP BY record_id), "
    step = "walk AS (SELECT t, s, s AS i, '' AS path FROM starts UNION ALL SELECT w.t, w.s, w.i + 1, CASE WHEN n.path IS NOT NULL THEN n.path ELSE w.path END FROM walk w LEFT JOIN nodes n ON n.path = CASE WHEN w.path = '' THEN '' ELSE w.path || ',' END || w.t[w.i] WHERE w.i <= len(w.t)), "
    starts = "starts AS (SELECT t, 1 AS s, 'greedy' AS mode FROM kn UNION ALL SELECT t, s, 'greedy_restart' FROM (SELECT t, unnest(range(1, len(t) + 1)) AS s FROM kn) JOIN nodes ON path = CAST(t[s] AS VARCHAR)), "
    step = step.replace("SELECT t, s, s AS i", "SELECT t, mode, s AS i").replace("w.t, w.s,", "w.t, w.mode,")
    return enc + sets + starts + step + (
        "hits AS (SELECT DISTINCT mode, t, label_id FROM walk JOIN ends USING (path) UNION SELECT 'complete', t, label_id FROM kn JOIN el ON list_has_all(t, p)) "
        "SELECT mode, count(*) AS matches FROM hits GROUP BY mode"
    )


def _variant_sql(name: str, sql: str) -> str:
    return f"SELECT {_Q}{name}{_Q} AS variant, * FROM ({sql})"


def _no_cleaning(rec: str) -> str:
    """Titles split at blanks as they are written."""
    return rec.replace("regexp_extract_all(lower(", "string_split((", 1).replace(f", '{R.TOK}')", ", ' ')", 1)


def ablation_sql(w: str) -> str:
    lab, rec, reduces = R._SQL_W[w]
    full = R._ctes(w, cascade=True) + R._SCORE
    parts = [("full", full), ("all_matches_kept", R._ctes(w, cascade=True, maximal=False) + R._SCORE)]
    if reduces:
        parts.append(("one_tier", R._ctes(w) + R._SCORE))
    parts.append(("no_cleaning", R._ctes((lab, _no_cleaning(rec), reduces), cascade=True) + R._SCORE))
    return " UNION ALL ".join(_variant_sql(n, s) for n, s in parts)


_NGRAM = "list_sort(list_distinct(list_concat({w}, list_transform(range(1, greatest(len({w}), 1)), lambda i: {w}[i] || '_' || {w}[i + 1]))))"


def _grams(expr: str) -> str:
    return _NGRAM.format(w=f"regexp_extract_all(lower({expr}), '{R.TOK}')")


def oracle_sql() -> dict[str, str]:
    w1, w3, w4, w9 = (R._SQL_W[x] for x in ("w1", "w3", "w4", "w9"))
    drop = f"CASE WHEN p_partkey % 5 <> 0 THEN {R._ADJ} END"
    # pairs of neighbouring words as tokens
    by_grams = (R._lab(_grams(f"concat_ws(' ', p_brand, {R._ADJ}, {R._NOUN})"), "FROM part"), f"rec AS (SELECT CAST(p_partkey AS VARCHAR) AS record_id, {_grams(f'concat_ws({_Q} {_Q}, p_brand, {drop}, {R._NOUN}, p_type)')} AS tt, '' AS true_id FROM part)", False)
    grams = R._ctes(by_grams) + R._ASG
    # misspelt nouns, with exact tokens and with tokens one edit away
    spoilt = w3[1].replace(f"concat_ws({_Q} {_Q}, p_brand, {drop}", f"regexp_replace(concat_ws({_Q} {_Q}, p_brand, {drop}", 1).replace("p_type)", "p_type), '\\b(widget|gizmo|anvil|plate)\\b', 'x\\1', 'g')", 1)
    near = spoilt.replace("rec AS", "raw AS", 1) + ", vo AS (SELECT DISTINCT unnest(lt) AS token FROM lab), rw AS (SELECT DISTINCT unnest(tt) AS word FROM raw), nr AS (SELECT word, word AS token FROM rw WHERE word IN (SELECT token FROM vo) UNION SELECT word, token FROM rw JOIN vo ON length(word) >= 4 AND length(token) >= 4 AND levenshtein(word, token) <= 1 WHERE word NOT IN (SELECT token FROM vo)), rec AS (SELECT record_id, true_id, coalesce(list(DISTINCT token ORDER BY token) FILTER (token IS NOT NULL), []) AS tt FROM (SELECT record_id, true_id, unnest(tt) AS word FROM raw) LEFT JOIN nr USING (word) GROUP BY record_id, true_id)"
    fuzzy = f"SELECT *, 'exact' AS mode FROM ({R._ctes((w3[0], spoilt, True), cascade=True) + R._SCORE}) UNION ALL SELECT *, 'fuzzy' AS mode FROM ({R._ctes((w3[0], near, True), cascade=True) + R._SCORE})"

    def similar(least: float, select: str) -> str:
        return f"WITH RECURSIVE {R._W3T}, d AS (SELECT tt, min(record_id) AS rep FROM u WHERE len(tt) > 0 GROUP BY tt), e AS (SELECT a.rep AS x, b.rep AS y FROM d a JOIN d b ON a.rep <> b.rep AND {R._J} >= {least}), reach AS (SELECT rep AS x, rep AS y FROM d UNION SELECT r.x, e.y FROM reach r JOIN e ON r.y = e.x), c AS (SELECT x AS rep, min(y) AS component, count(*) AS n FROM reach GROUP BY x), g AS (SELECT u.record_id, component FROM u JOIN d USING (tt) JOIN c USING (rep) WHERE n > 1 OR tt IN (SELECT tt FROM u GROUP BY tt HAVING count(*) > 1)) {select}"

    truth3 = f"tr AS (SELECT CAST(p_partkey AS VARCHAR) AS record_id, {R.key(R.toks(f'concat_ws({_Q} {_Q}, p_brand, {R._ADJ}, {R._NOUN})'))} AS true_id FROM part)"
    scored = "".join(f" UNION ALL SELECT *, 'similarity {s}' AS method FROM ({similar(s, '').rstrip()}, {truth3}, asg AS (SELECT record_id, component AS entity_id, true_id FROM tr LEFT JOIN g USING (record_id)) {R._SCORE})" for s in SIMILARITIES)
    lexical = f"WITH {w3[0]}, {w3[1]}, v AS (SELECT token, row_number() OVER (ORDER BY token) AS id FROM (SELECT DISTINCT unnest(lt) AS token FROM lab)) SELECT record_id, coalesce(string_agg(CAST(id AS VARCHAR), ',' ORDER BY id), '') AS toks FROM (SELECT record_id, unnest(tt) AS token FROM rec) LEFT JOIN v USING (token) GROUP BY record_id"
    chain = "lk AS (SELECT CAST(n_nationkey AS INTEGER) AS n, n_name FROM nation), al AS (SELECT n, n_name AS a FROM lk UNION ALL SELECT n, 'link ' || n FROM lk WHERE n % 5 > 0 UNION ALL SELECT n, 'link ' || (n + 1) FROM lk WHERE n % 5 < 4), "
    chain += f"ks AS (SELECT DISTINCT n, {R.key(R.toks('a'))} AS k FROM al), mt AS (SELECT n AS a, n AS b FROM lk UNION SELECT mt.a, y.n FROM mt JOIN ks x ON x.n = mt.b JOIN ks y USING (k)), gr AS (SELECT a AS n, min(k) AS g FROM mt JOIN ks ON ks.n = mt.b GROUP BY a), ls AS (SELECT DISTINCT g, k FROM ks JOIN gr USING (n)), ll AS (SELECT g, k, row_number() OVER (ORDER BY g, k) AS label_id FROM ls)"
    vec = "x AS (SELECT vec_id, label, generate_subscripts(embedding, 1) AS i, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings), c AS (SELECT label, list(m ORDER BY i) AS m FROM (SELECT label, i, avg(x) AS m FROM x GROUP BY ALL) GROUP BY label), p AS (SELECT vec_id, arg_min(c.label, list_distance(CAST(embedding AS DOUBLE[]), c.m)) AS predicted FROM embeddings, c GROUP BY vec_id)"
    return {
        "w1_greedy_trie_loss": walks_sql(), "w3_ngram_assign": grams, "w3_fuzzy_scores": fuzzy,
        "w3_similarity_clusters": similar(0.9, "SELECT record_id, component FROM g"),
        "w3_similarity_scores": f"SELECT *, 'labels' AS method FROM ({R._ctes('w3', cascade=True) + R._SCORE})" + scored,
        "w8_centroid_scores": f"WITH {vec} SELECT label, count(*) AS n, count(*) FILTER (label = predicted) AS correct FROM embeddings JOIN p USING (vec_id) GROUP BY label",
        "w_label_sources": f"WITH a AS (WITH {w1[0]} SELECT label_key, 'attribute' AS o FROM lab), b AS (WITH {R._SQL_W['w2'][0]} SELECT label_key, 'clean_site' AS o FROM lab), c AS (WITH {w4[0]} SELECT label_key, 'synonym' AS o FROM lab), m AS (SELECT label_key, min(o) AS origin FROM (SELECT * FROM a UNION ALL SELECT * FROM b UNION ALL SELECT * FROM c) GROUP BY label_key) SELECT origin, count(*) AS n FROM m GROUP BY origin UNION ALL SELECT 'all', count(*) FROM m",
        "w4_merged_entities": f"WITH RECURSIVE {chain} SELECT label_id, min(label_id) OVER (PARTITION BY g) AS entity_id, CAST(row_number() OVER (PARTITION BY g ORDER BY k) AS INTEGER) AS alias_no, k AS label_key FROM ll",
        "w2_labels_listed_stops": f"WITH {R._PAGES}, r AS (SELECT DISTINCT list_sort(list_filter(tt, lambda x: x NOT IN ('the', 'and', 'of'))) AS t FROM pt WHERE site LIKE 'blog.%') SELECT {R.key('t')} AS entity_key FROM r WHERE len(t) > 0",
        "w1_reduced_by_rule": f"WITH {w1[0]}, r AS (SELECT label_id, entity_id, lt, list_filter(lt, lambda x: regexp_matches(x, '\\p{{L}}') AND regexp_matches(x, '\\p{{N}}')) AS k FROM lab) SELECT label_id, entity_id, {R.key('k')} AS reduced_key FROM r WHERE len(k) > 0 AND len(k) < len(lt)",
        "w4_vocab_extended": f"WITH {w4[0]}, a AS (SELECT token, row_number() OVER (ORDER BY count(*), token) AS id, count(*) AS df FROM (SELECT unnest(lt) AS token FROM lab) GROUP BY token), w9 AS (WITH {w9[0]} SELECT unnest(lt) AS token FROM lab), b AS (SELECT token, row_number() OVER (ORDER BY count(*), token) + (SELECT max(id) FROM a) AS id, count(*) AS df FROM w9 WHERE token NOT IN (SELECT token FROM a) GROUP BY token) SELECT token, CAST(id AS INTEGER) AS token_id, df FROM a UNION ALL SELECT token, CAST(id AS INTEGER), df FROM b",
        "w3_encoded_titles_join": lexical, "w3_encoded_titles_map": lexical,
        "w1_assign_strings": R._ctes("w1", cascade=True) + R._ASG,
        "w3_explained": R._named_sql("w3", "mx").rsplit("SELECT set_id, label_key", 1)[0] + "SELECT set_id, string_agg(DISTINCT label_key, ' | ' ORDER BY label_key) AS surviving FROM mx GROUP BY set_id",
        "w2_clean_literal": f"WITH {R._PAGES} SELECT record_id, translate(lower(title), '%*#$&!|<>', '         ') AS clean FROM pg", "w2_clean_regex": f"WITH {R._PAGES} SELECT record_id, regexp_replace(lower(title), '[%*#$&!|<>]', ' ', 'g') AS clean FROM pg",
        "w2_literal_search": "SELECT contains(html, '<article>') AS found, count(*) AS n FROM pages GROUP BY 1",
        "w1_normalised_titles": f"WITH rec AS (SELECT {R._OFFER} AS record_id, regexp_replace(concat_ws(' ', p_brand, {R._DROP}, {R._NOUN}, {R._SZ}, p_type), '\\bsz(\\d+)\\b', '\\1in', 'g') AS t {R._JOIN}) SELECT record_id, {R.key(R.toks('t'))} AS title_key FROM rec",
        "w1_match_anchor_pairs": R._named_sql("w1"), "w1_ablation": ablation_sql("w1"), "w1n_ablation": ablation_sql("w1n"),
    }
