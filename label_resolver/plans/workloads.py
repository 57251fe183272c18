"""The experiment workloads on the given tables: labels, records and, where known, the truth."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text
from ..operators import encode, labels, simplify, vocab
from ..sources.tables import table
from . import resolve


@dataclass
class Workload:
    """``labels`` with ids, ``records(record_id, title, ...)``, ``truth(record_id, true_id)``, and tokens that reduction removes."""

    labels: DataFrame
    records: DataFrame
    truth: DataFrame | None = None
    non_critical: DataFrame | None = None

    def encoded(self, order: str = "rare_first") -> tuple[DataFrame, DataFrame, DataFrame | None, DataFrame]:
        """``vocab, labels, reduced labels, record sets`` of the workload."""
        tokens, first, second = self.model(order)
        return tokens, first, second, encode.titles(self.records, tokens)

    def model(self, order: str = "rare_first") -> tuple[DataFrame, DataFrame, DataFrame | None]:
        """``vocab, labels, reduced labels``, each written once."""
        tokens = vocab.build(self.labels, order)
        return tokens, *resolve.tiers(self.labels, tokens, None if self.non_critical is None else simplify.reduce_listed(self.labels, self.non_critical))

    def resolved(self, cascade: bool = True, **options) -> DataFrame:
        """The assignment of the workload's records."""
        tokens, first, second = self.model()
        return resolve.resolve_titles(self.records, tokens, first, second if cascade else None, **options)


def adjective() -> Column:
    return F.split_part("p_name", F.lit(" "), F.lit(1))


def noun() -> Column:
    return F.split_part("p_name", F.lit(" "), F.lit(2))


def size() -> Column:
    return F.concat(F.lit("sz"), F.col("p_size").cast("string"))


def offer_id() -> Column:
    """Line items have no shorter key."""
    return F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long"))


def _parts(part: DataFrame, *attrs: Column) -> DataFrame:
    named = part.select(*[a.alias(f"_{i}") for i, a in enumerate(attrs)])
    return labels.attribute_labels(named, tuple(f"_{i}" for i in range(len(attrs))))


def _adjectives(part: DataFrame) -> DataFrame:
    return part.select(F.lower(adjective()).alias("token")).distinct()


def _offers(spark: SparkSession, sf_dir: str, with_size: bool = True) -> DataFrame:
    """Offers with one of two titles of their part, with or without the adjective; both are made once per part."""
    part, line = table(spark, sf_dir, "part"), table(spark, sf_dir, "lineitem")
    end = [noun(), *([size()] if with_size else [])]
    true_id = text.key_of(text.token_set(F.concat_ws(" ", "p_brand", adjective(), *end)))
    named = part.select("p_partkey", F.concat_ws(" ", "p_brand", adjective(), *end, "p_type").alias("_full"), F.concat_ws(" ", "p_brand", *end, "p_type").alias("_short"), true_id.alias("true_id"))
    rows = line.join(named, F.col("l_partkey") == F.col("p_partkey"))
    dropped = (F.col("l_orderkey") + F.col("l_linenumber") + F.col("l_partkey")) % 5 == 0
    return rows.select(offer_id().alias("record_id"), F.when(dropped, F.col("_short")).otherwise(F.col("_full")).alias("title"), "true_id")


def w1(spark: SparkSession, sf_dir: str, held_out: bool = False) -> Workload:
    """Catalogue offers against brand, adjective, noun and size of the parts; ``held_out`` leaves every tenth part's label out."""
    part, offers = table(spark, sf_dir, "part"), _offers(spark, sf_dir)
    own = part.filter("p_partkey % 10 <> 0") if held_out else part
    raw = _parts(own, F.col("p_brand"), adjective(), noun(), size())
    return Workload(labels.assign_entity_ids(raw), offers.select("record_id", "title"), offers.select("record_id", "true_id"), _adjectives(part))


def w1t(spark: SparkSession, sf_dir: str) -> Workload:
    return w1(spark, sf_dir, held_out=True)


def w1s(spark: SparkSession, sf_dir: str) -> Workload:
    """Short labels that several parts share."""
    part, offers = table(spark, sf_dir, "part"), _offers(spark, sf_dir, with_size=False)
    return Workload(labels.assign_entity_ids(_parts(part, F.col("p_brand"), adjective(), noun())), offers.select("record_id", "title"), offers.select("record_id", "true_id"), _adjectives(part))


def w1n(spark: SparkSession, sf_dir: str) -> Workload:
    """Nested labels: base models lack the adjective that others have."""
    part, line = table(spark, sf_dir, "part"), table(spark, sf_dir, "lineitem")
    base = adjective().isin("old", "new")
    words = F.concat_ws(" ", "p_brand", F.when(~base, adjective()), noun(), size())
    raw = part.select(text.token_set(words).alias("tokens")).distinct().select(text.key_of("tokens").alias("entity_key"), F.lit("attribute").alias("origin"), "tokens")
    rows = line.join(part, F.col("l_partkey") == F.col("p_partkey")).select(offer_id().alias("record_id"), F.concat_ws(" ", words, "p_type").alias("title"), text.key_of(text.token_set(words)).alias("true_id"))
    return Workload(labels.assign_entity_ids(raw), rows.select("record_id", "title"), rows.select("record_id", "true_id"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.col("page_id").cast("string").alias("record_id"), text.site("url").alias("site"), text.title_from_html("html").alias("title"))


def w2(spark: SparkSession, sf_dir: str, prefix: str = "blog.", min_df: int = 10) -> Workload:
    """Page titles: labels from hosts with the prefix, records from all others."""
    rows = pages(spark, sf_dir)
    raw = labels.clean_site_labels(rows, None, labels.derive_stop_words(rows, min_df), prefix=prefix)
    others = rows.filter(~F.col("site").startswith(prefix))
    return Workload(labels.assign_entity_ids(raw), others, others.select("record_id", text.key_of(text.token_set("title")).alias("true_id")))


def w3(spark: SparkSession, sf_dir: str) -> Workload:
    """Parts themselves, small enough for explicit pairs."""
    part = table(spark, sf_dir, "part")
    rows = part.select(F.col("p_partkey").cast("string").alias("record_id"), F.concat_ws(" ", "p_brand", F.when(F.col("p_partkey") % 5 != 0, adjective()), noun(), "p_type").alias("title"), text.key_of(text.token_set(F.concat_ws(" ", "p_brand", adjective(), noun()))).alias("true_id"))
    return Workload(labels.assign_entity_ids(_parts(part, F.col("p_brand"), adjective(), noun())), rows.select("record_id", "title"), rows.select("record_id", "true_id"), _adjectives(part))


def w4(spark: SparkSession, sf_dir: str) -> Workload:
    """Two names per nation; customers use one or the other."""
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    named = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", F.concat(F.col("r_name"), F.lit(" n"), F.col("n_nationkey")).alias("other"))
    raw = labels.synonym_labels(named.select(F.col("n_nationkey").cast("string").alias("entity_key"), F.explode(F.array("n_name", "other")).alias("alias")))
    rows = table(spark, sf_dir, "customer").join(F.broadcast(named), F.col("c_nationkey") == F.col("n_nationkey"))
    rows = rows.select(F.col("c_custkey").cast("string").alias("record_id"), F.concat_ws(" ", "c_name", F.when(F.col("c_custkey") % 2 == 0, F.col("n_name")).otherwise(F.col("other"))).alias("title"), F.col("c_nationkey").cast("string").alias("true_id"))
    return Workload(labels.assign_entity_ids(raw), rows.select("record_id", "title"), rows.select("record_id", "true_id"))


def _passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("string").alias("entity_key"), F.lit("passage").alias("origin"), text.token_set("text").alias("tokens")).filter(F.size("tokens") > 0)
    return labels.assign_entity_ids(raw)


def w5(spark: SparkSession, sf_dir: str) -> Workload:
    """Benchmark passages as labels in long documents."""
    return Workload(_passages(spark, sf_dir), table(spark, sf_dir, "documents").select(F.col("doc_id").cast("string").alias("record_id"), F.coalesce("text", F.lit("")).alias("title")))


def w6(spark: SparkSession, sf_dir: str) -> Workload:
    """The same labels where none occurs."""
    rows = table(spark, sf_dir, "conversations").select(F.concat_ws("-", "conv_id", "turn").alias("record_id"), F.coalesce("text", F.lit("")).alias("title"))
    return Workload(_passages(spark, sf_dir), rows)


def head() -> Column:
    """A document's first line, which stands for its title."""
    return F.split_part(F.coalesce("text", F.lit("")), F.lit("\n"), F.lit(1))


def w7(spark: SparkSession, sf_dir: str) -> Workload:
    """Heads of documents judged good are labels for the heads of the others."""
    docs = table(spark, sf_dir, "documents").select("doc_id", head().alias("title"))
    good = table(spark, sf_dir, "labels").filter("quality = 1").select("doc_id").distinct()
    trusted = docs.join(good, "doc_id", "left_semi").withColumn("site", F.lit("trusted"))
    rows = docs.join(good, "doc_id", "left_anti").select(F.col("doc_id").cast("string").alias("record_id"), "title")
    return Workload(labels.assign_entity_ids(labels.clean_site_labels(trusted, ["trusted"])), rows, rows.select("record_id", text.key_of(text.token_set("title")).alias("true_id")))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with the ragged attributes as a map and the title made of type and attribute."""
    attrs = F.from_json("props", "map<string,string>")
    return table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", F.col("event_id").cast("string").alias("record_id"), F.concat_ws(" ", "event_type", F.concat(F.lit("k"), text.attr(attrs, "k"))).alias("title"), attrs.alias("attrs"), "event_type")


def w9(spark: SparkSession, sf_dir: str) -> Workload:
    """Attribute pairs of ragged JSON; only even values have labels."""
    rows = events(spark, sf_dir)
    k = text.attr("attrs", "k")
    raw = labels.attribute_labels(rows.filter(k.cast("int") % 2 == 0).select("event_type", F.concat(F.lit("k"), k).alias("kv")), ("event_type", "kv"))
    return Workload(labels.assign_entity_ids(raw), rows.select("record_id", "title"), rows.select("record_id", text.key_of(text.token_set("title")).alias("true_id")))


WORKLOADS = {"w1": w1, "w1t": w1t, "w1s": w1s, "w1n": w1n, "w2": w2, "w3": w3, "w4": w4, "w5": w5, "w6": w6, "w7": w7, "w9": w9}
