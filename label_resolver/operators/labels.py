"""Training: stand-in labels from trusted titles, synonyms and attribute pairs.

Raw labels are rows ``(entity_key, origin, tokens)``; ``assign_entity_ids`` turns them into
``(label_id, entity_id, alias_no, origin, tokens, label_key)``.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import filters, text
from ..storage import dropped, stored
from .ranking import number_rows


def derive_stop_words(records: DataFrame, min_df: int) -> DataFrame:
    """``token, df`` of the tokens that occur in at least ``min_df`` titles."""
    words = records.select(F.explode(text.token_set("title")).alias("token"))
    return words.groupBy("token").agg(F.count("*").alias("df")).filter(F.col("df") >= min_df)


def clean_sites(records: DataFrame, junk_regex: str = r"[%*#$&|]", max_rate: float = 0.2, min_rows: int = 1) -> DataFrame:
    """``site, n, junk_rate`` of the sites whose titles seldom hold junk symbols."""
    junk = F.col("title").rlike(junk_regex).cast("int")
    return records.groupBy("site").agg(F.count("*").alias("n"), F.avg(junk).alias("junk_rate")).filter((F.col("n") >= min_rows) & (F.col("junk_rate") <= max_rate))


def clean_site_labels(records: DataFrame, sites: DataFrame | Iterable[str] | None, stop_words: DataFrame | Iterable[str] = (), min_tokens: int = 1, prefix: str | None = None) -> DataFrame:
    """Titles of trusted sites without stop words; each distinct rest is a label.

    A list of stop words is a literal; a table of them is joined token by token, so it may
    be of any size.
    """
    titles = filters.from_sites(records, sites, prefix).select(text.token_set("title").alias("tokens")).distinct()
    if isinstance(stop_words, DataFrame):
        words = titles.select(text.key_of("tokens").alias("_title"), F.explode("tokens").alias("token"))
        rest = words.join(stop_words.select("token"), "token", "left_anti").groupBy("_title").agg(F.array_sort(F.collect_set("token")).alias("tokens")).select("tokens")
    else:
        stops = F.array(*[F.lit(w) for w in stop_words]).cast("array<string>")
        rest = titles.select(F.array_sort(F.array_except("tokens", stops)).alias("tokens"))
    rest = rest.filter(F.size("tokens") >= min_tokens).distinct()
    return rest.select(text.key_of("tokens").alias("entity_key"), F.lit("clean_site").alias("origin"), "tokens")


def synonym_labels(aliases: DataFrame) -> DataFrame:
    """From ``(entity_key, alias)``: names that mean one entity share its key."""
    return aliases.select(F.col("entity_key").cast("string").alias("entity_key"), F.lit("synonym").alias("origin"), text.token_set("alias").alias("tokens")).filter(F.size("tokens") > 0).distinct()


def attribute_labels(records: DataFrame, attrs: tuple[str, ...] = ("brand", "model"), require_all: bool = True) -> DataFrame:
    """Labels from the values of ``attrs``, which are columns or keys of the ``attrs`` map."""
    values = [F.col(a) if a in records.columns else text.attr("attrs", a) for a in attrs]
    rows = records
    if require_all:
        for v in values:
            rows = rows.filter(v.isNotNull())
    joined = F.concat_ws(" ", *[v.cast("string") for v in values])
    return rows.select(text.token_set(joined).alias("tokens")).filter(F.size("tokens") > 0).distinct().select(text.key_of("tokens").alias("entity_key"), F.lit("attribute").alias("origin"), "tokens")


def merge_labels(*sources: DataFrame) -> DataFrame:
    """One row per entity and token set; of several origins the first by name is kept."""
    rows = sources[0]
    for s in sources[1:]:
        rows = rows.unionByName(s)
    keyed = rows.withColumn("label_key", text.key_of("tokens"))
    return keyed.groupBy("entity_key", "label_key").agg(F.min("origin").alias("origin"), F.min("tokens").alias("tokens")).select("entity_key", "origin", "tokens")


def alias_groups(raw: DataFrame) -> DataFrame:
    """``entity_key, group_key``: entities that share a token set, directly or over others, fall together.

    Keys move to the smallest label key in reach and then jump to where that label has moved,
    until none changes; the driver sees one number per round.
    """
    pairs = stored(raw.select("entity_key", text.key_of("tokens").alias("label_key")).distinct(), "alias-pairs")
    group = pairs.groupBy("entity_key").agg(F.min("label_key").alias("group_key"))
    while True:
        by_label = stored(pairs.join(group, "entity_key").groupBy("label_key").agg(F.min("group_key").alias("_g")), "alias-labels")
        moved = pairs.join(by_label, "label_key").groupBy("entity_key").agg(F.min("_g").alias("_k"))
        moved = stored(moved.join(by_label.withColumnRenamed("label_key", "_k"), "_k").select("entity_key", F.least("_k", "_g").alias("group_key")), "alias-groups")
        changed = moved.alias("n").join(group.alias("o"), "entity_key").filter(F.col("n.group_key") < F.col("o.group_key")).limit(1).count()
        dropped(by_label, group)
        group = moved
        if not changed:
            return group


def assign_entity_ids(raw: DataFrame, merge_aliases: bool = False, method: str = "rank") -> DataFrame:
    """Ids that follow from the label texts alone, whatever the partitioning.

    Labels are numbered by the smallest canonical key of their entity, then their own key;
    an entity has the number of its first label, so its aliases follow each other. The
    numbered labels are written once and read from there. With ``hash`` ids are hashes of the keys and need no order. With ``merge_aliases`` entities
    that own an equal set become one; without, such sets stay ambiguous.
    """
    if merge_aliases:
        raw = raw.join(alias_groups(raw), "entity_key").drop("entity_key").withColumnRenamed("group_key", "entity_key")
    keyed = raw.withColumn("label_key", text.key_of("tokens")).groupBy("entity_key", "label_key").agg(F.min("origin").alias("origin"), F.min("tokens").alias("tokens"))
    own = Window.partitionBy("entity_key")
    if method == "hash":
        ids = keyed.select("*", F.abs(F.xxhash64("entity_key", "label_key")).alias("label_id"), F.abs(F.xxhash64(F.min("label_key").over(own), "entity_key")).alias("entity_id"))
        return ids.withColumn("alias_no", F.row_number().over(own.orderBy("label_key"))).select("label_id", "entity_id", "alias_no", "origin", "tokens", "label_key")
    # Aliases follow each other in this order, so the first one's number is known from the place among them.
    placed = keyed.withColumn("_least", F.min("label_key").over(own)).withColumn("alias_no", F.row_number().over(own.orderBy("label_key")))
    ids = number_rows(placed, ["_least", "entity_key", "label_key"], "label_id").withColumn("entity_id", F.col("label_id") - F.col("alias_no") + 1)
    return ids.select("label_id", "entity_id", "alias_no", "origin", "tokens", "label_key")


def add_labels(raw: DataFrame, extra: DataFrame, origin: str = "curated") -> DataFrame:
    """Raw labels with hand-made ones; ``extra`` holds tokens and perhaps an entity key."""
    key = F.col("entity_key") if "entity_key" in extra.columns else text.key_of("tokens")
    return merge_labels(raw, extra.select(key.alias("entity_key"), F.lit(origin).alias("origin"), "tokens"))


def label_lines(labels: DataFrame) -> DataFrame:
    """One line per entity: aliases joined by commas, tokens by blanks."""
    one = F.struct("alias_no", F.array_join("tokens", " ").alias("name"))
    return labels.groupBy("entity_id").agg(F.array_sort(F.collect_list(one)).alias("_a")).select("entity_id", F.array_join(F.col("_a.name"), ",").alias("value"))


def write_label_lines(labels: DataFrame, path: str) -> None:
    label_lines(labels).repartitionByRange("entity_id").sortWithinPartitions("entity_id").select("value").write.mode("overwrite").text(path)


def parse_label_lines(lines: DataFrame, value: str | Column = "value") -> DataFrame:
    """Raw labels from such lines; the line is the entity."""
    v = F.col(value) if isinstance(value, str) else value
    names = lines.select(v.alias("entity_key"), F.explode(F.split(v, ",")).alias("_name"))
    return names.select("entity_key", F.lit("file").alias("origin"), F.array_sort(F.array_distinct(F.filter(F.split(F.trim("_name"), r"\s+"), lambda t: t != ""))).alias("tokens")).filter(F.size("tokens") > 0)


def read_label_lines(spark: SparkSession, path: str) -> DataFrame:
    return parse_label_lines(spark.read.text(path))
