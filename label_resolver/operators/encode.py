"""Labels and titles as sorted integer sets over one dictionary."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text

#: Dictionaries up to this size may be held as one map value beside each row, where a look-up is a scan.
MAP_TOKENS = 256


def labels(label_rows: DataFrame, vocab: DataFrame, tier: int = 1) -> DataFrame:
    """``label_id, entity_id, tier, toks, size, first_id``; ``first_id`` is the set's initial token."""
    words = label_rows.select("label_id", "entity_id", F.explode("tokens").alias("token"))
    sets = words.join(vocab.select("token", "token_id"), "token").groupBy("label_id", "entity_id").agg(F.array_sort(F.collect_set("token_id")).alias("toks"))
    return with_anchor(sets.withColumn("tier", F.lit(tier)))


def with_anchor(sets: DataFrame) -> DataFrame:
    return sets.select("label_id", "entity_id", "tier", "toks", F.size("toks").alias("size"), F.col("toks")[0].alias("first_id"))


def exact(told: DataFrame, vocab: DataFrame) -> DataFrame:
    """From ``_key, _w`` (a distinct title and its words) to ``_key, toks`` where a word is in the dictionary.

    Titles that are already dealt by ``_key`` stay where they are. The outer form of explode
    matters: the plain one makes the optimiser test the words of every record for emptiness
    below the step that finds the distinct titles.
    """
    each = told.select("_key", F.explode_outer("_w").alias("token")).join(vocab.select("token", "token_id"), "token")
    return each.groupBy("_key").agg(F.array_sort(F.collect_set("token_id")).alias("toks"))


def near(told: DataFrame, vocab: DataFrame, max_edits: int = 1) -> DataFrame:
    """As ``exact`` with misspelt words counted as the tokens they are close to."""
    words = told.select("_key", F.explode_outer("_w").alias("token"))
    return words.join(fuzzy_tokens(words, vocab, max_edits), "token").groupBy("_key").agg(F.array_sort(F.collect_set("token_id")).alias("toks"))


def strings(told: DataFrame, vocab: DataFrame | None = None) -> DataFrame:
    """The words themselves as sorted sets, without a dictionary."""
    return told.select("_key", F.array_sort(F.array_distinct("_w")).alias("toks")).filter(F.size("toks") > 0)


def _by_title(records: DataFrame, vocab: DataFrame, tokens: str | None, encoder: Callable[..., DataFrame]) -> DataFrame:
    """``record_id, toks`` for every row, with each distinct title encoded once.

    Rows keep their own titles even if they share a ``record_id``; null titles and titles
    without a known word have the empty set.
    """
    key = F.col(tokens) if tokens else F.col("title")
    rows = records.select("record_id", key.alias("_key"))
    told = rows.filter(F.col("_key").isNotNull()).select("_key").distinct()
    told = encoder(told.select("_key", (F.array_distinct("_key") if tokens else text.token_set("_key")).alias("_w")), vocab)
    return rows.join(told, "_key", "left").select("record_id", F.coalesce("toks", F.array().cast("array<int>")).alias("toks"))


def titles(records: DataFrame, vocab: DataFrame, mode: str = "join", tokens: str | None = None) -> DataFrame:
    """``record_id, toks``, one row per input row; words outside the dictionary are dropped, which loses no match.

    ``join`` encodes each distinct title once and joins it back, and suits any dictionary.
    ``map`` holds the dictionary as one value beside each row and shuffles nothing, but
    looks through it word by word, so it only suits small ones, which is checked.
    """
    if mode == "join":
        return _by_title(records, vocab, tokens, exact)
    if (n := vocab.count()) > MAP_TOKENS:
        raise ValueError(f"{n} tokens are too many for one map value; use mode='join'")
    words = F.col(tokens) if tokens else text.token_set("title")
    table = vocab.agg(F.map_from_entries(F.collect_list(F.struct("token", "token_id"))).alias("_map"))
    ids = F.filter(F.transform(F.col("_w"), lambda w: F.try_element_at(F.col("_map"), w)), lambda i: i.isNotNull())
    known = records.select("record_id", words.alias("_w")).join(F.broadcast(table)).select("record_id", F.array_sort(F.array_distinct(ids)).alias("toks"))
    return known.select("record_id", F.coalesce("toks", F.array().cast("array<int>")).alias("toks"))


def keep_strings(df: DataFrame, id_col: str = "record_id", tokens: str | None = None) -> DataFrame:
    """The same sets as sorted strings, for the comparison of representations."""
    return df.select(id_col, (F.array_sort(F.array_distinct(F.col(tokens))) if tokens else text.token_set("title")).alias("toks"))


def distinct_sets(described: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``sets(set_id, toks, n)`` and ``record_sets(record_id, set_id)``.

    Equal titles are matched once. The id is the smallest record id that has the set, so
    equality is that of the arrays; empty sets need no matching and share the id null. A
    ``record_id`` on several rows would name several sets, so callers with such rows decide
    per title instead (``resolve_titles``).
    """
    full = described.filter(F.size("toks") > 0)
    sets = full.groupBy("toks").agg(F.min("record_id").alias("set_id"), F.count("*").alias("n")).select("set_id", "toks", "n")
    return sets, described.join(sets.select("set_id", "toks"), "toks", "left").select("record_id", "set_id")


def fuzzy_tokens(words: DataFrame, vocab: DataFrame, max_edits: int = 1, min_length: int = 4) -> DataFrame:
    """``token, token_id`` for words that are a dictionary token up to ``max_edits`` edits.

    Words and tokens meet on their strings with up to ``max_edits`` characters left out,
    and the edit distance decides; an exact token stands for itself only.
    """

    def variants(df: DataFrame, c: str) -> DataFrame:
        out = df.withColumn("_v", F.array(F.col(c)))
        for _ in range(max_edits):
            shorter = F.flatten(F.transform(F.col("_v"), lambda s: F.transform(F.sequence(F.lit(1), F.greatest(F.length(s), F.lit(1))), lambda i: F.concat(F.substring(s, F.lit(1), i - 1), F.substring(s, i + 1, F.length(s))))))
            out = out.withColumn("_v", F.array_distinct(F.concat("_v", shorter)))
        return out.withColumn("_v", F.explode("_v"))

    unknown = words.filter("token is not null").select("token").distinct().join(vocab, "token", "left_anti").filter(F.length("token") >= min_length)
    known = vocab.select(F.col("token").alias("known"), "token_id").filter(F.length("known") >= min_length)
    near = variants(unknown, "token").join(variants(known, "known"), "_v").select("token", "known", "token_id").distinct()
    near = near.filter(F.levenshtein("token", "known") <= max_edits).select("token", "token_id")
    exact = words.select("token").distinct().join(vocab.select("token", "token_id"), "token")
    return exact.unionByName(near)


def fuzzy_titles(records: DataFrame, vocab: DataFrame) -> DataFrame:
    """As ``titles`` with misspelt words counted as the tokens they are close to."""
    return _by_title(records, vocab, None, near)
