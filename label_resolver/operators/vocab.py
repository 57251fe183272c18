"""Token dictionary: each distinct label token gets one integer."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ranking import number_rows

ORDERS = ("rare_first", "first_seen", "lexical")


def build(labels: DataFrame, order: str = "rare_first") -> DataFrame:
    """``token, token_id, df``. With ``rare_first`` a label's smallest id is its rarest token, so index ranges are short."""
    words = labels.select("label_id", F.posexplode("tokens").alias("_pos", "token"))
    stats = words.groupBy("token").agg(F.count("*").alias("df"), F.min(F.struct("label_id", "_pos")).alias("_seen"))
    by = {"rare_first": ["df", "token"], "first_seen": ["_seen"], "lexical": ["token"]}[order]
    return number_rows(stats, by, "token_id").select("token", F.col("token_id").cast("int").alias("token_id"), "df")


def extend(vocab: DataFrame, labels: DataFrame) -> DataFrame:
    """The dictionary with the new tokens of ``labels`` numbered above; old ids stay."""
    new = labels.select(F.explode("tokens").alias("token")).join(vocab, "token", "left_anti").groupBy("token").agg(F.count("*").alias("df"))
    top = vocab.agg(F.coalesce(F.max("token_id"), F.lit(0)).alias("_top"))
    numbered = number_rows(new, ["df", "token"], "_n").join(F.broadcast(top)).select("token", (F.col("_n") + F.col("_top")).cast("int").alias("token_id"), "df")
    return vocab.select("token", "token_id", "df").unionByName(numbered)
