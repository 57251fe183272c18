"""Exact deduplication by progressive refinement.

Rows are grouped by normalised length, then by a hash of the normalised prefix, and only
rows that still share both with another row are compared by the hash of their whole text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import ROW, discard, materialise, own_names_aside, small, with_row

#: Code points of the normalised text that the second step hashes.
PREFIX_CHARS = 64


def normalised(text: str) -> Column:
    """The text (null: empty) without ASCII white space."""
    return F.regexp_replace(F.coalesce(F.col(text), F.lit("")), r"[\x20\x09-\x0D]+", "")


def _signature(docs: DataFrame, id_col: str, text: str, whole: bool) -> DataFrame:
    norm = F.col("_norm")
    cols = [
        F.col(ROW),
        F.col(id_col).alias("_id"),
        F.length(F.coalesce(F.col(text), F.lit(""))).cast("long").alias("_points"),
        F.octet_length(norm).alias("_length"),
        F.xxhash64(F.substring(norm, 1, PREFIX_CHARS)).alias("_prefix"),
    ]
    if whole:
        cols.append(F.sha2(norm, 256).alias("_sha"))
    return docs.withColumn("_norm", normalised(text)).select(*cols)


def refine(docs: DataFrame, id_col: str = "doc_id", text: str = "text", digest_all: bool = False) -> DataFrame:
    """One row per input row: ``_lr_row, _id, _keep_row, _keep_id, _size`` (and ``_sha``).

    ``docs`` must carry the row column of ``with_row``. Of equal texts the one with most
    code points, then the smallest id (null last), then the first row stays. Null and empty
    texts are equal to each other and to texts of white space alone. ``digest_all`` hashes
    every whole text in the first scan, for callers that report the digest of each row;
    otherwise a second scan hashes the rows that survived the first two steps and no others.
    """
    sig = materialise(_signature(docs, id_col, text, digest_all), "exact-signature")
    lengths = materialise(sig.groupBy("_length").agg(F.count("*").alias("_n")).filter("_n > 1").select("_length"), "exact-lengths")
    alike = sig.join(lengths, "_length", "left_semi")
    prefixes = materialise(alike.groupBy("_length", "_prefix").agg(F.count("*").alias("_n")).filter("_n > 1").select("_length", "_prefix"), "exact-prefixes")
    if digest_all:
        keyed = sig
        rest = alike.join(prefixes, ["_length", "_prefix"], "left_semi")
    else:
        again = docs.withColumn("_norm", normalised(text)).withColumn("_length", F.octet_length("_norm")).withColumn("_prefix", F.xxhash64(F.substring("_norm", 1, PREFIX_CHARS)))
        rest = again.join(small(prefixes, prefixes.count()), ["_length", "_prefix"], "left_semi").select(ROW, F.sha2("_norm", 256).alias("_sha"))
        rest = materialise(rest.join(sig, ROW), "exact-survivors")
        keyed = rest
    rank = F.struct(F.col("_points"), F.col("_id").isNotNull(), -F.col("_id"), -F.col(ROW))
    groups = (
        rest.groupBy("_length", "_prefix", "_sha")
        .agg(F.count("*").alias("_size"), F.max(F.struct(rank.alias("rank"), F.col("_id").alias("id"), F.col(ROW).alias("row"))).alias("_best"))
        .filter("_size > 1")
        .select("_length", "_prefix", "_sha", "_size", F.col("_best.id").alias("_keep_id"), F.col("_best.row").alias("_keep_row"))
    )
    # One row per group, written first: the join then meets two plain shuffles, so skew handling can split a hot group's members.
    groups = materialise(groups, "exact-groups")
    discard(lengths, prefixes)
    found = keyed.join(groups, ["_length", "_prefix", "_sha"], "left")
    if not digest_all:
        found = sig.join(found.filter("_size is not null").select(ROW, "_size", "_keep_id", "_keep_row"), ROW, "left")
    own = F.col("_size").isNull()
    return found.select(
        ROW, "_id", *(["_sha"] if digest_all else []),
        F.when(own, F.col(ROW)).otherwise(F.col("_keep_row")).alias("_keep_row"),
        F.when(own, F.col("_id")).otherwise(F.col("_keep_id")).alias("_keep_id"),
        F.coalesce("_size", F.lit(1).cast("long")).alias("_size"),
    )


@own_names_aside
def keep_first(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` without the rows whose text equals that of a row that stays; same columns."""
    rows = with_row(docs)
    gone = materialise(refine(rows, id_col, text).filter(F.col(ROW) != F.col("_keep_row")).select(ROW), "exact-gone")
    return rows.join(small(gone, gone.count()), ROW, "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


@own_names_aside
def report(docs: DataFrame) -> DataFrame:
    """The contract's table over every row, dropped ones too."""
    out = refine(with_row(docs), digest_all=True)
    return out.select(
        F.col("_id").alias("doc_id"), F.col("_keep_id").alias("keep_id"), F.col("_size").alias("group_size"),
        (F.col(ROW) == F.col("_keep_row")).alias("kept"), F.col("_sha").alias("text_sha256"),
    )


ORACLE = r"""
WITH n AS (SELECT doc_id, length(coalesce(text, '')) AS pts,
                  sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g')) AS s FROM documents),
r AS (SELECT *, first_value(doc_id) OVER w AS k, count(*) OVER (PARTITION BY s) AS g FROM n
      WINDOW w AS (PARTITION BY s ORDER BY pts DESC, doc_id))
SELECT doc_id, k AS keep_id, g AS group_size, doc_id = k AS kept, s AS text_sha256 FROM r
"""
