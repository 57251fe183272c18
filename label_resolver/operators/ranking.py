"""Consecutive numbers and running sums in a global order without putting all rows into one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..storage import stored


def _placed(df: DataFrame, order: list[Column | str], value: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Rows in range partitions, sorted, with ``_part`` and their place ``_at`` in it; and what lies before each partition.

    The rows are written before anything else is made of them. Range bounds come from a
    sample, so a second evaluation after a lost executor could cut differently and number
    twice. The driver sees one row per partition, whose number is a setting.
    """
    at = F.monotonically_increasing_id()
    rows = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", at)
    rows = stored(rows.withColumn("_part", F.shiftright("_at", 33)).withColumn("_at", F.col("_at") - F.shiftleft("_part", 33)), "placed")
    totals = rows.groupBy("_part").agg(F.count("*").alias("n"), F.sum(value).alias("s") if value else F.lit(0).cast("long").alias("s")).collect()
    before, n, total = ["(-1L, 0L, 0L)"], 0, 0
    for part in sorted(totals, key=lambda r: r["_part"]):
        before.append(f"({part['_part']}L, {n}L, {total}L)")
        n, total = n + part["n"], total + (part["s"] or 0)
    return rows, F.broadcast(df.sparkSession.sql(f"SELECT * FROM VALUES {', '.join(before)} AS t(_part, _n_before, _s_before)"))


def number_rows(df: DataFrame, order: list[Column | str], name: str, start: int | Column = 1) -> DataFrame:
    """Adds ``name``: the row's place by ``order``, from ``start``. Rows that tie get different places."""
    placed, before = _placed(df, order)
    first = F.lit(start) if isinstance(start, int) else start
    return placed.join(before, "_part").withColumn(name, (F.col("_n_before") + F.col("_at") + first).cast("long")).drop("_at", "_part", "_n_before", "_s_before")


def running_sum(df: DataFrame, order: list[Column | str], value: str, name: str, rank: str) -> DataFrame:
    """Adds ``rank`` (from 1) and ``name``, the sum of the whole numbers ``value`` up to and with the row, by ``order``."""
    placed, before = _placed(df, order, value)
    own = Window.partitionBy("_part").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0)
    summed = placed.withColumn("_own", F.sum(value).over(own)).join(before, "_part")
    return summed.withColumn(rank, (F.col("_n_before") + F.col("_at") + 1).cast("long")).withColumn(name, F.col("_s_before") + F.col("_own")).drop("_at", "_part", "_own", "_n_before", "_s_before")
