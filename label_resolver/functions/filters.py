"""Row filters that a resolution needs."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def from_sites(df: DataFrame, sites: DataFrame | Iterable[str] | None = None, prefix: str | None = None) -> DataFrame:
    """Records of listed sites (a list, or a table with a ``site`` column) or of hosts with a prefix."""
    if prefix is not None:
        return df.filter(F.col("site").startswith(prefix))
    if isinstance(sites, DataFrame):
        return df.join(sites.select("site").distinct(), "site", "left_semi")
    return df.filter(F.col("site").isin(list(sites or ())))


def min_size(df: DataFrame, n: int = 1, column: str = "toks") -> DataFrame:
    return df.filter(F.size(column) >= n)


def status(df: DataFrame, *wanted: str) -> DataFrame:
    return df.filter(F.col("status").isin(*wanted))


def has_title(df: DataFrame) -> DataFrame:
    return df.filter(F.col("title").isNotNull())
