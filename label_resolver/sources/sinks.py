"""Writers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_pairs(pairs: DataFrame, path: str, fmt: str = "csv") -> None:
    """Matching pairs as files, one per task and in no global order."""
    out = pairs.select("left_id", "right_id").write.mode("overwrite")
    out.option("header", True).csv(path) if fmt == "csv" else out.format(fmt).save(path)


def save_labels(encoded: DataFrame, name: str, buckets: int = 16) -> None:
    """Encoded labels as a bucketed table, so joins on the initial token need no shuffle of theirs."""
    encoded.write.mode("overwrite").bucketBy(buckets, "first_id").sortBy("first_id", "size").saveAsTable(name)


def save_by_site(records: DataFrame, path: str) -> None:
    """Records partitioned by site, for pruning to trusted sites."""
    records.repartition("site").write.mode("overwrite").partitionBy("site").parquet(path)


def noop(df: DataFrame) -> None:
    df.select(*[F.col(f"`{c}`") for c in df.columns]).write.format("noop").mode("overwrite").save()
