"""Tables and files to read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import text

SPEC = T.StructType([T.StructField("page title", T.StringType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_blobs(spark: SparkSession, path: str, binary: bool = False) -> DataFrame:
    """``path, content`` of every file; many small files share a task."""
    if binary:
        return spark.read.format("binaryFile").load(path).select("path", "content")
    return spark.read.text(path, wholetext=True).select(F.col("_metadata.file_path").alias("path"), F.col("value").alias("content"))


def read_specs(spark: SparkSession, path: str, layout: str = "files", title_key: str = "page title") -> DataFrame:
    """Product specifications as ``record_id, site, title, attrs``.

    ``files`` holds one JSON document per file in a folder per site; ``lines`` one per line
    with the site in the attribute ``site``. Attributes vary by record, so the document is
    read as a map of strings and never inferred.
    """
    if layout == "files":
        raw = read_blobs(spark, path).select(F.col("path"), F.col("content").alias("_json"))
        parts = F.split("path", "/")
        where = F.element_at(parts, -2)
        rid = F.concat_ws("/", where, F.regexp_replace(F.element_at(parts, -1), r"\.json$", ""))
    else:
        raw = spark.read.text(path).select(F.col("value").alias("_json"))
        where, rid = F.get_json_object("_json", "$.site"), F.sha2("_json", 256)
    attrs = F.from_json("_json", "map<string,string>")
    rows = raw.select(rid.alias("record_id"), where.alias("site"), attrs.alias("_attrs"))
    return rows.select("record_id", "site", text.attr("_attrs", title_key).alias("title"), F.map_filter("_attrs", lambda k, v: k != title_key).alias("attrs"))


def read_any(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str) -> DataFrame:
    """CSV, ORC, JSON or Parquet under an explicit schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)
