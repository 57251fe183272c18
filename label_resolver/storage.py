"""Intermediate tables in the folder that all machines share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session.

    Where it is unset a local session gets a temporary folder of its own; a cluster is
    refused, because a folder of one machine would silently lose what others write.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{tempfile.gettempdir()}/label_resolver"


def _file_system(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()), where


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once and read it back: a short plan of known size, and values that no lost executor can change.

    The files go when ``dropped`` is called, and at the end of the driver's process at the latest.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    fs, where = _file_system(spark, path)
    fs.deleteOnExit(where)
    out = spark.read.schema(df.schema).parquet(path)
    out._lr_path = path
    return out


def dropped(*frames: DataFrame) -> None:
    """Delete the files behind frames made by ``stored``; nothing may read them any more."""
    for df in frames:
        if path := getattr(df, "_lr_path", None):
            fs, where = _file_system(df.sparkSession, path)
            fs.delete(where, True)
