"""Training-data pipeline over ``documents``: quality, exact and near duplicates, privacy, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from label_resolver.llm import exact_dedup, near_dedup, packing, pii, quality
from label_resolver.llm.queries import table, tokenizer_path
from label_resolver.llm.support import discard, materialise


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keep_first(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.sanitise(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their token ids: what a training run reads."""
    return packing.pack(docs, tokenizer_path(), with_ids=True)


STAGES = [("quality_rules", quality_rules), ("exact_duplicates", exact_duplicates), ("near_duplicates", near_duplicates), ("personal_data", personal_data), ("packing", packed)]

#: Packing and near duplicates can't be written in SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order; what each returns is written and read again for the next, and deleted once that is written."""
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        made = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            made = materialise(made, f"stage-{name}")
            discard(docs)
        docs = made
    return docs
