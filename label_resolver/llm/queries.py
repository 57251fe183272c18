"""One query per training-data operator, each over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, exact_dedup, html_extract, language, line_dedup, near_dedup, packing, pii, quality, sharding


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    """Where the installed vocabulary files are; a worker on any machine has the same package."""
    from label_resolver import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _over(operator: Callable[..., DataFrame], *names: str, tokens: bool = False) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return operator(*[table(spark, sf_dir, n) for n in names], *([tokenizer_path()] if tokens else []))

    return query


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_exact_dedup": _over(exact_dedup.report, "documents"),
        "op2_pii": _over(pii.report, "documents"),
        "op3_line_dedup": _over(line_dedup.report, "documents"),
        "op4_quality": _over(quality.report, "documents", "labels"),
        "op5_sharding": _over(sharding.report, "documents"),
        "op6_near_dedup": _over(near_dedup.report, "documents"),
        "op7_language": _over(language.report, "documents"),
        "op8_bpe": _over(bpe.report, "documents", tokens=True),
        "op9_packing": _over(packing.pack, "documents", tokens=True),
        "op10_html": _over(html_extract.report, "pages"),
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_exact_dedup": exact_dedup.ORACLE, "op3_line_dedup": line_dedup.ORACLE}
