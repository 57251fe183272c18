"""SQL functions that stay inside the optimiser."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .text import JUNK, TOKEN

_TOKEN_SQL = TOKEN.replace("\\", "\\\\")
DEFINITIONS = {
    "lr_clean": f"CREATE OR REPLACE TEMPORARY FUNCTION lr_clean(s STRING) RETURNS STRING RETURN translate(lower(s), '{JUNK}', '{' ' * len(JUNK)}')",
    "lr_tokens": f"CREATE OR REPLACE TEMPORARY FUNCTION lr_tokens(s STRING) RETURNS ARRAY<STRING> RETURN array_sort(array_distinct(regexp_extract_all(lower(s), '{_TOKEN_SQL}', 0)))",
    "lr_is_subset": "CREATE OR REPLACE TEMPORARY FUNCTION lr_is_subset(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS BOOLEAN RETURN size(a) > 0 AND size(array_except(a, b)) = 0",
    "lr_is_proper_subset": "CREATE OR REPLACE TEMPORARY FUNCTION lr_is_proper_subset(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS BOOLEAN RETURN size(a) > 0 AND size(a) < size(b) AND size(array_except(a, b)) = 0",
}


def register(spark: SparkSession) -> None:
    for statement in DEFINITIONS.values():
        spark.sql(statement)
