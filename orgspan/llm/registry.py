"""The queries of this subpackage and their SQL, for __spark_entry__.py."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from orgspan.llm import bpe, decontaminate, language, license_scan, line_dedup, near_dedup, quality, substring_dedup, toxicity, vector_search

MODULES = [line_dedup, decontaminate, near_dedup, license_scan, bpe, toxicity, substring_dedup, language, vector_search, quality]


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {m.NAME: m.query for m in MODULES}


def oracle_sql() -> dict[str, str]:
    return {m.NAME: m.SQL for m in MODULES if m.SQL}
