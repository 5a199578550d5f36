"""Every registered query and, where SQL can say the same, its DuckDB twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from groupreview.plans import relational, studies, workloads
from groupreview.streaming import queries as streaming

ENTRIES = workloads.ENTRIES | studies.ENTRIES | relational.ENTRIES | streaming.ENTRIES


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate groups at half of ten signatures."""
    return ENTRIES["near_duplicate_groups_50"][0](spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: query for name, (query, _) in ENTRIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in ENTRIES.items() if sql}
