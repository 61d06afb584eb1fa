"""All registered queries of the map-summary engine."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from mapweave.plans import map_queries, relational_queries, source_queries, workload_queries  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Final bands of the summary of several views over ``users_week``."""
    return map_queries.final_bands(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(map_queries.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(map_queries.SQL)
