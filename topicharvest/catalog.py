"""Every registered query of the engine with the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .workloads import classification, graphs, relational, streams, system  # noqa: F401  they register their queries
from .workloads.registry import QUERIES, SQL


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["soft_relevance_es"](spark, sf_dir)


def prepare(spark: SparkSession, sf_dir: str) -> None:
    """Work out the tables that queries share, so that timings of the others are theirs alone."""
    classification.prepare(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
