"""Named queries of the library and the SQL they are checked against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import experiments, relational, streams, trees

PARTS = (streams, trees, relational, experiments)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers with their guarantee after five observed updates of the suppliers' walks."""
    return trees.flagship(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {n: f for part in PARTS for n, f in part.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {n: s for part in PARTS for n, s in part.SQL.items()}
