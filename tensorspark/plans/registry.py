"""Named queries of the engine and their SQL counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import experiments, relational

flagship = experiments.flagship


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return experiments.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return experiments.SQL | relational.SQL
