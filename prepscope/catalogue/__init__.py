"""Every query of the library with its DuckDB text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import features, inspection, operators, streams, workloads
from .base import ORACLES, QUERIES

__all__ = ["features", "flagship", "inspection", "operators", "oracle_sql", "queries", "streams", "workloads"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-table script, captured and inspected."""
    return workloads.w1_captured(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
