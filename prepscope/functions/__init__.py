"""Functions for SQL users."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SQL_FUNCTIONS = {
    "binarize": ("x DOUBLE, t DOUBLE", "INT", "CASE WHEN x IS NOT NULL THEN CAST(x >= t AS INT) END"),
    "kbins": ("x DOUBLE, lo DOUBLE, hi DOUBLE, k INT", "INT", "CASE WHEN x IS NOT NULL THEN CASE WHEN hi = lo THEN 0 ELSE CAST(least(k - 1, greatest(0, floor((x - lo) / nullif((hi - lo) / k, 0)))) AS INT) END END"),
    "standard_score": ("x DOUBLE, m DOUBLE, s DOUBLE", "DOUBLE", "(x - m) / CASE WHEN s = 0 THEN 1 ELSE s END"),
    "bias_change": ("before BIGINT, all_before BIGINT, after BIGINT, all_after BIGINT", "DOUBLE", "CASE WHEN all_after > 0 THEN CAST(after AS DOUBLE) / nullif(all_after, 0) ELSE CAST(0 AS DOUBLE) END - CAST(before AS DOUBLE) / nullif(all_before, 0)"),
}


def register_sql(spark: SparkSession) -> None:
    for name, (args, kind, text) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {text}")


class RatioReport:
    """Table function: (value, cnt, ratio) of one column of a table argument; partition by nothing, or by a group of its own."""

    def __init__(self):
        self.counts: dict = {}

    def eval(self, row, column: str):
        v = row[column]
        v = None if v is None else str(v)
        self.counts[v] = self.counts.get(v, 0) + 1

    def terminate(self):
        total = sum(self.counts.values())
        for v, n in self.counts.items():
            yield v, n, n / total


def register_udtf(spark: SparkSession) -> None:
    spark.udtf.register("ratio_report", F.udtf(RatioReport, returnType="value string, cnt bigint, ratio double"))


def merge_count_vectors(df: DataFrame, keys: list[str], vector: str) -> DataFrame:
    """Sum array<struct<value,cnt>> over groups, in SQL: exploded, summed, gathered."""
    flat = df.select(*keys, F.explode(vector).alias("x")).groupBy(*keys, "x.value").agg(F.sum("x.cnt").alias("cnt"))
    return flat.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("value", "cnt"))).alias(vector))


#: aggregates of the user's own, by name: a SQL text with {c}, or a pandas function
CUSTOM: dict[str, str | Callable] = {}


def register_agg(spark: SparkSession, name: str, fn: str | Callable[[pd.Series], float], kind: str = "double") -> None:
    """An aggregate for ``groupby().agg``: SQL text, or a function of a pandas series."""
    from ..operators.frame import AGGREGATES

    if callable(fn):
        def agg(s: pd.Series) -> float:
            return fn(s)

        spark.udf.register(name, F.pandas_udf(agg, kind))
        AGGREGATES[name] = f"{name}({{c}})"
    else:
        AGGREGATES[name] = fn
    CUSTOM[name] = fn
