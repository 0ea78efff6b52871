"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def merge_asof(left: DataFrame, right: DataFrame, left_on: str, right_on: str, by: str, value: list[str], direction: str = "backward", tie: str | None = None) -> DataFrame:
    """Each left row with the last right row at or before it (or the first at or after it), within ``by``.

    One union and one window by key; rows of a time stand right before left going backward.
    """
    l = left.select(F.col(by).alias("__by"), F.col(left_on).alias("__t"), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.select(F.struct(*value)).schema[0].dataType).alias("__r"), F.lit(None).cast("long").alias("__tie"))
    r = right.select(F.col(by).alias("__by"), F.col(right_on).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(l.schema["__l"].dataType).alias("__l"), F.struct(*value).alias("__r"), (F.col(tie) if tie else F.lit(0)).cast("long").alias("__tie"))
    back = direction == "backward"
    order = [F.col("__t"), F.col("__side"), F.col("__tie")] if back else [F.col("__t").desc(), F.col("__side"), F.col("__tie").desc()]
    w = Window.partitionBy("__by").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    seen = l.unionAll(r).withColumn("__m", F.last("__r", ignorenulls=True).over(w))
    return seen.where("__side = 1").select("__l.*", *(F.col(f"__m.{v}").alias(f"{v}_match") for v in value))


def merge_range(left: DataFrame, right: DataFrame, x: str, lo: str, hi: str, width: float) -> DataFrame:
    """left.x between right.lo and right.hi: an equi-join on buckets of ``width``, then the exact test."""
    b = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    wide = right.where(F.col(lo) <= F.col(hi)).withColumn("__b", F.explode(F.sequence(b(lo), b(hi))))
    return left.withColumn("__b", b(x)).join(wide, "__b").where((F.col(x) >= F.col(lo)) & (F.col(x) <= F.col(hi))).drop("__b")


def merge_interval(left: DataFrame, right: DataFrame, left_ts: str, right_ts: str, by: str, before_s: int, after_s: int) -> DataFrame:
    """Right rows from ``before_s`` seconds before to ``after_s`` after each left row, within ``by``; equi-join on time buckets."""
    width = max(1, before_s + after_s)
    sec = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    l = left.withColumn("__b", F.explode(F.sequence(F.floor((sec(left_ts) - before_s) / width), F.floor((sec(left_ts) + after_s) / width))))
    r = right.withColumn("__b", F.floor(sec(right_ts) / width)).withColumnRenamed(by, "__by")
    joined = l.join(r, (F.col(by) == F.col("__by")) & (l["__b"] == r["__b"]))
    gap = sec(right_ts) - sec(left_ts)
    return joined.where((gap >= -before_s) & (gap <= after_s)).drop("__b", "__by")


def crosstab(df: DataFrame, a: str, b: str, values: list[str]) -> DataFrame:
    return df.groupBy(a).pivot(b, values).agg(F.count(F.lit(1))).na.fill(0, values)


def grouping_sets(df: DataFrame, sets: list[list[str]], *aggs) -> DataFrame:
    keys = list(dict.fromkeys(k for s in sets for k in s))
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *(F.col(k) for k in keys)).agg(F.grouping_id().alias("gid"), *aggs)
