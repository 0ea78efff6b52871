"""Ways to get a sensitive column back after the pipeline has dropped it."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources import stage
from .ratios import histogram


def by_join(current: DataFrame, tid: str, source: DataFrame, source_tid: str, cols: Sequence[str], step: str = "") -> DataFrame:
    """Join on the identifier: one equi-join that moves identifiers and the columns asked for.  Unmatched (null) identifiers do not count."""
    left = current.select(F.col(f"`{tid}`").alias("__t"))
    right = source.select(F.col(f"`{source_tid}`").alias("__u"), *(F.col(f"`{c}`") for c in cols))
    return histogram(left.join(right, F.col("__t") == F.col("__u")), cols, step)


def by_buckets(current: DataFrame, tid: str, source: DataFrame, source_tid: str, cols: Sequence[str], step: str = "", buckets: int = 64) -> DataFrame:
    """``by_join`` for identifiers that are joined again and again: both sides are written in buckets of the identifier once, and no join shuffles."""
    left = stage(current.select(F.col(f"`{tid}`").alias("__t")), "restore_current", "__t", buckets)
    right = stage(source.select(F.col(f"`{source_tid}`").alias("__u"), *(F.col(f"`{c}`") for c in cols)), "restore_source", "__u", buckets)
    return histogram(left.join(right.hint("merge"), F.col("__t") == F.col("__u")), cols, step)


def by_unnest(aggregated: DataFrame, tids: str, source: DataFrame, source_tid: str, cols: Sequence[str], step: str = "") -> DataFrame:
    """Explode the identifier arrays of an aggregate, then join."""
    return by_join(aggregated.select(F.explode(F.col(f"`{tids}`")).alias("__x")), "__x", source, source_tid, cols, step)


def by_vector(aggregated: DataFrame, vectors: dict[str, str], step: str = "") -> DataFrame:
    """Sum count vectors, array<struct<value,cnt>>; as many rows as groups times values, whatever the number of source rows."""
    parts = None
    for name, c in vectors.items():
        got = aggregated.select(F.explode(F.col(f"`{c}`")).alias("x")).groupBy("x.value").agg(F.sum("x.cnt").cast("long").alias("cnt")).select(F.lit(step).alias("step"), F.lit(name).alias("column"), "value", "cnt")
        parts = got if parts is None else parts.unionAll(got)
    return parts


def count_vectors(df: DataFrame, keys: Sequence[str], cols: Sequence[str]) -> DataFrame:
    """Per group, one vector of counts by value for each column: two-level aggregates, so a group never holds its rows."""
    out = None
    for c in cols:
        two = df.groupBy(*(F.col(f"`{k}`") for k in keys), F.col(f"`{c}`").cast("string").alias("value")).agg(F.count("*").alias("cnt"))
        one = two.groupBy(*keys).agg(F.collect_list(F.struct("value", "cnt")).alias(f"__v_{c}"))
        if out is None:
            out = one
        else:
            other = one.select(*(F.col(f"`{k}`").alias(f"__k{n}") for n, k in enumerate(keys)), f"__v_{c}")
            cond = F.lit(True)
            for n, k in enumerate(keys):
                cond = cond & F.col(f"`{k}`").eqNullSafe(F.col(f"__k{n}"))
            out = out.join(other, cond).drop(*(f"__k{n}" for n in range(len(keys))))
    return out
