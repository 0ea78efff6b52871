"""Inspection of many columns and steps in one pass."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from .ratios import histogram


def filter_chain(df: DataFrame, predicates: Sequence[tuple[str, str]], cols: Sequence[str], source_step: str = "source") -> DataFrame:
    """Histograms of the source and after each filter of a chain, from one scan.

    A filter becomes a flag that holds while all filters so far do; a later filter is not evaluated on rows that an earlier one removed.
    Each value's row carries one conditional count per step.
    """
    flags: list[Column] = []
    alive: Column = F.lit(True)
    for _, p in predicates:
        alive = F.coalesce(F.when(alive, F.expr(p)), F.lit(False))
        flags.append(alive)
    each = F.explode(F.array(*(F.struct(F.lit(c).alias("column"), F.col(f"`{c}`").cast("string").alias("value")) for c in cols)))
    names = [source_step, *(n for n, _ in predicates)]
    flat = df.select(each.alias("x"), *(f.alias(f"__f{n}") for n, f in enumerate(flags)))
    got = flat.groupBy("x.column", "x.value").agg(F.count("*").alias("c0"), *(F.count_if(F.col(f"__f{n}")).alias(f"c{n + 1}") for n in range(len(flags))))
    long = got.select("column", "value", F.explode(F.array(*(F.struct(F.lit(s).alias("step"), F.col(f"c{n}").alias("cnt")) for n, s in enumerate(names)))).alias("y"))
    return long.where("y.cnt > 0").select("y.step", "column", "value", "y.cnt")


def all_steps(steps: Sequence[tuple[str, DataFrame, Mapping[str, Column | str]]]) -> DataFrame:
    """One query for all steps and columns: steps of (name, frame, reported name -> carrying column)."""
    return reduce(DataFrame.unionAll, [histogram(df, cols, name) for name, df, cols in steps])


def observed(df: DataFrame, domains: Mapping[str, Sequence[str | None]], name: str = "ratios") -> tuple[DataFrame, Observation]:
    """Counts by declared value that ride on the pipeline's own action; read ``Observation.get`` after it.

    Sound only if the plan runs once; a retried stage may count twice.
    """
    o = Observation(name)
    counts = [F.count_if(F.col(f"`{c}`").eqNullSafe(F.lit(v))).alias(f"{c}={v}") for c, vs in domains.items() for v in vs]
    return df.observe(o, *counts), o


def sampled(df: DataFrame, cols: Sequence[str], fraction: float, seed: int = 7, confidence: float = 0.95) -> tuple[DataFrame, float]:
    """Histogram of a sample, and the error that ratios keep within at ``confidence`` (Hoeffding)."""
    import math

    part = df.sample(fraction=fraction, seed=seed)
    n = part.count()
    return histogram(part, cols, "sample"), math.sqrt(math.log(2 / (1 - confidence)) / (2 * n)) if n else 1.0
