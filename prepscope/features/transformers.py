"""Transformers work on DataFrames and on tracked frames.

``stats(expr)`` names the aggregates a transformer needs of an input expression, ``learn`` turns their values into parameters, ``expr`` makes the output
expression.  A fit plan asks for the statistics of all columns of a level in one query; a later transformer of a chain sees what the
earlier ones make, as an expression, so it belongs to the next level.
"""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence
from copy import deepcopy
from functools import reduce
from typing import Any

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.frame import TrackedFrame
from ..plans.expr import Expr, literal, quote
from ..sources import stage

#: One-hot vectors beyond this many categories are refused; join a category table instead.
MAX_CATEGORIES = 10_000


def value_counts(df: DataFrame, e: str) -> DataFrame:
    """(v, n): how often each value is there; nulls are left out."""
    return df.select(F.expr(e).alias("v")).where("v IS NOT NULL").groupBy("v").agg(F.count("*").alias("n"))


def quantiles(df: DataFrame, e: str, shares: Sequence[float]) -> list[float | None]:
    """Exact quantiles, between neighbours by the share of the way; no task sees more than a range of the different values.

    Values are counted, the counts written in ranges, and from the ranges' totals, one row each, it is clear which ranges hold the wanted rows.
    """
    spread = stage(value_counts(df, f"CAST({e} AS DOUBLE)").repartitionByRange("v").sortWithinPartitions("v").withColumn("part", F.spark_partition_id()), "value_counts")
    totals = sorted(spread.groupBy("part").agg(F.sum("n").alias("n")).collect())
    rows = sum(r.n for r in totals)
    if not rows:
        return [None] * len(shares)
    wanted = sorted({i for q in shares for i in (math.floor((rows - 1) * q), math.ceil((rows - 1) * q))})
    starts, at, hit = [], 0, []
    for r in totals:
        if any(at <= i < at + r.n for i in wanted):
            starts.append((r.part, at))
            hit.append(r.part)
        at += r.n
    offsets = F.broadcast(df.sparkSession.createDataFrame(starts, "part int, at long"))
    upto = F.sum("n").over(Window.partitionBy("part").orderBy("v").rowsBetween(Window.unboundedPreceding, 0))
    run = spread.where(F.col("part").isin(hit)).withColumn("upto", upto).join(offsets, "part").select("v", (F.col("at") + F.col("upto") - F.col("n")).alias("lo"), (F.col("at") + F.col("upto")).alias("hi"))
    found = run.where(reduce(lambda a, b: a | b, [(F.col("lo") <= i) & (F.col("hi") > i) for i in wanted])).collect()  # at most two rows a quantile
    value = {i: next(r.v for r in found if r.lo <= i < r.hi) for i in wanted}
    out = []
    for q in shares:
        place = (rows - 1) * q
        a, b = math.floor(place), math.ceil(place)
        out.append(value[a] if a == b else value[a] * (b - place) + value[b] * (place - a))
    return out


class Transformer:
    #: number of values it puts out (None: one scalar)
    width: int | None = None

    def stats(self, e: str) -> dict[str, str]:
        return {}

    def gather(self, df: DataFrame, e: str) -> dict[str, Any]:
        """Statistics that no aggregate of fixed size gives: queries of their own, grouped by value first."""
        return {}

    def learn(self, got: Mapping[str, Any]) -> None:
        pass

    def expr(self, e: str) -> str:
        raise NotImplementedError

    def fit(self, frame: TrackedFrame | DataFrame, cols: Sequence[str]) -> ColumnMap:
        """One copy of this transformer for each column, fitted in one query."""
        return ColumnMap({c: [deepcopy(self)] for c in cols}).fit(frame)


class Imputer(Transformer):
    """Nulls become the most frequent value (ties: the smallest; null is no candidate), a constant, the mean or the median.

    ``approximate`` takes the median from a sketch, for data where an exact one would sort too much.
    """

    def __init__(self, strategy: str = "most_frequent", fill: Any = None, approximate: bool = False):
        if strategy not in ("most_frequent", "constant", "mean", "median"):
            raise ValueError(strategy)
        self.strategy, self.value, self.approximate = strategy, fill, approximate

    def stats(self, e: str) -> dict[str, str]:
        if self.strategy == "mean":
            return {"v": f"avg({e})"}
        return {"v": f"percentile_approx({e}, 0.5, 10000)"} if self.strategy == "median" and self.approximate else {}

    def gather(self, df: DataFrame, e: str) -> dict[str, Any]:
        if self.strategy == "most_frequent":
            top = value_counts(df, e).orderBy(F.col("n").desc(), "v").limit(1).collect()
            return {"v": top[0].v if top else None}
        return {"v": quantiles(df, e, [0.5])[0]} if self.strategy == "median" and not self.approximate else {}

    def learn(self, got: Mapping[str, Any]) -> None:
        if "v" in got:
            self.value = got["v"]

    def expr(self, e: str) -> str:
        return f"coalesce({e}, {literal(self.value)})"


class OneHot(Transformer):
    """A vector with a 1 at the rank of the category, in sorted order.

    Unknown values give zeros or an error; null gives zeros, or a category of its own (the last).
    """

    def __init__(self, handle_unknown: str = "ignore", null_as: str = "zeros"):
        self.handle_unknown, self.null_as, self.categories = handle_unknown, null_as, []

    def stats(self, e: str) -> dict[str, str]:
        return {"n": f"count_if({e} IS NULL)"}

    def gather(self, df: DataFrame, e: str) -> dict[str, Any]:
        """One category more than allowed is enough to refuse."""
        return {"c": sorted(r.v for r in df.select(F.expr(e).alias("v")).where("v IS NOT NULL").distinct().limit(MAX_CATEGORIES + 1).collect())}

    def learn(self, got: Mapping[str, Any]) -> None:
        self.categories = list(got["c"])
        if len(self.categories) > MAX_CATEGORIES:
            raise ValueError("too many categories for vectors")
        self.null_category = self.null_as == "category" and got["n"] > 0
        self.width = len(self.categories) + self.null_category

    def expr(self, e: str) -> str:
        parts = [f"CAST({e} <=> {literal(c)} AS INT)" for c in self.categories] + ([f"CAST({e} IS NULL AS INT)"] if self.null_category else [])
        vector = f"array({', '.join(parts)})" if parts else "CAST(array() AS ARRAY<INT>)"
        if self.handle_unknown == "error":
            known = f"{e} IN ({', '.join(literal(c) for c in self.categories)})" if self.categories else "FALSE"
            return f"CASE WHEN {e} IS NOT NULL AND NOT ({known}) THEN raise_error(concat('unknown category ', CAST({e} AS STRING))) ELSE {vector} END"
        return vector


class Scaler(Transformer):
    """(x - mean) / population deviation; a deviation of 0 counts as 1."""

    def __init__(self, with_mean: bool = True, with_std: bool = True):
        self.with_mean, self.with_std = with_mean, with_std

    def stats(self, e: str) -> dict[str, str]:
        return {"m": f"avg({e})", "s": f"stddev_pop({e})"}

    def learn(self, got: Mapping[str, Any]) -> None:
        self.mean = float(got["m"] or 0.0) if self.with_mean else 0.0
        self.std = float(got["s"] or 1.0) if self.with_std else 1.0

    def expr(self, e: str) -> str:
        return f"((CAST({e} AS DOUBLE) - {literal(self.mean)}) / {literal(self.std)})"


class KBins(Transformer):
    """Bins of equal width between the fitted minimum and maximum, or by quantiles; values outside go to the end bins, null stays null."""

    def __init__(self, k: int, encode: str = "ordinal", strategy: str = "uniform", approximate: bool = False):
        self.approximate = approximate
        if encode not in ("ordinal", "onehot") or strategy not in ("uniform", "quantile"):
            raise ValueError((encode, strategy))
        self.k, self.encode, self.strategy = k, encode, strategy
        self.width = k if encode == "onehot" else None

    def stats(self, e: str) -> dict[str, str]:
        if self.strategy == "quantile":
            return {"q": f"percentile_approx({e}, array({', '.join(literal(i / self.k) for i in range(1, self.k))}), 10000)"} if self.approximate else {}
        return {"lo": f"CAST(min({e}) AS DOUBLE)", "hi": f"CAST(max({e}) AS DOUBLE)"}

    def gather(self, df: DataFrame, e: str) -> dict[str, Any]:
        return {"q": quantiles(df, e, [i / self.k for i in range(1, self.k)])} if self.strategy == "quantile" and not self.approximate else {}

    def learn(self, got: Mapping[str, Any]) -> None:
        if self.strategy == "quantile":
            self.edges = [float(x) for x in got["q"] or [] if x is not None]
        else:
            self.lo = float(got["lo"] if got["lo"] is not None else 0.0)
            self.step = (float(got["hi"] if got["hi"] is not None else 0.0) - self.lo) / self.k

    def expr(self, e: str) -> str:
        if self.strategy == "quantile":
            b = " + ".join(f"CAST({e} >= {literal(x)} AS INT)" for x in self.edges) or "0"
        elif not self.step:
            b = "0"
        else:
            b = f"CAST(least({self.k - 1}, greatest(0, floor((CAST({e} AS DOUBLE) - {literal(self.lo)}) / {literal(self.step)}))) AS INT)"
        one = f"CASE WHEN {e} IS NOT NULL THEN {b} END"
        if self.encode == "ordinal":
            return one
        return f"array({', '.join(f'CAST(({one}) <=> {i} AS INT)' for i in range(self.k))})"


class Binarizer(Transformer):
    """1 from the threshold on (``inclusive``), or beyond it; null stays null.  Needs no fit."""

    def __init__(self, threshold: float, inclusive: bool = True):
        self.threshold, self.inclusive = threshold, inclusive

    def expr(self, e: str) -> str:
        return f"CASE WHEN {e} IS NOT NULL THEN CAST({e} {'>=' if self.inclusive else '>'} {literal(self.threshold)} AS INT) END"


def binarize(e: str, threshold: float, inclusive: bool | None = None, semantics: str = "paper") -> str:
    return Binarizer(threshold, semantics == "paper" if inclusive is None else inclusive).expr(e)


def label_binarize(e: str, classes: Sequence[Any]) -> str:
    """Two classes: 1 for the greater; more: one indicator each, in sorted order.  Null stays null, other values are 0."""
    classes = sorted(classes)
    if len(classes) <= 2:
        return f"CASE WHEN {e} IS NOT NULL THEN CAST({e} = {literal(classes[-1])} AS INT) END"
    return f"CASE WHEN {e} IS NOT NULL THEN array({', '.join(f'CAST({e} = {literal(c)} AS INT)' for c in classes)}) END"


class FitPlan:
    """The statistics of each level, and how many queries they took."""

    def __init__(self, df: DataFrame):
        self.df, self.queries = df, 0

    def run(self, wanted: list[tuple[Transformer, str]]) -> None:
        aggs, where = [], []
        for n, (t, e) in enumerate(wanted):
            for k, text in t.stats(e).items():
                aggs.append(F.expr(text).alias(f"s{n}_{k}"))
                where.append((t, k, f"s{n}_{k}"))
        got: dict[int, dict] = {id(t): {} for t, _ in wanted}
        if aggs:
            row = self.df.agg(*aggs).first()  # one row: the parameters of a level
            self.queries += 1
            for t, k, name in where:
                got[id(t)][k] = row[name]
        for t, e in wanted:
            more = t.gather(self.df, e)
            self.queries += bool(more)
            t.learn(got[id(t)] | more)


class ColumnMap:
    """Chains of transformers by column; level by level, all columns at once."""

    def __init__(self, chains: Mapping[str, Sequence[Transformer]]):
        self.chains = {c: list(ts) for c, ts in chains.items()}
        self.fitted = False

    def fit(self, frame: TrackedFrame | DataFrame) -> ColumnMap:
        self.plan = FitPlan(frame.df if isinstance(frame, TrackedFrame) else frame)
        at = {c: quote(c) for c in self.chains}
        for level in range(max((len(ts) for ts in self.chains.values()), default=0)):
            wanted = [(ts[level], at[c]) for c, ts in self.chains.items() if level < len(ts)]
            self.plan.run(wanted)
            for c, ts in self.chains.items():
                if level < len(ts):
                    at[c] = ts[level].expr(at[c])
        self.fitted = True
        return self

    def exprs(self) -> dict[str, str]:
        if not self.fitted:
            raise RuntimeError("fit first")
        out = {}
        for c, ts in self.chains.items():
            e = quote(c)
            for t in ts:
                e = t.expr(e)
            out[c] = e
        return out

    def transform(self, frame: TrackedFrame | DataFrame, suffix: str = ""):
        """The frame with its columns replaced (or, with ``suffix``, new ones beside them); fitted parameters only, nothing is fitted again."""
        if isinstance(frame, TrackedFrame):
            for c, e in self.exprs().items():
                frame = frame._assign(c + suffix, Expr("sql", (e,)))
            return frame
        return frame.withColumns({c + suffix: F.expr(e) for c, e in self.exprs().items()})

    def fit_transform(self, frame: TrackedFrame | DataFrame, suffix: str = ""):
        return self.fit(frame).transform(frame, suffix)

    def widths(self) -> dict[str, int | None]:
        return {c: ts[-1].width for c, ts in self.chains.items()}


class FeaturePipeline:
    """A chain of transformers for any columns."""

    def __init__(self, steps: Sequence[Transformer]):
        self.steps = list(steps)

    def over(self, cols: Sequence[str]) -> ColumnMap:
        return ColumnMap({c: deepcopy(self.steps) for c in cols})
