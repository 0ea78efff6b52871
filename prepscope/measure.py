"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from statistics import mean, median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .sources import drain


def wall(df: DataFrame) -> dict[str, float]:
    """Seconds to plan and to run, apart."""
    t = time.perf_counter()
    df._jdf.queryExecution().executedPlan()
    planned = time.perf_counter()
    drain(df)
    return {"plan_s": planned - t, "exec_s": time.perf_counter() - planned}


def transpile_time(make: Callable[[], object]) -> float:
    """Seconds to capture and emit, without running anything."""
    t = time.perf_counter()
    make()
    return time.perf_counter() - t


def speedup(base_s: float, run_s: float) -> float:
    return base_s / run_s if run_s else float("inf")


def break_even(sweep: Sequence[tuple[int, float, float]]) -> int | None:
    """(size, baseline seconds, our seconds with transpiling): the smallest size from which ours stays below."""
    best = None
    for size, base, ours in sorted(sweep):
        best = (best or size) if ours < base else None
    return best


def per_step(frame, stage: bool = True) -> list[dict]:
    """Seconds of each step alone: its parents are cached first."""
    out = []
    for s in frame.pipe.steps.reachable(frame.step):
        for p in s.parents:
            p.df.persist()
            p.df.count()
        t = time.perf_counter()
        drain(s.df)
        out.append({"step": s.name, "op": s.op, "seconds": time.perf_counter() - t})
    for s in frame.pipe.steps:
        s.df.unpersist()
    return out


def columns_curve(run: Callable[[int], object], most: int = 5) -> list[dict]:
    """Seconds with 1..most inspected columns."""
    out = []
    for k in range(1, most + 1):
        t = time.perf_counter()
        run(k)
        out.append({"columns": k, "seconds": time.perf_counter() - t})
    return out


def same_rows(a: DataFrame, b: DataFrame, tol: float = 0.0) -> bool:
    """Equal as bags of rows; floating values, after rounding to ``tol``."""
    if a.columns != b.columns:
        return False

    def plain(df: DataFrame) -> DataFrame:
        kinds = dict(df.dtypes)
        return df.select(*(F.round(F.col(f"`{c}`") / tol).alias(c) if tol and kinds[c] in ("double", "float") else F.col(f"`{c}`") for c in df.columns))

    a, b = plain(a), plain(b)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def accuracy_runs(fn: Callable[[int], float], seeds: int = 5) -> dict[str, float]:
    got = [fn(s) for s in range(seeds)]
    return {"avg": mean(got), "median": median(got), "min": min(got), "max": max(got)}


def plan_cost(df: DataFrame) -> dict[str, int]:
    """What the physical plan holds: scans, exchanges, joins by kind, Python nodes."""
    text = df._jdf.queryExecution().sparkPlan().toString()
    full = df._jdf.queryExecution().executedPlan().toString()
    return {
        "scans": text.count("FileScan"),
        "exchanges": full.count("Exchange hashpartitioning") + full.count("Exchange rangepartitioning"),
        "broadcasts": full.count("BroadcastExchange"),
        "nested_loops": full.count("NestedLoopJoin") + full.count("CartesianProduct"),
        "single_partition": full.count("SinglePartition"),
        "python": sum(full.count(x) for x in ("MapInPandas", "MapInArrow", "ArrowEvalPython", "BatchEvalPython")),
        "size_bytes": int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())),
    }


def end_to_end(build: Callable[[], object], train: Callable[[], float]) -> dict[str, float]:
    """Seconds of preparation, and of extraction, training and scoring, with the accuracy."""
    t = time.perf_counter()
    build()
    prepared = time.perf_counter()
    score = train()
    return {"prepare_s": prepared - t, "train_s": time.perf_counter() - prepared, "accuracy": score}
