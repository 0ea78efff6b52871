"""The experiments: run time by stage and mode, end to end, by operator, by number of inspected columns; transpile time; accuracy.

``python -m prepscope.experiments SF_DIR [NAME ...]`` prints one JSON line for each measured cell.
"""

from __future__ import annotations

import json
import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import measure
from .baselines import local_pandas, naive_rerun, row_annotation
from .execute import Runner
from .sources import drain
from .workloads import pipelines, views

MODES = {"fused": ("fused", False, False), "cte": ("cte", False, False), "cte_barrier": ("cte", False, True), "view": ("view", False, False), "view_materialised": ("view", True, False)}


def _timed(fn: Callable[[], object]) -> float:
    t = time.perf_counter()
    fn()
    return time.perf_counter() - t


def _spark_stage(spark: SparkSession, d: str, name: str, mode: str, stage: str, factor: int) -> None:
    m, mat, bar = MODES[mode]
    b = pipelines.BUILD[name](spark, d, factor=factor, features=stage != "ops")
    run = Runner(b.pipe, m, mat, bar)
    if stage == "inspection":
        run.run(b.frame, columns=b.sensitive)
    drain(run.final(b.features if stage != "ops" else b.frame))


def stage_grid(spark: SparkSession, d: str, names=("w1", "w2", "w3", "w4"), modes=tuple(MODES), factor: int = 1) -> Iterator[dict]:
    """Operators only, with transformers, with inspection; each mode, and the local library."""
    for name in names:
        data = local_pandas.load(spark, d, name, factor)
        for stage in ("ops", "features", "inspection"):
            base = _timed(lambda: local_pandas.run(name, data, "ops" if stage == "ops" else "features"))
            if stage == "inspection":
                b = pipelines.BUILD[name](spark, d, factor=factor)
                base += _timed(lambda: row_annotation.inspect(b.frame, b.sensitive))
            yield {"experiment": "stages", "pipeline": name, "stage": stage, "mode": "library", "factor": factor, "seconds": base}
            for mode in modes:
                s = _timed(lambda: _spark_stage(spark, d, name, mode, stage, factor))
                yield {"experiment": "stages", "pipeline": name, "stage": stage, "mode": mode, "factor": factor, "seconds": s, "speedup": measure.speedup(base, s)}


def size_sweep(spark: SparkSession, d: str, name: str = "w4", factors=(1, 4, 16), stage: str = "features") -> Iterator[dict]:
    """Sizes by replication with shifted keys; and the size from which Spark is the faster one."""
    sweep = []
    for f in factors:
        data = local_pandas.load(spark, d, name, f)
        rows = sum(len(x) for x in data.values())
        base = _timed(lambda: local_pandas.run(name, data, stage))
        ours = _timed(lambda: _spark_stage(spark, d, name, "fused", stage, f))
        sweep.append((rows, base, ours))
        yield {"experiment": "sizes", "pipeline": name, "rows": rows, "library_s": base, "fused_s": ours}
    yield {"experiment": "sizes", "pipeline": name, "break_even_rows": measure.break_even(sweep)}


def transpile(spark: SparkSession, d: str, names=("w1", "w2", "w3", "w4")) -> Iterator[dict]:
    """Seconds to build a pipeline's steps and emit its text, from the builder and from the captured script; nothing runs.

    'features' emits the transformers too, whose parameters were fitted before; 'inspection' emits the histograms of all steps.
    """
    from .capture import inspect_source

    for name in names:
        fitted = pipelines.BUILD[name](spark, d, features=True).columns
        target, columns = pipelines.SCRIPT_TARGETS[name]
        for mode in ("view", "cte"):
            for stage in ("ops", "features", "inspection"):

                def emit():
                    b = pipelines.BUILD[name](spark, d)
                    run = Runner(b.pipe, mode, False)
                    run.text((fitted.transform(b.frame) if stage == "features" else b.frame).step)
                    if stage == "inspection":
                        run.inspection_text(b.frame, b.sensitive)

                yield {"experiment": "transpile", "pipeline": name, "mode": mode, "stage": stage, "seconds": min(measure.transpile_time(emit) for _ in range(3))}
            captured = lambda: inspect_source(pipelines.SCRIPTS[name](d)).inspect(columns).to_sql(spark, mode, target)
            yield {"experiment": "transpile", "pipeline": name, "mode": mode, "stage": "captured script", "seconds": min(measure.transpile_time(captured) for _ in range(3))}


def end_to_end(spark: SparkSession, d: str, names=("w1", "w2", "w3", "w4")) -> Iterator[dict]:
    """Preparation with inspection, extraction, training and scoring; beside it the local library, whose model is a logistic regression for all."""
    for name in names:
        got = measure.end_to_end(lambda: _spark_stage(spark, d, name, "fused", "inspection", 1), lambda: pipelines.accuracy(spark, d, name, 0))
        data = local_pandas.load(spark, d, name)
        prepared: dict = {}
        b = pipelines.BUILD[name](spark, d)
        prepare = _timed(lambda: prepared.update(local_pandas.run(name, data, "features")))
        look = _timed(lambda: row_annotation.inspect(b.frame, b.sensitive))
        fit = _timed(lambda: prepared.update(accuracy=local_pandas.accuracy(name, prepared)))
        yield {"experiment": "end_to_end", "pipeline": name} | got | {"library_prepare_s": prepare, "library_inspect_s": look, "library_train_s": fit, "library_accuracy": prepared["accuracy"]}


def operators(spark: SparkSession, d: str, name: str = "w2", factor: int = 1) -> Iterator[dict]:
    """Seconds of loading, of each operator alone, of extracting features, of training and of scoring."""
    from . import train

    b = pipelines.BUILD[name](spark, d, features=True, factor=factor)
    for r in measure.per_step(b.features):
        yield {"experiment": "operators", "pipeline": name, "factor": factor} | r | ({"op": "load"} if r["op"] == "read" else {})
    kind, features = pipelines.MODEL[name]
    widths, held = b.columns.widths(), {}
    rows, test = (f.step.df.withColumn("label", F.col("label").cast("int")).persist() for f in (b.features, b.test))
    rows.count(), test.count()
    work = {
        "extract": lambda: drain(train.assemble(rows, features, "label", widths)),
        "train": lambda: held.update(model=train.fit(kind, rows, features, "label", widths=widths)),
        "score": lambda: held["model"].score(test),
    }
    for op, fn in work.items():
        yield {"experiment": "operators", "pipeline": name, "factor": factor, "step": op, "op": op, "seconds": _timed(fn)}
    rows.unpersist(), test.unpersist()


def columns(spark: SparkSession, d: str, factor: int = 1) -> Iterator[dict]:
    """One to five inspected columns: fused, materialised views, plain chain, and each column's own run of the prefix."""

    def runner(k: int, mode: str) -> None:
        b = pipelines.w5(spark, d, k, factor)
        if mode == "naive":
            naive_rerun.inspect(b.frame, b.sensitive)
        elif mode == "rows":
            row_annotation.inspect(b.frame, b.sensitive)
        else:
            m, mat, bar = MODES[mode]
            Runner(b.pipe, m, mat, bar).run(b.frame, columns=b.sensitive)

    for mode in ("fused", "cte", "view_materialised", "naive", "rows"):
        for r in measure.columns_curve(lambda k: runner(k, mode)):
            yield {"experiment": "columns", "mode": mode, "factor": factor} | r


def accuracies(spark: SparkSession, d: str, names=("w1", "w2", "w3", "w4"), seeds: int = 5) -> Iterator[dict]:
    for name in names:
        yield {"experiment": "accuracy", "pipeline": name} | measure.accuracy_runs(lambda s: pipelines.accuracy(spark, d, name, s), seeds)


def rerun_cost(spark: SparkSession, d: str, filters: int = 8) -> Iterator[dict]:
    """A chain of filters: one scan for all steps, against one run of the prefix for each."""
    from .inspect import fused, ratios

    li = views.table(spark, d, "lineitem")
    preds = [f"l_quantity > {i}" for i in range(1, filters + 1)]
    one = _timed(lambda: fused.filter_chain(li, [(p, p) for p in preds], ["l_returnflag"]).collect())

    def naive():
        for i in range(1, filters + 1):
            ratios.histogram(li.where(" AND ".join(preds[:i])), ["l_returnflag"]).collect()

    yield {"experiment": "rerun", "filters": filters, "fused_s": one, "naive_s": _timed(naive)}


EXPERIMENTS = {"stages": stage_grid, "sizes": size_sweep, "transpile": transpile, "end_to_end": end_to_end, "operators": operators, "columns": columns, "accuracy": accuracies, "rerun": rerun_cost}


def main(args: list[str]) -> None:
    from .session import build_session

    spark = build_session("experiments")
    for name in args[1:] or list(EXPERIMENTS):
        for row in EXPERIMENTS[name](spark, args[0]):
            print(json.dumps({k: round(v, 4) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
