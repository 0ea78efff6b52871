"""Running an unchanged script so that its library calls become steps.

The script is executed in a namespace of its own whose imports of covered libraries yield stand-ins; the process's own modules stay as they are.
Each step gets the place in the script that it comes from.  Only trusted scripts should be run.
"""

from __future__ import annotations

import builtins
import sys
import time
from collections.abc import Callable, Sequence
from pathlib import Path
from typing import Any

from pyspark.sql import SparkSession

from ..execute import Runner, RunResult
from ..inspect.checks import BiasCheck, ForbiddenFeatureCheck
from ..operators.frame import Pipeline
from ..plans.plan import CodeRef
from . import shims

SCRIPT = "<captured script>"
#: library name -> function of the run's context that gives its modules
_LIBRARIES: dict[str, Callable[[shims.Context], dict[str, Any]]] = {
    "pandas": lambda ctx: {"pandas": shims.pandas_module(ctx)},
    "sklearn": shims.feature_modules,
}


def register(library: str, modules: Callable[[shims.Context], dict[str, Any]]) -> None:
    """Cover one more library."""
    _LIBRARIES[library] = modules


class Captured:
    def __init__(self, pipe: Pipeline, ctx: shims.Context, namespace: dict):
        self.pipe, self.ctx, self.namespace = pipe, ctx, namespace

    def target(self, name: str | None = None):
        """The frame a variable holds, or the latest one that the script made."""
        found = self.namespace[name] if name else self.ctx.latest
        return found._frame


class Inspector:
    """``inspect_source(text).check(BiasCheck([...])).execute(spark, mode='view', materialize=True)``"""

    def __init__(self, text: str):
        self.text, self.checks, self.columns = text, [], []

    def check(self, check: Any) -> Inspector:
        self.checks.append(check)
        return self

    def inspect(self, columns: Sequence[str]) -> Inspector:
        self.columns += list(columns)
        return self

    def capture(self, spark: SparkSession, **options) -> Captured:
        """Run the script; library calls only build plans."""
        lines = self.text.splitlines()

        def locate() -> CodeRef | None:
            f = sys._getframe(1)
            while f is not None and f.f_code.co_filename != SCRIPT:
                f = f.f_back
            if f is None:
                return None
            for i, (line, end, column, end_column) in enumerate(f.f_code.co_positions()):
                if i * 2 == f.f_lasti:
                    text = lines[line - 1][column:end_column] if line == end else " ".join(x.strip() for x in lines[line - 1 : end])
                    return CodeRef(line, column or 0, end or line, end_column or 0, text)
            return CodeRef(f.f_lineno)

        sensitive = list(dict.fromkeys([*self.columns, *(c for k in self.checks if isinstance(k, BiasCheck) for c in k.columns)]))
        pipe = Pipeline(spark, sensitive, locate=locate, **options)
        ctx = shims.Context(pipe)
        modules = {n: m for make in _LIBRARIES.values() for n, m in make(ctx).items()}

        def load(name, globals=None, locals=None, fromlist=(), level=0):
            if name in modules and not level:
                return modules[name] if fromlist or "." not in name else modules[name.split(".")[0]]
            return builtins.__import__(name, globals, locals, fromlist, level)

        space = {"__name__": "__main__", "__file__": SCRIPT, "__builtins__": {**vars(builtins), "__import__": load}}
        exec(compile(self.text, SCRIPT, "exec"), space)
        return Captured(pipe, ctx, space)

    def execute(self, spark: SparkSession, mode: str = "fused", materialize: bool | str = "auto", barrier: bool = False, target: str | None = None, fold: str = "same_source", steps: str = "row_changing", **options) -> RunResult:
        began = time.perf_counter()
        got = self.capture(spark, **options)
        frame = got.target(target)
        captured = time.perf_counter() - began
        result = Runner(got.pipe, mode, materialize, barrier, fold).run(frame, self.checks, self.columns, steps)
        for k in self.checks:
            if isinstance(k, ForbiddenFeatureCheck):
                result.checks[id(k)] = k.evaluate(got.ctx.features or {c: [c] for c in frame.columns})
        result.captured, result.capture_s = got, captured
        return result

    def to_sql(self, spark: SparkSession, mode: str = "cte", target: str | None = None, **options) -> str | list[str]:
        """The text that would run, without running it."""
        got = self.capture(spark, **options)
        return Runner(got.pipe, mode, materialize=False).text(got.target(target).step)


def inspect_source(text: str) -> Inspector:
    return Inspector(text)


def inspect_file(path: str) -> Inspector:
    return Inspector(Path(path).read_text())
