"""One query for each step and column, each running the whole prefix again."""

from __future__ import annotations

from collections.abc import Sequence

from ..execute import Runner
from ..inspect import ratios
from ..operators.frame import TrackedFrame


def inspect(frame: TrackedFrame, columns: Sequence[str]) -> tuple[list[dict], int]:
    """Histogram rows, and the number of queries it took."""
    run, out, queries = Runner(frame.pipe, "fused", False), [], 0
    for c in columns:
        out += [r.asDict() for r in ratios.histogram(frame.pipe.origin[frame.pipe.found[c].source].df, [c], "source").collect()]
        queries += 1
    for s in run.row_changing(frame.step):
        for c in columns:
            if c in s.carried:
                (part,) = run._by_step(s, [c])
                out += [r.asDict() for r in part.collect()]
                queries += 1
    return out, queries
