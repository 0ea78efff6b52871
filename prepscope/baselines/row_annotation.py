"""Inspection by annotations on each row: every operator's rows are visited in Python, one by one.

The way of the original inspection framework; kept to be measured against.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

from ..operators.frame import TrackedFrame
from ..plans.expr import quote


def _visit(columns: Sequence[str]):
    """Counts the annotations of each row; an aggregate's row has those of all its input rows, as counts by value."""

    def run(batches):
        seen: dict[str, Counter] = {c: Counter() for c in columns}
        for pdf in batches:
            for row in pdf.itertuples(index=False):
                for c, v in zip(columns, row):
                    if hasattr(v, "__len__") and not isinstance(v, str):
                        for x in v:
                            seen[c][x["value"]] += x["cnt"]
                    else:
                        seen[c][None if v is None or v != v else v] += 1
        rows = [(c, v, n) for c, counts in seen.items() for v, n in counts.items()]
        yield pd.DataFrame(rows, columns=["column", "value", "cnt"])

    return run


def histogram(df: DataFrame, carried: dict[str, str], step: str) -> DataFrame:
    flat = df.select(*((F.col(quote(h)) if isinstance(df.schema[h].dataType, ArrayType) else F.col(quote(h)).cast("string")).alias(c) for c, h in carried.items()))
    got = flat.mapInPandas(_visit(list(carried)), "column string, value string, cnt long")
    return got.groupBy("column", "value").agg(F.sum("cnt").alias("cnt")).select(F.lit(step).alias("step"), "column", "value", "cnt")


def inspect(frame: TrackedFrame, columns: Sequence[str]) -> list[dict]:
    """One job per source and row-changing step; annotations go from each operator's rows to the next one's, and every row is visited."""
    out = []
    for s in frame.pipe.steps.reachable(frame.step):
        carried = {c: s.carried[c] for c in columns if c in s.carried}
        if carried and (s.row_changing or s.op == "read"):
            out += [r.asDict() for r in histogram(s.df, carried, "source" if s.op == "read" else s.name).collect()]
    return out
