"""First rows, lineage and ratios of steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class FirstRowsInspection:
    """The first n output rows of a step; ordered by identifier if ``by`` is given, so that the answer is the same in every run."""

    def __init__(self, n: int = 5, by: str | None = None):
        self.n, self.by = n, by

    def run(self, df: DataFrame) -> DataFrame:
        return (df.orderBy(F.col(f"`{self.by}`")) if self.by else df).limit(self.n)


class LineageInspection:
    """(row, source, tid): the source rows behind each output row; identifier arrays are unnested."""

    def __init__(self, n: int | None = None):
        self.n = n

    def run(self, df: DataFrame, tids: dict[str, tuple[str, str]], row: str) -> DataFrame:
        """``tids``: source -> (hidden column, 'scalar' or 'array'); ``row``: the column that names the output row."""
        df = df.limit(self.n) if self.n else df

        def named(source: str):
            return lambda t: F.struct(F.lit(source).alias("source"), t.cast("string").alias("tid"))

        lists = [F.transform(F.array_compact(F.col(f"`{c}`") if kind == "array" else F.array(F.col(f"`{c}`"))), named(s)) for s, (c, kind) in tids.items()]
        return df.select(F.col(f"`{row}`").cast("string").alias("row"), F.explode(F.flatten(F.array(*lists))).alias("x")).select("row", "x.source", "x.tid")
