"""Checks over inspection results."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from decimal import Decimal
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class CheckOutcome:
    passed: bool
    offenders: list[dict] = field(default_factory=list)

    @property
    def introduced_by(self) -> str | None:
        """The first step that offends."""
        return self.offenders[0]["step"] if self.offenders else None


@dataclass
class BiasCheck:
    """Fails if a ratio changes by the threshold or more (``strict``: by more).

    Comparisons are made on counts, exactly: |after * N - before * M| against threshold * N * M.
    ``relative`` measures the change against the ratio before; ``loss`` looks at shrinking groups only.
    """

    columns: Sequence[str]
    threshold: float | str | Decimal = "0.25"
    metric: str = "absolute"
    direction: str = "both"
    boundary: str = "inclusive"

    def _exact(self) -> Fraction:
        return Fraction(str(self.threshold))

    def evaluate(self, rows: Sequence[dict], order: Sequence[str]) -> CheckOutcome:
        """``rows``: dictionaries with step, column, value, cnt_before, cnt_after; as many as steps x values."""
        t, out = self._exact(), []
        totals: dict[tuple, list[int]] = {}
        for r in rows:
            tot = totals.setdefault((r["step"], r["column"]), [0, 0])
            tot[0] += r["cnt_before"]
            tot[1] += r["cnt_after"]
        for r in rows:
            if r["column"] not in self.columns:
                continue
            n, m = totals[r["step"], r["column"]]
            before, after = Fraction(r["cnt_before"], n or 1), Fraction(r["cnt_after"], m or 1)
            change = after - before
            size = -change if self.direction == "loss" else abs(change)
            if self.metric == "relative":
                if not before:
                    continue
                size /= before
            if size > t or (size == t and self.boundary == "inclusive" and size):
                out.append(dict(r) | {"change": float(change)})
        place = {s: i for i, s in enumerate(order)}
        out.sort(key=lambda r: (place.get(r["step"], len(place)), -abs(r["change"]), r["column"], str(r["value"])))
        return CheckOutcome(not out, out)

    def condition(self) -> Column:
        """The same as a filter on a table that also has total_before and total_after."""
        n, m = F.col("total_before").cast("decimal(38,0)"), F.col("total_after").cast("decimal(38,0)")
        b, a = F.col("cnt_before").cast("decimal(19,0)"), F.col("cnt_after").cast("decimal(19,0)")
        t = self._exact()
        num, den = F.lit(t.numerator).cast("decimal(19,0)"), F.lit(t.denominator).cast("decimal(19,0)")
        n1, m1 = F.greatest(n, F.lit(1).cast("decimal(38,0)")).cast("decimal(19,0)"), F.greatest(m, F.lit(1).cast("decimal(38,0)")).cast("decimal(19,0)")
        change = a * n1 - b * m1
        size = -change if self.direction == "loss" else F.abs(change)
        base = b * m1 if self.metric == "relative" else n1 * m1
        left, right = size.cast("decimal(38,0)").cast("double"), base.cast("decimal(38,0)").cast("double")
        exact_left, exact_right = size * den, base * num
        over = exact_left >= exact_right if self.boundary == "inclusive" else exact_left > exact_right
        return over & (left > 0) & (right > 0 if self.metric == "relative" else F.lit(True))

    def offenders(self, compared: DataFrame) -> DataFrame:
        """Rows of a compare table (with step) that offend."""
        from pyspark.sql import Window

        w = Window.partitionBy("step", "column")
        full = compared.withColumn("total_before", F.sum("cnt_before").over(w)).withColumn("total_after", F.sum("cnt_after").over(w))
        return full.where(F.col("column").isin(list(self.columns)) & self.condition()).drop("total_before", "total_after")


@dataclass
class ForbiddenFeatureCheck:
    """Fails if a feature that goes into training, or what it is derived from, is on the list.  Looks at names only; runs nothing."""

    names: Sequence[str]

    def evaluate(self, features: dict[str, Sequence[str]]) -> CheckOutcome:
        """``features``: feature -> source columns that it comes from."""
        bad = {n.lower() for n in self.names}
        out = [{"step": "train", "feature": f, "column": c, "value": None, "change": 0.0} for f, src in features.items() for c in dict.fromkeys([f, *src]) if c.lower() in bad]
        return CheckOutcome(not out, out)


def top_offenders(compared: DataFrame, k: int) -> DataFrame:
    """The k largest changes over all steps and values."""
    return compared.orderBy(F.abs("change").desc(), "step", "column", F.col("value").asc_nulls_first()).limit(k)
