"""Histograms and ratios of sensitive columns, in long format: (step, column, value, cnt).

Values are cast to text, so that columns of all types share one table and one pass.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _named(cols: Sequence[str] | Mapping[str, Column | str]) -> dict[str, Column]:
    if not isinstance(cols, Mapping):
        cols = {c: F.col(f"`{c}`") for c in cols}
    return {k: F.col(f"`{v}`") if isinstance(v, str) else v for k, v in cols.items()}


def histogram(df: DataFrame, cols: Sequence[str] | Mapping[str, Column | str], step: str = "", weight: Column | None = None) -> DataFrame:
    """(step, column, value, cnt) of all columns in one pass over the rows.

    Grouping sets of one column each: rows are expanded inside code generation, keep their types until they are counted, and only counts are cast to text.
    ``cols`` may map the reported name to the column that carries it.  ``weight`` counts a row so many times.
    """
    named = _named(cols)
    names = list(named)
    flat = df.select(*(c.alias(f"__v{n}") for n, c in enumerate(named.values())), (F.lit(1) if weight is None else weight).alias("__w"))
    cnt = (F.count("*") if weight is None else F.sum("__w")).cast("long").alias("cnt")
    if len(names) == 1:
        return flat.groupBy("__v0").agg(cnt).select(F.lit(step).alias("step"), F.lit(names[0]).alias("column"), F.col("__v0").cast("string").alias("value"), "cnt")
    keys = [F.col(f"__v{n}") for n in range(len(names))]
    got = flat.groupingSets([[k] for k in keys], *keys).agg(cnt, F.grouping_id().alias("gid"))
    full = (1 << len(names)) - 1

    def pick(of):
        return reduce(lambda acc, n: F.when(F.col("gid") == full - (1 << (len(names) - 1 - n)), of(n)).otherwise(acc), range(len(names)), F.lit(None).cast("string"))

    return got.select(F.lit(step).alias("step"), pick(lambda n: F.lit(names[n])).alias("column"), pick(lambda n: keys[n].cast("string")).alias("value"), "cnt")


def histogram_of_steps(df: DataFrame, cols: Mapping[str, str], steps: Sequence[tuple[str, Sequence[str], str | None]], guards: Mapping[str, str | None]) -> DataFrame:
    """(step, column, value, cnt) of several steps whose rows are rows of ``df``, from one pass.

    ``cols``: reported name -> carrying column; ``steps``: (name, columns to count, column that is true for the step's rows, or None for all);
    ``guards``: reported name -> identifier that must not be null for a row to count.
    """
    names, kinds = list(cols), list(dict.fromkeys(guards.get(c) for c in cols))
    flags = list(dict.fromkeys(f for _, _, f in steps if f))
    flat = df.select(*(F.col(f"`{h}`").alias(f"__v{n}") for n, h in enumerate(cols.values())), *flags, *(F.col(f"`{g}`").isNotNull().alias(f"__g{n}") for n, g in enumerate(kinds) if g))

    def count(flag: str | None, kind: str | None) -> Column:
        tests = ([F.col(flag)] if flag else []) + ([F.col(f"__g{kinds.index(kind)}")] if kind else [])
        return F.count_if(reduce(Column.__and__, tests)) if tests else F.count("*")

    aggs = [count(f, g).cast("long").alias(f"__c{n}_{m}") for n, (_, _, f) in enumerate(steps) for m, g in enumerate(kinds)]
    keys = [F.col(f"__v{n}") for n in range(len(names))]
    if len(names) == 1:
        got = flat.groupBy("__v0").agg(*aggs).withColumn("__at", F.lit(0))
    else:
        full = (1 << len(names)) - 1
        got = flat.groupingSets([[k] for k in keys], *keys).agg(*aggs, F.grouping_id().alias("__gid"))
        got = got.withColumn("__at", reduce(lambda acc, n: F.when(F.col("__gid") == full - (1 << (len(names) - 1 - n)), n).otherwise(acc), range(len(names)), F.lit(None).cast("int")))
    each = [F.struct(F.lit(s).alias("step"), F.lit(c).alias("column"), keys[names.index(c)].cast("string").alias("value"), F.col(f"__c{n}_{kinds.index(guards.get(c))}").alias("cnt"), F.lit(names.index(c)).alias("at")) for n, (s, cs, _) in enumerate(steps) for c in cs]
    return got.select(F.explode(F.filter(F.array(*each), lambda x: (x["at"] == F.col("__at")) & (x["cnt"] > 0))).alias("x")).select("x.step", "x.column", "x.value", "x.cnt")


def histogram_by_unpivot(df: DataFrame, cols: Sequence[str] | Mapping[str, Column | str], step: str = "") -> DataFrame:
    """The same by exploding each row into (column, value) pairs of text; works for any number of columns, at a higher cost per row."""
    each = F.explode(F.array(*(F.struct(F.lit(n).alias("column"), c.cast("string").alias("value")) for n, c in _named(cols).items())))
    return df.select(each.alias("x")).groupBy("x.column", "x.value").agg(F.count("*").alias("cnt")).select(F.lit(step).alias("step"), "column", "value", "cnt")


def distinct_histogram(df: DataFrame, tid: str, cols: Sequence[str] | Mapping[str, Column | str], step: str = "") -> DataFrame:
    """Counts source rows, however often a join repeats them."""
    named = _named(cols)
    each = F.explode(F.array(*(F.struct(F.lit(n).alias("column"), c.cast("string").alias("value")) for n, c in named.items())))
    return df.select(F.col(f"`{tid}`").alias("t"), each.alias("x")).groupBy("x.column", "x.value").agg(F.count_distinct("t").alias("cnt")).select(F.lit(step).alias("step"), "column", "value", "cnt")


def to_ratio(hist: DataFrame) -> DataFrame:
    """Adds total and ratio per step and column; the input is a compact table already."""
    total = F.sum("cnt").over(Window.partitionBy("step", "column"))
    return hist.withColumn("total", total).withColumn("ratio", F.col("cnt").cast("double") / F.col("total"))


def compare(before: DataFrame, after: DataFrame, sign: str = "after_minus_before", keep: str = "original") -> DataFrame:
    """(column, value, cnt_before, cnt_after, ratio_before, ratio_after, change) of two histograms.

    Nulls are a value like any other.  A value missing from ``after`` counts as 0, also if nothing is left.  ``keep='all'`` also
    reports values that are new.  Ratios are single divisions of exact counts.
    """
    if sign not in ("after_minus_before", "before_minus_after") or keep not in ("original", "all"):
        raise ValueError("sign or keep")
    both = reduce(DataFrame.unionAll, [h.select(F.lit(n).alias("step"), "column", "value", "cnt") for n, h in (("before", before), ("after", after))])
    out = compare_steps(both, "before", "source", ["after"], keep).drop("step")
    return out if sign == "after_minus_before" else out.withColumn("change", -F.col("change"))


def compare_steps(hist: DataFrame, source: str, baseline: str = "source", order: Sequence[str] = (), keep: str = "original", tracked: Mapping[str, Sequence[str]] | None = None) -> DataFrame:
    """Every step of a histogram table against the source step, or the step before it: adds column ``step`` to ``compare``.

    One aggregate brings the counts of all steps side by side, value by value; totals are one row a step and column, and broadcast.  ``order`` lists the steps.
    ``tracked`` names the columns that can be seen at each step; a column is not compared at steps where it cannot, and the step before is the last
    one where it could.  Without it, every column counts as seen at every step.
    """
    pairs: list[tuple[str | None, str, str]] = []
    for c in list(dict.fromkeys(c for cs in tracked.values() for c in cs)) if tracked is not None else [None]:
        base = source
        for s in order:
            if tracked is None or c in tracked.get(s, ()):
                pairs.append((c, base, s))
                base = s if baseline == "previous" else source
    if not pairs:
        return hist.sparkSession.createDataFrame([], "step string, column string, value string, cnt_before long, cnt_after long, ratio_before double, ratio_after double, change double")
    at = {s: f"c{n}" for n, s in enumerate([source, *order])}
    wide = hist.groupBy("column", "value").agg(*(F.sum(F.when(F.col("step") == s, F.col("cnt"))).alias(c) for s, c in at.items()))
    each = F.array(*(F.struct(F.lit(s).alias("step"), F.lit(c).cast("string").alias("of"), F.col(at[base]).alias("cb"), F.col(at[s]).alias("ca")) for c, base, s in pairs))
    mine = lambda x: (x["of"].isNull() | (x["of"] == F.col("column"))) & (x["cb"].isNotNull() | x["ca"].isNotNull())
    long = wide.select("column", "value", F.explode(F.filter(each, mine)).alias("x")).select("x.step", "column", "value", "x.cb", "x.ca")
    totals = F.broadcast(long.groupBy("step", "column").agg(F.sum("cb").alias("tb"), F.sum("ca").alias("ta")))  # steps x columns rows
    both = long.join(totals, ["step", "column"])
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    ratio = lambda c, t: F.when(F.col(t) > 0, zero(c).cast("double") / F.nullif(F.col(t), F.lit(0))).otherwise(F.lit(0.0))
    out = both.select("step", "column", "value", zero("cb").alias("cnt_before"), zero("ca").alias("cnt_after"), ratio("cb", "tb").alias("ratio_before"), ratio("ca", "ta").alias("ratio_after"), F.col("cb").isNotNull().alias("__old"))
    out = out.withColumn("change", F.col("ratio_after") - F.col("ratio_before"))
    return (out if keep == "all" else out.where("__old")).drop("__old")
