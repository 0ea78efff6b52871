"""Operations between different tables by row number.

A frame read from files whose rows are all still there has its positions already: the identifier is the row's place in file order, and nothing is sorted or counted.
Other frames are sorted by identifier range and numbered by per-range counts.  No window over all rows is used.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.expr import quote
from ..sources import stage
from .frame import TrackedColumn, TrackedFrame, _rename_expr


def numbered(df: DataFrame, by: str, name: str = "__pos") -> DataFrame:
    """Dense positions 0..n-1 in order of ``by``: ranges are sorted each by itself, and start after the rows of the ranges before."""
    dealt = df.repartitionByRange(F.col(quote(by))).sortWithinPartitions(quote(by)).withColumn("__mono", F.monotonically_increasing_id())
    dealt = stage(dealt.withColumn("__part", F.shiftright("__mono", 33)), "positions")
    at, rows = 0, []
    for part, n in sorted(dealt.groupBy("__part").count().collect()):  # one row a range
        rows.append((part, at))
        at += n
    starts = df.sparkSession.createDataFrame(rows, "__part long, __start long")
    mask = (1 << 33) - 1
    return dealt.join(F.broadcast(starts), "__part").withColumn(name, F.col("__start") + F.col("__mono").bitwiseAND(F.lit(mask))).drop("__mono", "__part", "__start")


def at_home(frame: TrackedFrame) -> bool:
    """All rows of one source that was read from files, each once."""
    s = frame.step
    while s.op in ("assign", "project", "rename", "number"):
        s = s.parents[0]
    return s.op == "read" and next(iter(s.tids)) in frame.pipe.dense


def with_positions(frame: TrackedFrame) -> TrackedFrame:
    if "__pos" in frame.step.df.columns:
        return frame
    order = next(t.column for t in frame.step.tids.values() if t.kind == "scalar")
    if at_home(frame):
        return frame._next("number", frame.step.df.withColumn("__pos", F.col(quote(order))), f"SELECT {frame._all()}, {order} AS __pos FROM {frame.step.rel}")
    df = numbered(frame.step.df, order)
    return frame._next("number", df, f"SELECT {frame._all()}, row_number() OVER (ORDER BY {order}) - 1 AS __pos FROM {frame.step.rel}")


def align(a: TrackedFrame, b: TrackedFrame, how: str = "inner") -> tuple[TrackedFrame, dict[str, str]]:
    """Both frames side by side, by row number; and the names that columns of ``b`` have there."""
    a, b = with_positions(a), with_positions(b)
    names = {c: c if c not in a.columns else f"{c}__right" for c in b.columns}
    hidden = [t.column for t in a.step.tids.values()] + list(a.step.carried.values())
    more = {s: t for s, t in b.step.tids.items() if s not in a.step.tids}
    carried = {c: h for c, h in b.step.carried.items() if c not in a.step.carried}
    pick = [*(f"l.{quote(c)}" for c in [*a.columns, *hidden]), *(f"r.{quote(c)} AS {quote(n)}" for c, n in names.items()), *(f"r.{t.column}" for t in more.values()), *(f"r.{h}" for h in carried.values())]
    df = a.step.df.alias("l").join(b.step.df.alias("r"), F.expr("l.__pos = r.__pos"), how).selectExpr(*pick)
    sql = f"SELECT {', '.join(pick)} FROM {a.step.rel} l {how.upper()} JOIN {b.step.rel} r ON l.__pos = r.__pos"
    both = a._next("align", df, sql, [*a.columns, *names.values()], how == "inner", {**a.step.tids, **more}, {**a.step.carried, **carried}, (a.step, b.step))
    return both, names


def assign_by_position(frame: TrackedFrame, name: str, value: TrackedColumn) -> TrackedFrame:
    """``frame[name] = value`` where the value belongs to another table.

    Rows without a partner go ('paper'), or keep a null ('library').
    """
    both, names = align(frame, value.frame, "inner" if frame.pipe.semantics == "paper" else "left")
    out = both._assign(name, TrackedColumn(both, _rename_expr(value.expr, names)))
    return out.project([*frame.columns, name] if name not in frame.columns else frame.columns)
