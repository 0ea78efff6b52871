"""Tracked frames: DataFrames whose rows can be traced to their source rows through every operator.

Hidden columns travel with each row: ``__tid_<source>`` identifies the source row, ``__s_<column>`` carries a sensitive column that was declared
before the run.  They are never among ``columns``.  Aggregation turns an identifier into an array if asked to, and a carried column into a
vector of counts by value, which has as many entries as there are values.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import sources, tids
from ..plans.expr import Expr, as_expr, col, literal, quote
from ..plans.plan import CodeRef, Registry, Step, StepList, Tid


@dataclass(frozen=True)
class SensitiveColumn:
    name: str
    source: str

    @property
    def hidden(self) -> str:
        return f"__s_{self.name}"


class Pipeline:
    """The steps of one run, what is sensitive, and how values behave.

    ``semantics``: 'paper' (population deviation in groups, inclusive binarize) or 'library' (sample deviation, strict binarize).
    ``null_logic``: 'library' (comparisons with null are false) or 'sql' (they are null).
    ``restore``: 'carry' (sensitive columns ride along) or 'join' (identifiers only; columns come back by a join).
    ``max_array_tids``: with a value, aggregates also gather identifier arrays; meant for small data.
    """

    def __init__(self, spark: SparkSession, sensitive: Iterable[str] = (), restore: str = "carry", semantics: str = "paper", null_logic: str = "library", array_tids: bool = False, locate: Callable[[], CodeRef | None] = lambda: None):
        self.spark, self.sensitive, self.restore, self.semantics, self.null_logic, self.array_tids, self.locate = spark, list(sensitive), restore, semantics, null_logic, array_tids, locate
        self.steps, self.registry = StepList(), Registry()
        self.found: dict[str, SensitiveColumn] = {}
        self.origin: dict[str, Step] = {}
        self.raw: dict[int, DataFrame] = {}
        #: a frame with one column more -> the frame whose rows and columns it has besides
        self.twins: dict[int, Step] = {}
        #: sources whose identifier is the row's position, 0 to n - 1
        self.dense: set[str] = set()

    # ---- sources

    def source(self, df: DataFrame, name: str, key: list[str] | None = None) -> TrackedFrame:
        """A source relation with an identifier: the declared key, or one that is generated and staged."""
        visible = [c for c in df.columns if not c.startswith("__")]
        tid = tids.hidden(name)
        if tid not in df.columns:
            df = tids.by_key(df, name, key) if key else tids.generated(df, name)
        own = [c for c in visible if c in self.sensitive and c not in self.found]
        for c in own:
            self.found[c] = SensitiveColumn(c, name)
        carried = {c: f"__s_{c}" for c in own} if self.restore == "carry" else {}
        df = df.withColumns({h: F.col(quote(c)) for c, h in carried.items()}) if carried else df
        extra = "".join(f", {quote(c)} AS {h}" for c, h in carried.items())
        body = f"SELECT {', '.join(map(quote, visible))}, {quote(tid)}{extra} FROM {{source}}"
        step = self.steps.append("read", (), df.select(*visible_and_hidden(visible, {name: Tid(tid)}, carried)), body, tids={name: Tid(tid)}, carried=carried, columns=tuple(visible), code=self.locate())
        self.raw[step.id] = df
        self.origin[name] = step
        return self._frame(step)

    def read_parquet(self, path: str, name: str, key: list[str] | None = None) -> TrackedFrame:
        if key:
            return self.source(sources.read_parquet(self.spark, path), name, key)
        self.dense.add(name)
        return self.source(tids.by_file(self.spark, path, name), name)

    def read_csv(self, path: str, name: str, staged: bool = False, **options) -> TrackedFrame:
        """With ``staged``, the text is parsed once, into Parquet files whose row positions are the identifiers."""
        df = sources.read_csv(self.spark, path, **options)
        if staged:
            self.dense.add(name)
            return self.source(tids.by_file(self.spark, sources.stage_path(df, f"csv_{name}"), name), name)
        position = sources.detect_position_column(df)
        return self.source(df, name, [position] if position else None)

    def from_rows(self, rows: Sequence[tuple], schema: str, name: str, key: list[str] | None = None) -> TrackedFrame:
        return self.source(sources.from_rows(self.spark, rows, schema), name, key)

    def _frame(self, step: Step) -> TrackedFrame:
        frame = TrackedFrame(self, step)
        self.registry.put(frame, step)
        return frame

    def add(self, op: str, parents: tuple[Step, ...], df: DataFrame, sql: str, columns: Sequence[str], found: dict[str, Tid], carried: dict[str, str], row_changing: bool = False, trees: dict | None = None, **more) -> TrackedFrame:
        step = self.steps.append(op, parents, df, sql, columns=tuple(columns), tids=found, carried=carried, row_changing=row_changing, code=self.locate(), trees=trees or {}, **more)
        return self._frame(step)


def visible_and_hidden(columns: Sequence[str], found: dict[str, Tid], carried: dict[str, str]) -> list[Column]:
    return [F.col(quote(c)) for c in [*columns, *(t.column for t in found.values()), *carried.values()]]


def _list(columns: Sequence[str], found: dict[str, Tid], carried: dict[str, str], prefix: str = "") -> str:
    return ", ".join(prefix + quote(c) for c in [*columns, *(t.column for t in found.values()), *carried.values()])


class TrackedColumn:
    """A column of a frame, as an expression that is attached when it is used."""

    def __init__(self, frame: TrackedFrame, expr: Expr, name: str | None = None):
        self.frame, self.expr, self.name = frame, expr, name

    def _with(self, op: str, *args) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr(op, (self.expr, *args)))

    def _binary(self, op: str, other: Any, flip: bool = False) -> TrackedColumn:
        frame = self.frame
        if isinstance(other, TrackedColumn):
            if other.frame is not frame and other.frame.step is not frame.step:
                frame, mine, theirs = _aligned(self, other)
                a, b = mine, theirs
            else:
                a, b = self.expr, other.expr
        else:
            a, b = self.expr, as_expr(other)
        return TrackedColumn(frame, Expr(op, (b, a) if flip else (a, b)))

    def __add__(self, o):
        return self._binary("add", o)

    def __radd__(self, o):
        return self._binary("add", o, True)

    def __sub__(self, o):
        return self._binary("sub", o)

    def __rsub__(self, o):
        return self._binary("sub", o, True)

    def __mul__(self, o):
        return self._binary("mul", o)

    def __rmul__(self, o):
        return self._binary("mul", o, True)

    def __truediv__(self, o):
        return self._binary("div", o)

    def __rtruediv__(self, o):
        return self._binary("div", o, True)

    def __floordiv__(self, o):
        return self._binary("floordiv", o)

    def __mod__(self, o):
        return self._binary("mod", o)

    def __pow__(self, o):
        return self._binary("pow", o)

    def __neg__(self):
        return self._with("neg")

    def __gt__(self, o):
        return self._binary("gt", o)

    def __ge__(self, o):
        return self._binary("ge", o)

    def __lt__(self, o):
        return self._binary("lt", o)

    def __le__(self, o):
        return self._binary("le", o)

    def __eq__(self, o):  # type: ignore[override]
        return self._binary("eq", o)

    def __ne__(self, o):  # type: ignore[override]
        return self._binary("ne", o)

    def __and__(self, o):
        return self._binary("and", o)

    def __or__(self, o):
        return self._binary("or", o)

    def __invert__(self):
        return self._with("not")

    __hash__ = object.__hash__

    def isin(self, values: Iterable[Any]) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("isin", (self.expr, tuple(values))))

    def between(self, a: Any, b: Any) -> TrackedColumn:
        return (self >= a) & (self <= b)

    def isna(self) -> TrackedColumn:
        return self._with("isnull")

    def notna(self) -> TrackedColumn:
        return ~self.isna()

    def fillna(self, v: Any) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("fn", ("coalesce", self.expr, as_expr(v))))

    def astype(self, kind: str | type, errors: str = "raise") -> TrackedColumn:
        kind = {int: "BIGINT", float: "DOUBLE", str: "STRING", bool: "BOOLEAN", "int": "BIGINT", "float": "DOUBLE", "str": "STRING"}.get(kind, kind)
        return TrackedColumn(self.frame, Expr("cast" if errors == "raise" else "trycast", (self.expr, kind)))

    def replace(self, old: Any, new: Any = None, regex: bool = False) -> TrackedColumn:
        """Whole values by equality, a dictionary of them, or matches of a regular expression."""
        if regex:
            return TrackedColumn(self.frame, Expr("fn", ("regexp_replace", self.expr, as_expr(old), as_expr(new))))
        out = self.expr
        for a, b in reversed(list((old if isinstance(old, dict) else {old: new}).items())):
            test = Expr("isnull", (self.expr,)) if a is None else Expr("fn", ("coalesce", Expr("sql", (f"{self.expr.sql()} = {literal(a)}",)), as_expr(False)))
            out = Expr("case", (test, as_expr(b), out))
        return TrackedColumn(self.frame, out)

    def where(self, mask: TrackedColumn, other: Any = None) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("case", (mask.expr, self.expr, as_expr(other.expr if isinstance(other, TrackedColumn) else other))))

    def mask(self, mask: TrackedColumn, other: Any = None) -> TrackedColumn:
        return self.where(~mask, other)

    def clip(self, lower: Any, upper: Any) -> TrackedColumn:
        """Null stays null, which ``least`` and ``greatest`` alone would not do."""
        inner = Expr("fn", ("least", as_expr(upper), Expr("fn", ("greatest", as_expr(lower), self.expr))))
        return TrackedColumn(self.frame, Expr("case", (Expr("isnull", (self.expr,)), as_expr(None), inner)))

    def apply_sql(self, fn: str, *args: Any) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("fn", (fn, self.expr, *(as_expr(a) for a in args))))

    def rlike(self, pattern: str) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("sql", (f"coalesce({self.expr.sql()} RLIKE {literal(pattern)}, FALSE)",)))

    def startswith(self, text: str) -> TrackedColumn:
        return self.apply_sql("startswith", text).fillna(False)

    def contains(self, text: str) -> TrackedColumn:
        return self.apply_sql("contains", text).fillna(False)

    def like(self, pattern: str) -> TrackedColumn:
        return TrackedColumn(self.frame, Expr("sql", (f"coalesce({self.expr.sql()} LIKE {literal(pattern)}, FALSE)",)))

    def sql(self) -> str:
        return self.expr.sql(self.frame.pipe.null_logic)


class TrackedGroups:
    """Keys, held until aggregates are asked for."""

    def __init__(self, frame: TrackedFrame, keys: Sequence[str], dropna: bool):
        self.frame, self.keys, self.dropna = frame, list(keys), dropna

    def agg(self, **named: tuple[str, str]) -> TrackedFrame:
        return self.frame._aggregate(self.keys, self.dropna, named)


#: dataframe name -> SQL text; {c} is the column.  The sketch of distinct values has 4096 registers: its deviation is 1.6 %, so that one of 10 % is six of them.
AGGREGATES = {
    "count": "count({c})", "size": "count(1)", "sum": "coalesce(sum({c}), 0)", "mean": "avg({c})", "min": "min({c})", "max": "max({c})",
    "median": "median({c})", "nunique": "count(DISTINCT {c})", "std_pop": "stddev_pop({c})", "std_samp": "stddev_samp({c})", "var_pop": "var_pop({c})", "var_samp": "var_samp({c})",
    "approx_nunique": "approx_count_distinct({c}, 0.02)", "first": "min_by({c}, {t})", "last": "max_by({c}, {t})", "mode": "mode({c}, true)", "skew": "skewness({c})", "kurt": "kurtosis({c})",
}


class TrackedFrame:
    """An immutable version of a frame; every operator returns a new one."""

    def __init__(self, pipe: Pipeline, step: Step):
        self.pipe, self.step = pipe, step

    @property
    def df(self) -> DataFrame:
        """Visible columns only."""
        whole = self.step.df if self.step.plain is None else self.step.plain
        return whole.select(*(F.col(quote(c)) for c in self.step.columns))

    @property
    def columns(self) -> list[str]:
        return list(self.step.columns)

    @property
    def schema(self) -> T.StructType:
        return self.df.schema

    def _next(self, op: str, df: DataFrame, sql: str, columns: Sequence[str] | None = None, row_changing: bool = False, found=None, carried=None, parents=None, trees=None, **more) -> TrackedFrame:
        s = self.step
        return self.pipe.add(op, parents or (s,), df, sql, s.columns if columns is None else columns, s.tids if found is None else found, s.carried if carried is None else carried, row_changing, trees, **more)

    def _filter(self, op: str, cond: str) -> TrackedFrame:
        """Rows that meet a condition."""
        return self._next(op, self.step.df.filter(F.expr(cond)), f"SELECT {self._all()} FROM {self.step.rel} WHERE {cond}", row_changing=True, cond=cond)

    def _all(self, prefix: str = "") -> str:
        return _list(self.step.columns, self.step.tids, self.step.carried, prefix)

    # ---- projection, selection, assignment

    def __getitem__(self, what):
        if isinstance(what, str):
            if what not in self.step.columns:
                raise KeyError(what)
            return TrackedColumn(self, col(what), what)
        if isinstance(what, TrackedColumn):
            return self.select_rows(what)
        return self.project(list(what))

    def project(self, names: Sequence[str]) -> TrackedFrame:
        s = self.step
        for n in names:
            if n not in s.columns:
                raise KeyError(n)
        return self._next("project", s.df.select(*visible_and_hidden(names, s.tids, s.carried)), f"SELECT {_list(names, s.tids, s.carried)} FROM {s.rel}", names)

    def select_rows(self, mask: TrackedColumn) -> TrackedFrame:
        """Rows where the mask holds; a null mask drops the row."""
        if mask.frame is not self and mask.frame.step is not self.step:
            if self.pipe.twins.get(mask.frame.step.id) is self.step or (self.step in self.pipe.steps.reachable(mask.frame.step) and set(self.step.columns) <= set(mask.frame.columns)):
                return mask.frame.select_rows(mask).project(self.columns)
            older = self._with_older(mask)
            if older is not None:
                return older.frame.select_rows(older).project(self.columns)
            from .rowwise import align

            both, names = align(self, mask.frame)
            renamed = _rename_expr(mask.expr, names)
            return both.select_rows(TrackedColumn(both, renamed)).project(self.columns)
        return self._filter("select", mask.sql())

    def query(self, text: str) -> TrackedFrame:
        return self._filter("select", text)

    def assign(self, **named: Any) -> TrackedFrame:
        out = self
        for name, v in named.items():
            out = out._assign(name, v)
        return out

    def _assign(self, name: str, v: Any) -> TrackedFrame:
        if isinstance(v, TrackedColumn) and v.frame is not self and v.frame.step is not self.step:
            columns = [*self.columns] if name in self.columns else [*self.columns, name]
            if self.pipe.twins.get(v.frame.step.id) is self.step:
                return v.frame._assign(name, v).project(columns)
            older = self._with_older(v)
            if older is None:
                from .rowwise import assign_by_position

                return assign_by_position(self, name, v)
            if older.frame is not self:
                return older.frame._assign(name, older).project(columns)
            v = older
        s = self.step
        expr = v.expr if isinstance(v, TrackedColumn) else as_expr(v)
        rowwise = not any(n == "sql" and " OVER (" in x for n, x in expr.texts())
        sql = expr.sql(self.pipe.null_logic)
        columns = [*s.columns] if name in s.columns else [*s.columns, name]
        text = ", ".join(f"{sql} AS {quote(c)}" if c == name else quote(c) for c in columns)
        hidden = _list([], s.tids, s.carried)
        return self._next("assign" if rowwise else "window", s.df.withColumn(name, F.expr(sql)).select(*visible_and_hidden(columns, s.tids, s.carried)), f"SELECT {text}{', ' + hidden if hidden else ''} FROM {s.rel}", columns, trees={name: expr} if rowwise else {})

    def _with_older(self, v: TrackedColumn) -> TrackedColumn | None:
        """A column of an earlier version of this frame, with the values it had there; None if this frame has other rows.

        If its inputs are as they were, it is a column of this frame.  Otherwise the steps since then are made once more beside it, in a
        twin of this frame that has it as one column more.
        """
        path = _path(self.step, v.frame.step)
        if v.frame.step not in self.pipe.steps.reachable(self.step) or any(x.op not in ("assign", "project") for x in path):
            return None
        inputs, changed = set(v.expr.columns()), {c for x in path for c in x.trees}
        if inputs <= set(self.columns) - changed and not any(n == "sql" for n in v.expr.operators()):
            return TrackedColumn(self, v.expr, v.name)
        name = f"__older{len(self.pipe.steps)}"
        out = TrackedFrame(self.pipe, v.frame.step)._assign(name, TrackedColumn(v.frame, v.expr))
        for x in reversed(path):
            if x.op == "project":
                out = out.project([*x.columns, name])
            else:
                for c, tree in x.trees.items():
                    out = out._assign(c, TrackedColumn(out, tree))
        self.pipe.twins[out.step.id] = self.step
        return TrackedColumn(out, col(name))

    def drop(self, *names: str) -> TrackedFrame:
        return self.project([c for c in self.columns if c not in names])

    def rename(self, names: dict[str, str]) -> TrackedFrame:
        s = self.step
        columns = [names.get(c, c) for c in s.columns]
        text = ", ".join(f"{quote(c)} AS {quote(names.get(c, c))}" for c in s.columns)
        hidden = _list([], s.tids, s.carried)
        return self._next("rename", s.df.withColumnsRenamed(names), f"SELECT {text}{', ' + hidden if hidden else ''} FROM {s.rel}", columns, renamed=dict(names))

    # ---- joins

    def merge(self, other: TrackedFrame, how: str = "inner", on: str | Sequence[str] | None = None, left_on=None, right_on=None, suffixes=("_x", "_y"), null_match: bool = True, hint: str | None = None, max_cross: int = 10**8) -> TrackedFrame:
        """Library-style merge.  Null keys match null keys unless ``null_match`` is off.  Identifiers of both sides survive."""
        as_list = lambda x: [x] if isinstance(x, str) else list(x or [])
        lk, rk = as_list(left_on or on), as_list(right_on or on)
        if how != "cross" and not lk:
            lk = rk = [c for c in self.columns if c in other.columns]
        a, b = self.step, other.step
        shared = [c for c in rk if c in lk and lk.index(c) == rk.index(c)]
        pieces: list[tuple[str, str, str]] = []  # (side expression, output name, side)
        clash = {c for c in a.columns if c in b.columns and c not in shared}
        left_out, right_out = {}, {}
        for c in a.columns:
            left_out[c] = c + suffixes[0] if c in clash else c
        for c in b.columns:
            if c not in shared:
                right_out[c] = c + suffixes[1] if c in clash else c
        for c in a.columns:
            if c in shared and how in ("right", "outer", "full"):
                pieces.append((f"coalesce(l.{quote(c)}, r.{quote(c)})", c, "l"))
            else:
                pieces.append((f"l.{quote(c)}", left_out[c], "l"))
        pieces += [(f"r.{quote(c)}", n, "r") for c, n in right_out.items()]
        found = dict(a.tids)
        hidden = [(f"l.{t.column}", t.column) for t in a.tids.values()]
        for src, t in b.tids.items():
            name = src
            if src in found:
                if a.tids[src].kind == "scalar" and t.kind != "scalar":
                    continue  # the detail side's identifier stands for the source
                if a.tids[src].kind != "scalar" and t.kind == "scalar":
                    hidden = [h for h in hidden if h[1] != a.tids[src].column]
                    del found[src]
                else:
                    name = f"{src}#2"
            column = tids.hidden(name)
            found[name] = Tid(column, t.kind)
            hidden.append((f"r.{quote(t.column)}", column))
        carried = dict(a.carried)
        hidden += [(f"l.{quote(h)}", h) for h in a.carried.values()]
        for c, h in b.carried.items():
            if c not in carried:
                carried[c] = h
                hidden.append((f"r.{quote(h)}", h))
        # count vectors of an aggregate are made only where they go on
        bare = b.plain is not None and not any(h in carried.values() and c not in a.carried for c, h in b.carried.items())
        equal = "IS NOT DISTINCT FROM" if null_match else "="
        cond = " AND ".join(f"l.{quote(x)} {equal} r.{quote(y)}" for x, y in zip(lk, rk))
        word = {"inner": "INNER", "left": "LEFT", "right": "RIGHT", "outer": "FULL OUTER", "full": "FULL OUTER", "cross": "CROSS"}[how]
        select = ", ".join(f"{e} AS {quote(n)}" for e, n in [*((e, n) for e, n, _ in pieces), *hidden])
        sql = f"SELECT {select} FROM {a.rel} l {word} JOIN {b.plain_rel if bare else b.rel} r" + (f" ON {cond}" if how != "cross" else "")
        left, right = a.df.alias("l"), (b.plain if bare else b.df).alias("r")
        if how == "cross":
            if a.df.count() * b.df.count() > max_cross:
                raise ValueError("a cross merge of this size must be asked for by max_cross")
            joined = left.crossJoin(right)
        else:
            if hint == "broadcast":
                right = F.broadcast(right)
            elif hint:
                right = right.hint(hint)
            joined = left.join(right, F.expr(cond), {"outer": "full"}.get(how, how))
        df = joined.select(*(F.expr(e).alias(n) for e, n in [*((e, n) for e, n, _ in pieces), *hidden]))
        return self._next("merge", df, sql, [n for _, n, _ in pieces], True, found, carried, (a, b))

    def merge_on(self, other: TrackedFrame, condition: str, max_pairs: int = 10**8) -> TrackedFrame:
        """Join on any condition over aliases l and r; refused if the product of the sides is too large."""
        if self.step.df.count() * other.step.df.count() > max_pairs:
            raise ValueError("too many pairs for a join without keys")
        a, b = self.step, other.step
        names = [*a.columns, *(c for c in b.columns if c not in a.columns)]
        pick = [f"l.{quote(c)}" for c in a.columns] + [f"r.{quote(c)}" for c in b.columns if c not in a.columns] + [f"l.{t.column}" for t in a.tids.values()] + [f"r.{t.column}" for s, t in b.tids.items() if s not in a.tids] + [f"l.{h}" for h in a.carried.values()] + [f"r.{h}" for c, h in b.carried.items() if c not in a.carried]
        df = a.df.alias("l").join(b.df.alias("r"), F.expr(condition)).select(*(F.expr(p) for p in pick))
        return self._next("merge", df, f"SELECT {', '.join(pick)} FROM {a.rel} l INNER JOIN {b.rel} r ON {condition}", names, True, {**b.tids, **a.tids}, {**b.carried, **a.carried}, (a, b))

    def _half(self, other: TrackedFrame, on: Sequence[str], how: str) -> TrackedFrame:
        a, b = self.step, other.step
        cond = " AND ".join(f"l.{quote(c)} = r.{quote(c)}" for c in on)
        word = "LEFT SEMI" if how == "left_semi" else "LEFT ANTI"
        return self._next(how, a.df.alias("l").join(b.df.alias("r"), F.expr(cond), how), f"SELECT {self._all('l.')} FROM {a.rel} l {word} JOIN {b.rel} r ON {cond}", row_changing=True, parents=(a, b))

    def keep_in(self, other: TrackedFrame, on: Sequence[str]) -> TrackedFrame:
        return self._half(other, on, "left_semi")

    def drop_in(self, other: TrackedFrame, on: Sequence[str]) -> TrackedFrame:
        return self._half(other, on, "left_anti")

    # ---- groups

    def groupby(self, keys: str | Sequence[str], dropna: bool | None = None) -> TrackedGroups:
        keys = [keys] if isinstance(keys, str) else list(keys)
        return TrackedGroups(self, keys, self.pipe.semantics == "library" if dropna is None else dropna)

    def _aggregate(self, keys: list[str], dropna: bool, named: dict[str, tuple[str, str]]) -> TrackedFrame:
        s, spec = self.step, []
        default = "pop" if self.pipe.semantics == "paper" else "samp"
        tid = next((t.column for t in s.tids.values() if t.kind == "scalar"), None)
        for out, (c, fn, *more) in named.items():
            fn = f"{fn}_{default}" if fn in ("std", "var") else fn
            if fn == "quantile":  # (column, 'quantile', q) or (column, 'quantile', q, 'approx')
                text = f"percentile_approx({quote(c)}, {more[0]}, 10000)" if more[1:] else f"percentile({quote(c)}, {more[0]})"
            elif fn == "corr":  # (column, 'corr', other column)
                text = f"corr({quote(c)}, {quote(more[0])})"
            else:
                text = AGGREGATES[fn].format(c=quote(c), t=tid)
            spec.append((text, out))
        src = s.df
        where = " AND ".join(f"{quote(k)} IS NOT NULL" for k in keys) if dropna else ""
        if where:
            src = src.filter(F.expr(where))
        found: dict[str, Tid] = {}
        tid_aggs = []
        if self.pipe.array_tids:
            for name, t in s.tids.items():
                text = f"collect_list({t.column})" if t.kind == "scalar" else f"flatten(collect_list({t.column}))"
                tid_aggs.append((text, t.column))
                found[name] = Tid(t.column, "array")
        carried = {}
        grouped = src.groupBy(*(F.col(quote(k)) for k in keys)).agg(*(F.expr(e).alias(o) for e, o in [*spec, *tid_aggs]))
        joins, vectors = "", dict(s.carried)

        def full() -> DataFrame:
            out = grouped
            for h in vectors.values():
                vec = _vector(src, keys, h)
                out = out.alias("g").join(vec.alias("v"), reduce(lambda x, y: x & y, [F.col(f"g.{quote(k)}").eqNullSafe(F.col(f"v.{quote(k)}")) for k in keys])).select("g.*", F.col(f"v.{h}"))
            return out

        for c, h in s.carried.items():  # vectors of counts by value, not arrays of rows
            carried[c] = h
            ks = ", ".join(map(quote, keys))
            two = f"SELECT {ks}, {_value_of(src, h)[1]} AS value, {_value_of(src, h)[2]} AS cnt FROM {_value_of(src, h)[3].format(name=s.rel)}{' WHERE ' + where if where else ''} GROUP BY ALL"
            joins += f" JOIN (SELECT {ks}, collect_list(struct(value, cnt)) AS {h} FROM ({two}) GROUP BY {ks}) v_{c} ON " + " AND ".join(f"g.{quote(k)} IS NOT DISTINCT FROM v_{c}.{quote(k)}" for k in keys)
        body = f"SELECT {', '.join([*map(quote, keys), *(f'{e} AS {quote(o)}' for e, o in [*spec, *tid_aggs])])} FROM {s.rel}{' WHERE ' + where if where else ''} GROUP BY {', '.join(map(quote, keys))}"
        if not joins:
            return self._next("groupby", grouped, body, [*keys, *named], True, found, carried, keys=tuple(keys), dropna=dropna)
        out = self._next("groupby", None, "", [*keys, *named], True, found, carried, keys=tuple(keys), dropna=dropna, plain=grouped, plain_sql=body, make=full)
        out.step.sql = f"SELECT g.*, {', '.join(f'v_{c}.{h}' for c, h in carried.items())} FROM {out.step.plain_rel} g{joins}"
        return out

    # ---- null handling and rows

    def dropna(self, how: str = "any", thresh: int | None = None, subset: Sequence[str] | None = None) -> TrackedFrame:
        """NaN counts as null, here as in the scan."""
        names = list(subset or self.columns)
        kinds = {f.name: f.dataType for f in self.schema.fields}
        ok = [f"({quote(c)} IS NOT NULL" + (f" AND NOT isnan({quote(c)}))" if isinstance(kinds[c], (T.DoubleType, T.FloatType)) else ")") for c in names]
        if thresh is not None:
            cond = " + ".join(f"CAST({o} AS INT)" for o in ok) + f" >= {thresh}"
        else:
            cond = (" AND " if how == "any" else " OR ").join(ok)
        return self._filter("dropna", cond)

    def fillna(self, value: Any) -> TrackedFrame:
        out = self
        values = value if isinstance(value, dict) else {f.name: value for f in self.schema.fields if isinstance(f.dataType, T.StringType) == isinstance(value, str)}
        for c, v in values.items():
            out = out._assign(c, out[c].fillna(v))
        return out

    def replace(self, old: Any, new: Any = None, regex: bool = False) -> TrackedFrame:
        """In every column of the old value's type."""
        out, text = self, regex or isinstance(next(iter(old)) if isinstance(old, dict) else old, str)
        for f in self.schema.fields:
            if isinstance(f.dataType, T.StringType) == text:
                out = out._assign(f.name, out[f.name].replace(old, new, regex))
        return out

    def drop_duplicates(self, subset: Sequence[str] | None = None) -> TrackedFrame:
        """Of equal rows the one with the smallest identifier stays."""
        s, names = self.step, list(subset or self.columns)
        order = next(t.column for t in s.tids.values() if t.kind == "scalar")
        rn = f"row_number() OVER (PARTITION BY {', '.join(map(quote, names))} ORDER BY {order})"
        df = s.df.withColumn("__rn", F.expr(rn)).where("__rn = 1").drop("__rn")
        return self._next("drop_duplicates", df, f"SELECT {self._all()} FROM (SELECT *, {rn} AS __rn FROM {s.rel}) WHERE __rn = 1", row_changing=True)

    def head(self, n: int = 5) -> TrackedFrame:
        order = next(t.column for t in self.step.tids.values())
        return self._next("head", self.step.df.orderBy(order).limit(n), f"SELECT {self._all()} FROM {self.step.rel} ORDER BY {order} LIMIT {n}", row_changing=True)

    def nlargest(self, n: int, by: str) -> TrackedFrame:
        order = next(t.column for t in self.step.tids.values())
        return self._next("nlargest", self.step.df.orderBy(F.col(quote(by)).desc_nulls_last(), order).limit(n), f"SELECT {self._all()} FROM {self.step.rel} ORDER BY {quote(by)} DESC NULLS LAST, {order} LIMIT {n}", row_changing=True)

    def sample(self, frac: float, seed: int = 7) -> TrackedFrame:
        """Repeatable: by a hash of the identifier."""
        tid = next(t.column for t in self.step.tids.values() if t.kind == "scalar")
        cond = f"pmod(xxhash64({tid}, {seed}L), 1000000L) < {int(frac * 1_000_000)}"
        return self._filter("sample", cond)

    def sort_values(self, by: str | Sequence[str], ascending: bool = True, na_last: bool = True) -> TrackedFrame:
        names = [by] if isinstance(by, str) else list(by)
        text = ", ".join(f"{quote(c)} {'ASC' if ascending else 'DESC'} NULLS {'LAST' if na_last else 'FIRST'}" for c in names)
        order = [(F.col(quote(c)).asc_nulls_last() if na_last else F.col(quote(c)).asc_nulls_first()) if ascending else (F.col(quote(c)).desc_nulls_last() if na_last else F.col(quote(c)).desc_nulls_first()) for c in names]
        return self._next("sort", self.step.df.orderBy(*order), f"SELECT {self._all()} FROM {self.step.rel} ORDER BY {text}")

    def top_k(self, k: int, by: str, over: str) -> TrackedFrame:
        tid = next(t.column for t in self.step.tids.values() if t.kind == "scalar")
        rn = f"row_number() OVER (PARTITION BY {quote(over)} ORDER BY {quote(by)} DESC NULLS LAST, {tid})"
        return self._next("top_k", self.step.df.withColumn("__rn", F.expr(rn)).where(F.col("__rn") <= k).drop("__rn"), f"SELECT {self._all()} FROM (SELECT *, {rn} AS __rn FROM {self.step.rel}) WHERE __rn <= {k}", row_changing=True)

    def rank(self, name: str, by: str | Sequence[str], over: str | Sequence[str], method: str = "row_number", ascending: bool = True, n: int = 4) -> TrackedFrame:
        """A column with the row's place within its group: row_number (ties by identifier), rank, dense_rank, percent_rank, cume_dist, or ntile of ``n``."""
        if method not in ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile"):
            raise ValueError(method)
        by, over = ([x] if isinstance(x, str) else list(x) for x in (by, over))
        order = ", ".join(f"{quote(c)} {'ASC NULLS LAST' if ascending else 'DESC NULLS LAST'}" for c in by)
        if method in ("row_number", "ntile"):
            order += f", {next(t.column for t in self.step.tids.values() if t.kind == 'scalar')}"
        return self._assign(name, Expr("sql", (f"{method}({n if method == 'ntile' else ''}) OVER (PARTITION BY {', '.join(map(quote, over))} ORDER BY {order})",)))

    def ffill(self, name: str, order: str | Sequence[str], over: str | Sequence[str]) -> TrackedFrame:
        """Nulls of a column become the last value before them, within groups."""
        order, over = ([x] if isinstance(x, str) else list(x) for x in (order, over))
        text = f"last_value({quote(name)}) IGNORE NULLS OVER (PARTITION BY {', '.join(map(quote, over))} ORDER BY {', '.join(map(quote, order))} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"
        return self._assign(name, Expr("sql", (text,)))

    def shift(self, name: str, column: str, by: str, over: str, n: int = 1) -> TrackedFrame:
        """A column with the value ``n`` rows before (after, if negative), within groups."""
        return self._assign(name, Expr("sql", (f"lag({quote(column)}, {n}) OVER (PARTITION BY {quote(over)} ORDER BY {quote(by)})",)))

    def kept_rows(self, after: TrackedFrame, source: str) -> DataFrame:
        """The rows of this frame whose source row is still in ``after``, each once per row here."""
        return self._by_identifier(after, source, "left_semi")

    def lost_rows(self, after: TrackedFrame, source: str) -> DataFrame:
        """The rows of this frame whose source row is no more in ``after``."""
        return self._by_identifier(after, source, "left_anti")

    def _by_identifier(self, after: TrackedFrame, source: str, how: str) -> DataFrame:
        mine, theirs = self.step.tids[source].column, after.step.tids[source]
        ids = after.step.df.select((F.explode(quote(theirs.column)) if theirs.kind == "array" else F.col(quote(theirs.column))).alias("__t"))
        return self.step.df.join(ids, F.col(quote(mine)) == F.col("__t"), how).select(*(F.col(quote(c)) for c in self.columns))

    def intersect(self, other: TrackedFrame, every: bool = False) -> DataFrame:
        return self.df.intersectAll(other.df) if every else self.df.intersect(other.df)

    def subtract(self, other: TrackedFrame, every: bool = False) -> DataFrame:
        return self.df.exceptAll(other.df) if every else self.df.subtract(other.df)

    def rollup(self, keys: Sequence[str], *aggs: Column) -> DataFrame:
        """Aggregates of every prefix of the keys; ``gid`` tells a total from a null key."""
        return self.df.rollup(*(F.col(quote(k)) for k in keys)).agg(F.grouping_id().alias("gid"), *aggs)

    def cube(self, keys: Sequence[str], *aggs: Column) -> DataFrame:
        return self.df.cube(*(F.col(quote(k)) for k in keys)).agg(F.grouping_id().alias("gid"), *aggs)

    def publish(self, name: str) -> None:
        """The visible columns as a view of the session, for SQL users."""
        self.df.createOrReplaceTempView(name)

    def concat(self, other: TrackedFrame) -> TrackedFrame:
        """Union by name; a hidden column that one side lacks is null there."""
        a, b = self.step, other.step
        columns = list(a.columns)
        found, carried = {**b.tids, **a.tids}, {**b.carried, **a.carried}
        every = [*columns, *(t.column for t in found.values()), *carried.values()]
        side = lambda s: ", ".join(quote(c) if c in s.df.columns else f"NULL AS {quote(c)}" for c in every)
        df = a.df.unionByName(b.df, allowMissingColumns=True).select(*(F.col(quote(c)) for c in every))
        return self._next("concat", df, f"SELECT {side(a)} FROM {a.rel} UNION ALL SELECT {side(b)} FROM {b.rel}", columns, True, found, carried, (a, b))

    def explode(self, name: str, outer: bool = False) -> TrackedFrame:
        s, fn = self.step, "explode_outer" if outer else "explode"
        text = ", ".join(f"{fn}({quote(c)}) AS {quote(c)}" if c == name else quote(c) for c in s.columns)
        hidden = _list([], s.tids, s.carried)
        df = s.df.withColumn(name, F.explode_outer(quote(name)) if outer else F.explode(quote(name)))
        return self._next("explode", df, f"SELECT {text}{', ' + hidden if hidden else ''} FROM {s.rel}", row_changing=True)

    def train_test(self, fraction: float, seed: int = 0) -> tuple[TrackedFrame, TrackedFrame]:
        """Split by a hash of the identifier: repeatable, whatever the partitions."""
        tid = next(t.column for t in self.step.tids.values() if t.kind == "scalar")
        cond = f"pmod(xxhash64({tid}, {seed}L), 1000L) < {int(1000 * fraction)}"
        return self._filter("split", cond), self._filter("split", f"NOT ({cond})")

    def value_counts(self, name: str, normalize: bool = False) -> DataFrame:
        got = self.step.df.where(F.col(quote(name)).isNotNull()).groupBy(F.col(quote(name)).alias(name)).agg(F.count("*").alias("count"))
        return got.withColumn("proportion", F.col("count").cast("double") / F.sum("count").over(Window.partitionBy(F.lit(1)))) if normalize else got

    def fallback(self, fn: Callable, schema: str, row_changing: bool = True) -> TrackedFrame:
        """Run ``fn`` on pandas batches of the visible columns (and hidden ones, which it should pass on)."""
        df = self.step.df.mapInPandas(lambda it: (fn(p) for p in it), schema)
        kept = {s: t for s, t in self.step.tids.items() if t.column in df.columns}
        carried = {c: h for c, h in self.step.carried.items() if h in df.columns}
        return self._next("fallback", df, "{opaque}", [c for c in df.columns if not c.startswith("__")], row_changing, kept, carried)

    def map_py(self, name: str, fn: Callable, kind: str) -> TrackedFrame:
        """A derived column by a vectorised Python function of the columns it names as arguments."""
        import inspect as _inspect

        args = list(_inspect.signature(fn).parameters)
        udf = F.pandas_udf(fn, kind)
        df = self.step.df.withColumn(name, udf(*(F.col(quote(a)) for a in args)))
        columns = [*self.columns, name] if name not in self.columns else self.columns
        return self._next("map_py", df.select(*visible_and_hidden(columns, self.step.tids, self.step.carried)), "{opaque}", columns)

    def toPandas(self, max_rows: int = 1_000_000):
        return sources.to_pandas(self.df, max_rows)


def _path(step: Step, to: Step) -> list[Step]:
    """Steps from ``step`` back to ``to``, by first parents."""
    out = []
    while step is not to and step.parents:
        out.append(step)
        step = step.parents[0]
    return out


def _rename_expr(e: Expr, names: dict[str, str]) -> Expr:
    if e.op == "col":
        return col(names.get(e.args[0], e.args[0]))
    return Expr(e.op, tuple(_rename_expr(x, names) if isinstance(x, Expr) else x for x in e.args))


def _aligned(a: TrackedColumn, b: TrackedColumn) -> tuple[TrackedFrame, Expr, Expr]:
    """Columns of two versions of one frame, or of two tables by row number, brought into one frame."""
    pipe = a.frame.pipe
    for x, y in ((a, b), (b, a)):
        if pipe.twins.get(y.frame.step.id) is x.frame.step:  # y's frame has all columns of x's
            return y.frame, a.expr, b.expr
        older = x.frame._with_older(y)
        if older is not None:
            return older.frame, *((x.expr, older.expr) if x is a else (older.expr, x.expr))
    from .rowwise import align

    both, names = align(a.frame, b.frame)
    return both, a.expr, _rename_expr(b.expr, names)


def _value_of(src: DataFrame, h: str):
    """How to count by value: of a scalar, rows; of a vector, its counts."""
    kind = src.schema[h].dataType
    if isinstance(kind, T.ArrayType):
        return "vector", "x.value", "sum(x.cnt)", f"{{name}} LATERAL VIEW explode({h}) AS x"
    return "scalar", f"CAST({h} AS STRING)", "count(1)", "{name}"


def _vector(src: DataFrame, keys: list[str], h: str) -> DataFrame:
    ks = [F.col(quote(k)) for k in keys]
    if _value_of(src, h)[0] == "vector":
        two = src.select(*ks, F.explode(h).alias("x")).groupBy(*ks, F.col("x.value").alias("value")).agg(F.sum("x.cnt").alias("cnt"))
    else:
        two = src.groupBy(*ks, F.col(h).cast("string").alias("value")).agg(F.count("*").alias("cnt"))
    return two.groupBy(*ks).agg(F.collect_list(F.struct("value", "cnt")).alias(h))
