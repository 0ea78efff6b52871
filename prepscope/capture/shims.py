"""Stand-ins for the dataframe and feature libraries that a captured script imports.

A script's frame is mutable; the stand-in holds the current version of a tracked frame, and columns remember the version they were taken from.
What is not covered is run by the library itself on a bounded local copy, with a warning that names the call and the line.
"""

from __future__ import annotations

import types
import warnings
from typing import Any

import pandas as real
from pyspark.sql import functions as F

from .. import sources, train
from ..features import transformers as fx
from ..operators.frame import Pipeline, TrackedColumn, TrackedFrame
from ..plans.expr import Expr, quote

MAX_LOCAL_ROWS = 1_000_000


class Context:
    """What the stand-ins of one run share."""

    def __init__(self, pipe: Pipeline):
        self.pipe, self.latest, self.files, self.features = pipe, None, 0, {}

    def warn(self, what: str) -> None:
        where = self.pipe.locate()
        warnings.warn(f"{what} is not translated; the library runs it on a local copy ({where or 'unknown line'})", stacklevel=3)


class ShimSeries:
    def __init__(self, ctx: Context, column: TrackedColumn):
        self._ctx, self._column = ctx, column

    def _wrap(self, c: TrackedColumn) -> ShimSeries:
        return ShimSeries(self._ctx, c)

    def isin(self, values) -> ShimSeries:
        return self._wrap(self._column.isin(list(values)))

    def replace(self, old=None, new=None, regex=False) -> ShimSeries:
        return self._wrap(self._column.replace(old, new, regex))

    def astype(self, kind) -> ShimSeries:
        return self._wrap(self._column.astype(kind))

    def fillna(self, v) -> ShimSeries:
        return self._wrap(self._column.fillna(v))

    def between(self, a, b) -> ShimSeries:
        return self._wrap(self._column.between(a, b))

    def isna(self) -> ShimSeries:
        return self._wrap(self._column.isna())

    isnull = isna

    def notna(self) -> ShimSeries:
        return self._wrap(self._column.notna())

    notnull = notna

    def clip(self, lower, upper) -> ShimSeries:
        return self._wrap(self._column.clip(lower, upper))

    def _one(self, text: str) -> Any:
        return self._column.frame.step.df.agg(F.expr(text.format(self._column.sql()))).first()[0]

    def mean(self):
        return self._one("avg({})")

    def sum(self):
        return self._one("coalesce(sum({}), 0)")

    def min(self):
        return self._one("min({})")

    def max(self):
        return self._one("max({})")

    def median(self):
        return self._one("median({})")

    def std(self, ddof=1):
        return self._one("stddev_samp({})" if ddof else "stddev_pop({})")

    def nunique(self):
        return self._one("count(DISTINCT {})")

    @property
    def str(self):
        return _Strings(self)

    @property
    def values(self):
        return self.to_pandas().to_numpy()

    def to_pandas(self):
        name = self._column.name or "value"
        df = self._column.frame.step.df.select(F.expr(self._column.sql()).alias(name))
        return sources.to_pandas(df, MAX_LOCAL_ROWS)[name]

    def __repr__(self) -> str:
        return repr(self.to_pandas())

    def __len__(self) -> int:
        return self._column.frame.step.df.count()

    __hash__ = object.__hash__


def _other(v):
    return v._column if isinstance(v, ShimSeries) else v


for _name in ("add", "radd", "sub", "rsub", "mul", "rmul", "truediv", "rtruediv", "floordiv", "mod", "pow", "gt", "ge", "lt", "le", "eq", "ne", "and", "or"):

    def _make(name: str):
        method = f"__{name}__"

        def op(self, other):
            return self._wrap(getattr(self._column, method)(_other(other)))

        op.__name__ = method
        return op

    setattr(ShimSeries, f"__{_name}__", _make(_name))
ShimSeries.__invert__ = lambda self: self._wrap(~self._column)
ShimSeries.__neg__ = lambda self: self._wrap(-self._column)


class _Strings:
    def __init__(self, series: ShimSeries):
        self._s = series

    def _fn(self, fn: str, *args) -> ShimSeries:
        return self._s._wrap(self._s._column.apply_sql(fn, *args))

    def lower(self):
        return self._fn("lower")

    def upper(self):
        return self._fn("upper")

    def strip(self):
        return self._fn("trim")

    def len(self):
        return self._fn("length")

    def contains(self, text):
        return self._fn("contains", text)

    def startswith(self, text):
        return self._fn("startswith", text)


class ShimGroups:
    def __init__(self, ctx, groups):
        self._ctx, self._groups = ctx, groups

    def agg(self, **named) -> ShimFrame:
        return ShimFrame(self._ctx, self._groups.agg(**{k: tuple(v) for k, v in named.items()}))


class ShimFrame:
    def __init__(self, ctx: Context, frame: TrackedFrame):
        object.__setattr__(self, "_ctx", ctx)
        object.__setattr__(self, "_frame", frame)
        ctx.latest = self

    def _wrap(self, frame: TrackedFrame) -> ShimFrame:
        return ShimFrame(self._ctx, frame)

    def __getitem__(self, what):
        if isinstance(what, str):
            return ShimSeries(self._ctx, self._frame[what])
        if isinstance(what, ShimSeries):
            return self._wrap(self._frame[what._column])
        return self._wrap(self._frame[list(what)])

    def __setitem__(self, name: str, v) -> None:
        object.__setattr__(self, "_frame", self._frame._assign(name, _other(v)))
        self._ctx.latest = self

    def merge(self, right, how="inner", on=None, left_on=None, right_on=None, suffixes=("_x", "_y")) -> ShimFrame:
        return self._wrap(self._frame.merge(right._frame, how, on, left_on, right_on, suffixes))

    def groupby(self, by, dropna=None) -> ShimGroups:
        return ShimGroups(self._ctx, self._frame.groupby(by, dropna))

    def dropna(self, how="any", thresh=None, subset=None) -> ShimFrame:
        return self._wrap(self._frame.dropna(how, thresh, subset))

    def replace(self, old=None, new=None, regex=False) -> ShimFrame:
        return self._wrap(self._frame.replace(old, new, regex))

    def fillna(self, v) -> ShimFrame:
        return self._wrap(self._frame.fillna(v))

    def head(self, n=5) -> ShimFrame:
        return self._wrap(self._frame.head(n))

    def drop(self, columns=None, **_) -> ShimFrame:
        return self._wrap(self._frame.drop(*([columns] if isinstance(columns, str) else columns)))

    def rename(self, columns) -> ShimFrame:
        return self._wrap(self._frame.rename(columns))

    def copy(self) -> ShimFrame:
        return self._wrap(self._frame)

    def sort_values(self, by, ascending=True) -> ShimFrame:
        return self._wrap(self._frame.sort_values(by, ascending))

    def drop_duplicates(self, subset=None) -> ShimFrame:
        return self._wrap(self._frame.drop_duplicates(subset))

    def sample(self, frac, random_state=7) -> ShimFrame:
        return self._wrap(self._frame.sample(frac, random_state))

    def assign(self, **named) -> ShimFrame:
        return self._wrap(self._frame.assign(**{k: _other(v) for k, v in named.items()}))

    @property
    def columns(self):
        return real.Index(self._frame.columns)

    @property
    def shape(self):
        return self._frame.step.df.count(), len(self._frame.columns)

    @property
    def values(self):
        return self.to_pandas().to_numpy()

    def to_pandas(self):
        return sources.to_pandas(self._frame.df, MAX_LOCAL_ROWS)

    def __len__(self) -> int:
        return self._frame.step.df.count()

    def __repr__(self) -> str:
        return repr(sources.to_pandas(self._frame.df.limit(10)))

    def __getattr__(self, name: str):
        if name.startswith("__"):
            raise AttributeError(name)
        if name in self._frame.columns:
            return self[name]
        self._ctx.warn(f"DataFrame.{name}")
        return getattr(self.to_pandas(), name)


def pandas_module(ctx: Context) -> types.ModuleType:
    m = types.ModuleType("pandas")

    def read_csv(path, na_values=(), sep=",", **_):
        ctx.files += 1
        na = [na_values] if isinstance(na_values, str) else list(na_values)
        return ShimFrame(ctx, ctx.pipe.read_csv(str(path), f"csv{ctx.files}", na_values=na, sep=sep))

    def read_parquet(path, **_):
        ctx.files += 1
        return ShimFrame(ctx, ctx.pipe.read_parquet(str(path), f"parquet{ctx.files}"))

    def frame(data=None, **more):
        ctx.files += 1
        local = real.DataFrame(data, **more)
        return ShimFrame(ctx, ctx.pipe.source(sources.from_pandas(ctx.pipe.spark, local), f"inline{ctx.files}"))

    def merge(left, right, **more):
        return left.merge(right, **more)

    def concat(frames, **_):
        out = frames[0]._frame
        for f in frames[1:]:
            out = out.concat(f._frame)
        return ShimFrame(ctx, out)

    m.read_csv = m.read_table = read_csv
    m.read_parquet, m.DataFrame, m.Series, m.merge, m.concat = read_parquet, frame, ShimSeries, merge, concat

    def missing(name: str):
        ctx.warn(f"pandas.{name}")
        return getattr(real, name)

    m.__getattr__ = missing
    return m


# ---- feature library


class _Shim:
    """fit / transform / fit_transform over all columns of a frame."""

    def _make(self) -> fx.Transformer:
        raise NotImplementedError

    def _chain(self) -> list[fx.Transformer]:
        return [self._make()]

    def _map(self, frame: ShimFrame) -> fx.ColumnMap:
        return fx.ColumnMap({c: self._chain() for c in frame._frame.columns})

    def fit(self, x: ShimFrame, y=None):
        self._fitted = self._map(x).fit(x._frame)
        return self

    def transform(self, x: ShimFrame) -> ShimFrame:
        return ShimFrame(x._ctx, self._fitted.transform(x._frame.project([c for c in x._frame.columns if c in self._fitted.chains])))

    def fit_transform(self, x: ShimFrame, y=None) -> ShimFrame:
        return self.fit(x, y).transform(x)


class SimpleImputer(_Shim):
    def __init__(self, strategy="mean", fill_value=None, **_):
        self.strategy, self.fill_value = strategy, fill_value

    def _make(self):
        return fx.Imputer(self.strategy, self.fill_value)


class OneHotEncoder(_Shim):
    def __init__(self, handle_unknown="error", sparse_output=True, sparse=True, **_):
        self.handle_unknown = handle_unknown

    def _make(self):
        return fx.OneHot(self.handle_unknown, "category")


class StandardScaler(_Shim):
    def __init__(self, with_mean=True, with_std=True, **_):
        self.with_mean, self.with_std = with_mean, with_std

    def _make(self):
        return fx.Scaler(self.with_mean, self.with_std)


class KBinsDiscretizer(_Shim):
    def __init__(self, n_bins=5, encode="onehot", strategy="quantile", **_):
        self.n_bins, self.encode, self.strategy = n_bins, "ordinal" if encode == "ordinal" else "onehot", strategy

    def _make(self):
        return fx.KBins(self.n_bins, self.encode, self.strategy)


class Binarizer(_Shim):
    def __init__(self, threshold=0.0, **_):
        self.threshold = threshold

    def _make(self):
        return fx.Binarizer(self.threshold, inclusive=False)


def label_binarize(y: ShimSeries, classes) -> ShimSeries:
    return ShimSeries(y._ctx, TrackedColumn(y._column.frame, Expr("sql", (fx.label_binarize(y._column.sql(), list(classes)),)), y._column.name))


class Pipeline_(_Shim):
    """A chain of transformers, with or without an estimator at its end."""

    def __init__(self, steps, **_):
        self.steps = list(steps)

    def _chain(self):
        return [t for _, s in self.steps for t in s._chain()]

    def _estimator(self):
        last = self.steps[-1][1]
        return last if hasattr(last, "predict") else None

    def _front(self):
        front = [s for _, s in self.steps if not hasattr(s, "predict")]
        return front[0] if len(front) == 1 else _Chain(front)

    def fit(self, x, y=None):
        est = self._estimator()
        if est is None:
            return super().fit(x, y)
        self.front = self._front().fit(x)
        est.fit(self.front.transform(x), y)
        return self

    def predict(self, x):
        return self._estimator().predict(self.front.transform(x))

    def score(self, x, y):
        return self._estimator().score(self.front.transform(x), y)


class _Chain(_Shim):
    def __init__(self, parts):
        self.parts = parts

    def _chain(self):
        return [t for p in self.parts for t in p._chain()]


class ColumnTransformer(_Shim):
    def __init__(self, transformers, **_):
        self.transformers = list(transformers)

    def _map(self, frame):
        return fx.ColumnMap({c: t._chain() for _, t, cols in self.transformers for c in ([cols] if isinstance(cols, str) else cols)})


class Estimator:
    kind = "logistic"

    def __init__(self, random_state=0, **options):
        self.seed, self.options = random_state or 0, options

    def predict(self, x):
        raise NotImplementedError

    def _table(self, x: ShimFrame, y: ShimSeries | ShimFrame):
        """Features and label in one relation; the label column is of an earlier version of the same frame, or aligned by row number."""
        label = y if isinstance(y, ShimSeries) else y[y._frame.columns[0]]
        features = x._frame.columns
        x._ctx.features.update({f: [f] for f in features})
        frame = _with_label(x._frame, label._column)
        return frame.step.df, features

    def fit(self, x, y):
        df, features = self._table(x, y)
        self.model = train.fit(self.kind, df, features, "__label", self.seed, **self.options)
        return self

    def score(self, x, y):
        df, _ = self._table(x, y)
        return self.model.score(df)


def _with_label(frame: TrackedFrame, label: TrackedColumn) -> TrackedFrame:
    """``frame`` with ``__label``: by identifiers, as transformers keep rows."""
    keys = [t.column for s, t in frame.step.tids.items() if t.kind == "scalar" and s in label.frame.step.tids]
    right = label.frame.step.df.select(*(F.col(k).alias(f"__r{n}") for n, k in enumerate(keys)), F.expr(label.sql()).cast("double").alias("__label"))
    cond = F.lit(True)
    for n, k in enumerate(keys):
        cond = cond & F.col(quote(k)).eqNullSafe(F.col(f"__r{n}"))
    df = frame.step.df.join(right, cond).drop(*(f"__r{n}" for n in range(len(keys))))
    return frame._next("label", df, "{opaque}", [*frame.columns, "__label"])


class LogisticRegression(Estimator):
    kind = "logistic"


class MLPClassifier(Estimator):
    kind = "network"


class DecisionTreeClassifier(Estimator):
    kind = "tree"


def train_test_split(*arrays, test_size=0.25, random_state=0, **_):
    out = []
    for a in arrays:
        frame = a._frame if isinstance(a, ShimFrame) else a._column.frame
        first, second = frame.train_test(1 - test_size, random_state or 0)
        if isinstance(a, ShimFrame):
            out += [ShimFrame(a._ctx, first), ShimFrame(a._ctx, second)]
        else:
            out += [ShimSeries(a._ctx, TrackedColumn(f, a._column.expr, a._column.name)) for f in (first, second)]
    return out


def accuracy_score(y_true, y_pred) -> float:
    a, b = (x.values if hasattr(x, "values") else x for x in (y_true, y_pred))
    return float((a == b).mean())


def feature_modules(ctx: Context) -> dict[str, types.ModuleType]:
    def module(name: str, **members) -> types.ModuleType:
        m = types.ModuleType(name)
        m.__dict__.update(members)
        return m

    parts = {
        "impute": dict(SimpleImputer=SimpleImputer),
        "preprocessing": dict(OneHotEncoder=OneHotEncoder, StandardScaler=StandardScaler, KBinsDiscretizer=KBinsDiscretizer, Binarizer=Binarizer, label_binarize=label_binarize),
        "pipeline": dict(Pipeline=Pipeline_),
        "compose": dict(ColumnTransformer=ColumnTransformer),
        "linear_model": dict(LogisticRegression=LogisticRegression),
        "neural_network": dict(MLPClassifier=MLPClassifier),
        "tree": dict(DecisionTreeClassifier=DecisionTreeClassifier),
        "model_selection": dict(train_test_split=train_test_split),
        "metrics": dict(accuracy_score=accuracy_score),
    }
    out = {f"sklearn.{n}": module(f"sklearn.{n}", **m) for n, m in parts.items()}
    out["sklearn"] = module("sklearn", **{n: out[f"sklearn.{n}"] for n in parts})
    return out
