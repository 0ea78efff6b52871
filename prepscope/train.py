"""Training and scoring on prepared features."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.ml.classification import DecisionTreeClassifier, LogisticRegression, MultilayerPerceptronClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def assemble(df: DataFrame, features: Sequence[str], label: str, widths: Mapping[str, int | None] | None = None) -> DataFrame:
    """(features vector, label double); arrays of a one-hot encoder are spread, rows without a label or with null features go.

    ``widths``: lengths of the arrays, as fitted (``ColumnMap.widths``); without them one more scan finds them.
    """
    arrays = [f for f in features if isinstance(df.schema[f].dataType, T.ArrayType)]
    known = {f: n for f, n in (widths or {}).items() if n is not None}
    widths = {f: known[f] for f in arrays} if set(arrays) <= set(known) else df.agg(*(F.max(F.size(F.col(f"`{f}`"))).alias(f) for f in arrays)).first().asDict() if arrays else {}  # one row
    parts, names = [], []
    for f in features:
        c = F.col(f"`{f}`")
        for e in [F.get(c, i) for i in range(widths[f] or 0)] if f in widths else [c]:
            names.append(f"__f{len(names)}")
            parts.append(e.cast("double").alias(names[-1]))
    rows = df.select(*parts, F.col(f"`{label}`").cast("double").alias("label")).where(F.col("label").isNotNull())
    for n in names:
        rows = rows.where(F.col(n).isNotNull())
    return VectorAssembler(inputCols=names, outputCol="features").transform(rows).select("features", "label")


class Fitted:
    def __init__(self, model, features: Sequence[str], label: str, widths: Mapping[str, int | None] | None = None):
        self.model, self.features, self.label, self.widths = model, list(features), label, widths

    def predict(self, df: DataFrame) -> DataFrame:
        return self.model.transform(assemble(df, self.features, self.label, self.widths))

    def score(self, df: DataFrame) -> float:
        """Share of right predictions."""
        got = self.predict(df).agg(F.avg((F.col("prediction") == F.col("label")).cast("double"))).first()[0]
        return float(got) if got is not None else float("nan")


def fit(kind: str, df: DataFrame, features: Sequence[str], label: str, seed: int = 0, widths: Mapping[str, int | None] | None = None, **options) -> Fitted:
    """``kind``: 'logistic', 'network' (layers 10, 10 unless given) or 'tree'."""
    rows = assemble(df, features, label, widths)
    if kind == "network":
        width = rows.select("features").first()[0].size
        layers = [width, *options.get("hidden_layer_sizes", (10,)), 2]
        est = MultilayerPerceptronClassifier(layers=layers, seed=seed, maxIter=options.get("max_iter", 40))
    elif kind == "tree":
        est = DecisionTreeClassifier(seed=seed, maxDepth=options.get("max_depth", 5) or 5)
    else:
        est = LogisticRegression(maxIter=options.get("max_iter", 30))
    model = est.fit(rows)
    if getattr(model, "hasSummary", False):
        # the summary holds the session, which cannot be sent to executors once an Observation has been used
        model._java_obj.setSummary(df.sparkSession.sparkContext._jvm.scala.Option.apply(None))
    return Fitted(model, features, label, widths)


def fit_score(kind: str, train: DataFrame, test: DataFrame, features: Sequence[str], label: str, seed: int = 0, **options) -> float:
    return fit(kind, train, features, label, seed, **options).score(test)
