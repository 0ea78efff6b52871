"""Queries of the experiment workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import baselines
from ..capture import inspect_source
from ..execute import Runner
from ..inspect import ratios
from ..operators.frame import Pipeline
from ..workloads import pipelines, views
from .base import counts, query, ratio_rows, union
from .features import _text
from .inspection import w1_ratios_sql

_IN = f"n_name in ({', '.join(repr(c) for c in views.COUNTIES)})"
_W1_FINAL = f"""{views.with_views("patients", "histories")}, j as (select *, avg(o_totalprice) over (partition by r_name) m from patients join histories on c_custkey = o_custkey)
    select o_orderpriority, c_name, n_name, c_nationkey, c_mktsegment, c_acctbal, coalesce(o_totalprice > 1.2::double * m, false) as label from j where {_IN}"""


@query("w1_final", _W1_FINAL)
def w1_final(spark, d):
    return pipelines.w1(spark, d).frame.df


@query("w1_ratios", w1_ratios_sql())
def w1_ratios(spark, d):
    b = pipelines.w1(spark, d)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


@query("w1v_ratios", w1_ratios_sql(single=True))
def w1v_ratios(spark, d):
    b = pipelines.w1(spark, d, single=True)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


for _mode in ("cte", "view"):
    for _mat in (False, True):

        def _make(mode, mat):
            def run(spark, d):
                b = pipelines.w1(spark, d)
                return Runner(b.pipe, mode, mat).compared(b.frame, b.sensitive)

            return run

        query(f"w1_mode_{_mode}_{'mat' if _mat else 'plain'}", w1_ratios_sql())(_make(_mode, _mat))


@query("w1_barrier", _W1_FINAL)
def w1_barrier(spark, d):
    b = pipelines.w1(spark, d)
    return Runner(b.pipe, "cte", barrier=True).final(b.frame)


@query("w1_chained", _W1_FINAL)
def w1_chained(spark, d):
    b = pipelines.w1(spark, d)
    return Runner(b.pipe, "cte", False, fold="none").final(b.frame)


@query("w1_fused", w1_ratios_sql())
def w1_fused(spark, d):
    b = pipelines.w1(spark, d)
    return Runner(b.pipe, "fused").compared(b.frame, b.sensitive)


@query("w1_restored_by_join", w1_ratios_sql())
def w1_restored_by_join(spark, d):
    """Identifiers only: columns come back by joins, aggregates by unnesting arrays."""
    b = pipelines.w1(spark, d, restore="join", array_tids=True)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


@query("w1_captured", f"{views.with_views('patients', 'histories')} select 17::int as line, * from ({ratio_rows('c_mktsegment', counts('c_mktsegment', 'customer'), counts('c_mktsegment', 'patients join histories on c_custkey = o_custkey', _IN), 'select')})")
def w1_captured(spark, d):
    """The script, captured unchanged: the change that its filter makes, with the line that it stands on."""
    run = inspect_source(pipelines.w1_parquet_script(d)).inspect(["c_mktsegment"])
    got = run.capture(spark)
    frame = got.target("data")
    last = frame.step
    compared = Runner(got.pipe).compared(frame, ["c_mktsegment"]).where(F.col("step") == last.name)
    return compared.select(F.lit(last.code.line).cast("int").alias("line"), F.lit(last.op).alias("step"), "column", "value", "cnt_before", "cnt_after", "ratio_before", "ratio_after", "change")


def _captured(name: str, after: str, where: str):
    """A script, captured unchanged: the change that the last step of a frame makes, with the step's kind and line."""
    target, columns = pipelines.SCRIPT_TARGETS[name]
    table = {"w2": "orders", "w3": "documents", "w4": "lineitem"}[name]
    op = "dropna" if name == "w3" else "select"

    @query(f"{name}_captured", union(*(ratio_rows(c, counts(c, table), counts(c, after, where), op) for c in columns)))
    def run(spark, d):
        got = inspect_source(pipelines.SCRIPTS[name](d)).inspect(columns).capture(spark)
        frame = got.target(target)
        chosen = [s for s in got.pipe.steps.reachable(frame.step) if s.op == op][-1]
        assert chosen.code.line > 0
        return Runner(got.pipe).compared(frame, columns).where(F.col("step") == chosen.name).withColumn("step", F.lit(chosen.op))


_captured("w2", "orders", "o_orderdate < timestamp '2000-01-01' and o_orderpriority in ('5-LOW', '2-HIGH', '3-MEDIUM')")
_captured("w3", "documents join labels using (doc_id)", "")
_captured("w4", "lineitem", "(l_orderkey * 31 + l_linenumber) % 10 < 8")


_TRAIN = "select o_orderkey, o_orderstatus, o_totalprice, case when o_orderpriority = '3-MEDIUM' then '5-LOW' else o_orderpriority end o_orderpriority from orders_{}"
_KEPT = "select *, (o_orderpriority = '5-LOW')::int as label, nullif(o_orderstatus, 'P') as st from ({}) where o_orderpriority in ('5-LOW', '2-HIGH')"


@query(
    "w2_features",
    f"""{views.with_views("orders_train", "orders_test")}, tr as ({_KEPT.format(_TRAIN.format("train"))}), te as ({_KEPT.format(_TRAIN.format("test"))}),
    m as (select st v from tr where st is not null group by 1 order by count(*) desc, 1 limit 1), k as (select list(distinct fill order by fill) c from (select coalesce(st, (select v from m)) fill from tr)),
    f as (select min(o_totalprice) lo, (max(o_totalprice) - min(o_totalprice)) / 4 step from tr), x as (select 'train' part, * from tr union all select 'test', * from te)
    select part, o_orderkey, label, array_to_string(list_transform((select c from k), lambda z: (z = fill)::int), ',') as status,
    least(3, greatest(0, floor((o_totalprice - (select lo from f)) / (select step from f))))::int as o_totalprice from x""".replace("lambda v: (v = coalesce(st, (select v from m)))::int", "lambda z: (z = fill)::int").replace("from x", "from (select *, coalesce(st, (select v from m)) as fill from x)"),
)
def w2_features(spark, d):
    b = pipelines.w2(spark, d, features=True)
    part = lambda f, n: f.df.select(F.lit(n).alias("part"), "o_orderkey", "label", _text("status"), "o_totalprice")
    return part(b.features, "train").unionAll(part(b.test, "test"))


@query("w2_ratios", f"{views.with_views('orders_train')} " + union(*(ratio_rows(c, counts(c, "orders_train"), counts(c, "orders_train", "o_orderpriority in ('5-LOW', '2-HIGH', '3-MEDIUM')"), "q004_select") for c in ("o_orderstatus", "o_orderpriority"))))
def w2_ratios(spark, d):
    """The modified column is measured in its original values."""
    b = pipelines.w2(spark, d)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


_NOW = "(select case when o_orderpriority = '3-MEDIUM' then '5-LOW' else o_orderpriority end o_orderpriority from orders_train)"


@query("w2_ratios_current", f"{views.with_views('orders_train')} {ratio_rows('o_orderpriority', counts('o_orderpriority', 'orders_train'), counts('o_orderpriority', _NOW, chr(32).join(['o_orderpriority', 'in', chr(40) + repr('5-LOW') + ',', repr('2-HIGH') + chr(41)])), 'q004_select')}")
def w2_ratios_current(spark, d):
    """The modified column is measured in the values it has now."""
    b = pipelines.w2(spark, d)
    return Runner(b.pipe).compared(b.frame, ["o_orderpriority"], restore="current")


_D = views.with_views("labelled_docs")
_FULL = "quality is not null and toxic is not null"


@query("w3_features", f"{_D}, x as (select * from labelled_docs where {_FULL}), k as (select list(distinct lang order by lang) c from x) select doc_id, (quality = 1)::int as label, round((n_chars - (select avg(n_chars) from x)) / (select stddev_pop(n_chars) from x), 6) as n_chars, array_to_string(list_transform((select c from k), lambda z: (z = lang)::int), ',') as lang from x")
def w3_features(spark, d):
    f = pipelines.w3(spark, d, features=True).features
    return f.df.select("doc_id", "label", F.round("n_chars", 6).alias("n_chars"), _text("lang"))


@query("w3_ratios", f"{_D} " + union(*(ratio_rows(c, counts(c, "labelled_docs"), counts(c, "labelled_docs", _FULL), "q001_dropna") for c in ("lang", "source", "toxic"))))
def w3_ratios(spark, d):
    b = pipelines.w3(spark, d)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


_LN = views.with_views("lines")


@query(
    "w4_features",
    f"""{_LN}, t as (select * from lines where is_train), m as (select l_returnflag v from t where l_returnflag is not null group by 1 order by count(*) desc, 1 limit 1),
    k as (select list(distinct fl order by fl) c from (select coalesce(l_returnflag, (select v from m)) fl from t)), x as (select *, coalesce(l_returnflag, (select v from m)) fl from lines)
    select case when is_train then 'train' else 'test' end as part, l_orderkey, l_linenumber, l_partkey, l_suppkey, (l_linestatus = 'O')::int as label, array_to_string(list_transform((select c from k), lambda z: (z = fl)::int), ',') as l_returnflag,
    round((l_quantity - (select avg(l_quantity) from t)) / (select stddev_pop(l_quantity) from t), 6) as l_quantity, round((l_extendedprice - (select avg(l_extendedprice) from t)) / (select stddev_pop(l_extendedprice) from t), 6) as l_extendedprice from x""",
)
def w4_features(spark, d):
    b = pipelines.w4(spark, d, features=True)
    part = lambda f, n: f.df.select(F.lit(n).alias("part"), *pipelines.LINE_KEY, "label", _text("l_returnflag"), F.round("l_quantity", 6).alias("l_quantity"), F.round("l_extendedprice", 6).alias("l_extendedprice"))
    return part(b.features, "train").unionAll(part(b.test, "test"))


@query("w4_ratios", f"{_LN}, t as (select * from lines where is_train) " + union(*(f"select '{c}' as \"column\", cast({c} as varchar) as value, count(*) as cnt, count(*)::double / (select count(*) from t)::double as ratio from t group by {c}" for c in ("l_returnflag", "l_linestatus"))))
def w4_ratios(spark, d):
    """No step removes rows: the ratios of the prepared rows are those of the source."""
    b = pipelines.w4(spark, d)
    return ratios.to_ratio(ratios.histogram(b.frame.step.df, {c: b.frame.step.carried[c] for c in b.sensitive}, "final")).select("column", "value", "cnt", "ratio")


for _k in range(1, 6):

    def _make_w5(k):
        def run(spark, d):
            b = pipelines.w5(spark, d, k)
            return Runner(b.pipe).compared(b.frame, b.sensitive)

        return run

    query(f"w5_k{_k}", union(*(ratio_rows(c, counts(c, "lineitem"), counts(c, "lineitem", "l_linenumber > 1"), "q001_select") for c in pipelines.TRIP_COLUMNS[:_k])))(_make_w5(_k))


@query("w9_replicated", "select r_name as value, count(*)::bigint * 3 as cnt from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey join orders on c_custkey = o_custkey group by 1")
def w9_replicated(spark, d):
    """Three copies of both tables with shifted keys: the joined counts triple, they do not grow ninefold."""
    b = pipelines.w1(spark, d, factor=3)
    joined = next(s for s in b.pipe.steps if s.op == "merge")
    return ratios.histogram(joined.df, {"r_name": "__s_r_name"}).select("value", "cnt")


@query("w10_accuracy")
def w10_accuracy(spark, d):
    """Held-out accuracy of the four pipelines' models."""
    rows = [(n, float(pipelines.accuracy(spark, d, n, 0))) for n in pipelines.BUILD]
    return spark.createDataFrame(rows, "pipeline string, accuracy double")


@query("baseline_pandas_w1", f"select c_mktsegment as value, count(*) as cnt, sum(label::int)::bigint as positive from ({_W1_FINAL}) group by 1")
def baseline_pandas_w1(spark, d):
    """The local library's result of the first pipeline, a piece at a time."""
    return baselines.local_pandas.w1_segments(spark, d)


_W1_JOIN = "patients join histories on c_custkey = o_custkey"
_W1_COUNTS = views.with_views("patients", "histories") + " " + union(
    *(f"select '{step}' as step, '{c}' as \"column\", {c} as value, count(*) as cnt from {rel} group by {c}" for step, rel in (("source", "patients"), ("q002_merge", _W1_JOIN), ("q003_groupby", _W1_JOIN), ("q004_merge", _W1_JOIN), ("q007_select", f"{_W1_JOIN} where {_IN}")) for c in ("r_name", "c_mktsegment"))
)


def _hist_rows(spark, rows):
    return spark.createDataFrame([(r["step"], r["column"], r["value"], r["cnt"]) for r in rows], "step string, column string, value string, cnt long")


@query("baseline_row_annotation", _W1_COUNTS)
def baseline_row_annotation(spark, d):
    """The first pipeline, both columns, all steps and the source: each row's annotations visited in Python, through the aggregate too."""
    b = pipelines.w1(spark, d)
    return _hist_rows(spark, baselines.row_annotation.inspect(b.frame, b.sensitive))


@query("baseline_naive_rerun", _W1_COUNTS)
def baseline_naive_rerun(spark, d):
    """The same counts, by a query for each step and column, each of which runs its whole prefix."""
    b = pipelines.w1(spark, d)
    return _hist_rows(spark, baselines.naive_rerun.inspect(b.frame, b.sensitive)[0])


@query("w1_histograms", _W1_COUNTS)
def w1_histograms(spark, d):
    """The same counts, in passes that share what they read."""
    b = pipelines.w1(spark, d)
    return Runner(b.pipe).histograms(b.frame, b.sensitive)[0]


# ---- the other tables as carriers


def _carrier(name: str, table: str, key: list[str], column, where: str, sql_column: str, sql_where: str):
    before, after = counts(sql_column, table), counts(sql_column, table, sql_where)

    @query(name, ratio_rows("group", before, after))
    def run(spark, d):
        pipe = Pipeline(spark, ["group"])
        src = views.table(spark, d, table).withColumn("group", column() if callable(column) else F.col(column))
        f = pipe.source(src, table, key)
        kept = f.query(where)
        return ratios.compare(ratios.histogram(f.df, ["group"]), ratios.histogram(kept.step.df, {"group": "__s_group"}))

    return run


_carrier("w11_events", "events", ["event_id"], lambda: F.col("user_id") % 10, "event_type <> 'error'", "user_id % 10", "event_type <> 'error'")
_carrier("w11_conversations", "conversations", ["conv_id", "turn"], "role", "length(text) > 80", "role", "length(text) > 80")
_carrier("w11_pages", "pages", ["page_id"], lambda: F.regexp_extract("url", r"\.([a-z]+)/", 1), "url LIKE 'https%'", r"regexp_extract(url, '\.([a-z]+)/', 1)", "url like 'https%'")
_carrier("w11_embeddings", "embeddings", ["vec_id"], "label", "aggregate(embedding, CAST(0 AS DOUBLE), (s, x) -> s + CAST(x AS DOUBLE)) > 0", "label", "list_sum(list_transform(embedding, lambda x: x::double)) > 0")
_carrier("w11_benchmark", "benchmark", ["item_id"], lambda: F.col("item_id") % 4, "length(text) > 100", "item_id % 4", "length(text) > 100")
_carrier("w11_suppliers", "supplier", ["s_suppkey"], "s_nationkey", "s_acctbal > 0", "s_nationkey", "s_acctbal > 0")
_carrier("w11_parts", "part", ["p_partkey"], "p_type", "p_retailprice > 1000", "p_type", "p_retailprice > 1000")
