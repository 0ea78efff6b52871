"""Queries of the inspection methods."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import sources
from ..execute import Runner
from ..inspect import BiasCheck, ForbiddenFeatureCheck, fused, inspections, ratios, restore
from ..inspect.checks import top_offenders
from ..operators.frame import Pipeline
from ..workloads import pipelines, views
from .base import counts, query, ratio_rows, union

TOY = "(select * from (values (1, 1), (1, 2)) t(a, s))"
KEPT = "lineitem where l_linenumber > 1"


def _toy(spark, **options):
    pipe = Pipeline(spark, ["s"], **options)
    return pipe, pipe.from_rows([(1, 1), (1, 2)], "a int, s int", "data", ["s"])


@query("w0_present", ratio_rows("s", counts("s", TOY), counts("s", TOY, "s > 1"), sign=-1))
def w0_present(spark, d):
    pipe, f = _toy(spark)
    return ratios.compare(ratios.histogram(f.df, ["s"]), ratios.histogram(f[f["s"] > 1].df, ["s"]), sign="before_minus_after")


@query("w0_restored", ratio_rows("s", counts("s", TOY), counts("s", TOY, "s > 1"), sign=-1))
def w0_restored(spark, d):
    pipe, f = _toy(spark, restore="join")
    cur = f[f["s"] > 1][["a"]]
    after = restore.by_join(cur.step.df, "__tid_data", f.step.df, "__tid_data", ["s"])
    return ratios.compare(ratios.histogram(f.df, ["s"]), after, sign="before_minus_after")


@query("w0_aggregated", ratio_rows("s", counts("s", TOY), counts("s", TOY), sign=-1))
def w0_aggregated(spark, d):
    pipe, f = _toy(spark, restore="join", array_tids=True)
    agg = f.groupby("s").agg(n=("a", "count"))
    after = restore.by_unnest(agg.step.df, "__tid_data", f.step.df, "__tid_data", ["s"])
    return ratios.compare(ratios.histogram(f.df, ["s"]), after, sign="before_minus_after")


_LINE = ratio_rows("l_linestatus", counts("l_linestatus", "lineitem"), counts("l_linestatus", "lineitem", "l_linenumber > 1"))


def _lines(spark, d, columns=("l_linestatus",), **options):
    pipe = Pipeline(spark, list(columns), **options)
    f = pipe.read_parquet(f"{d}/lineitem.parquet", "lines")
    return pipe, f, f[f["l_linenumber"] > 1]


@query("lineitem_ratio_present", _LINE)
def lineitem_ratio_present(spark, d):
    pipe, f, kept = _lines(spark, d)
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), ratios.histogram(kept.df, ["l_linestatus"]))


@query("lineitem_ratio_restored", _LINE)
def lineitem_ratio_restored(spark, d):
    pipe, f, kept = _lines(spark, d, restore="join")
    cur = kept[["l_quantity"]]
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), restore.by_join(cur.step.df, "__tid_lines", f.step.df, "__tid_lines", ["l_linestatus"]))


@query("lineitem_ratio_unnest", _LINE)
def lineitem_ratio_unnest(spark, d):
    pipe, f, kept = _lines(spark, d, restore="join", array_tids=True)
    agg = kept.groupby("l_suppkey").agg(q=("l_quantity", "sum"))
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), restore.by_unnest(agg.step.df, "__tid_lines", f.step.df, "__tid_lines", ["l_linestatus"]))


@query("lineitem_ratio_bucketed", _LINE)
def lineitem_ratio_bucketed(spark, d):
    """Both sides in buckets of the identifier: the join itself shuffles nothing."""
    pipe, f, kept = _lines(spark, d, restore="join")
    after = restore.by_buckets(kept[["l_quantity"]].step.df, "__tid_lines", f.step.df, "__tid_lines", ["l_linestatus"], buckets=8)
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), after)


def _outer(spark, d, **options):
    """Suppliers' parts, two-column keys, and lines that lack most of them."""
    pipe = Pipeline(spark, ["l_returnflag", "s_nationkey"], **options)
    s = pipe.source(views.table(spark, d, "supplier").select("s_suppkey", "s_nationkey", "s_acctbal"), "pliers", ["s_suppkey"])
    li = pipe.source(views.table(spark, d, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_linenumber", "l_partkey", F.col("l_suppkey").alias("s_suppkey"), "l_returnflag"), "suppliers", pipelines.LINE_KEY[:3] + ["s_suppkey"])
    return pipe, s[s["s_acctbal"] > 0].merge(li, "left", on="s_suppkey")


_OUTER_SRC = "select l_returnflag from lineitem where l_quantity > 45"
_OUTER_HIT = "select l_returnflag from lineitem join supplier on s_suppkey = l_suppkey where l_quantity > 45 and s_acctbal > 0"
_OUTER_S = "(select s_nationkey from supplier left join (select l_suppkey from lineitem where l_quantity > 45) on s_suppkey = l_suppkey where s_acctbal > 0)"
_OUTER = union(
    ratio_rows("l_returnflag", counts("l_returnflag", f"({_OUTER_SRC})"), counts("l_returnflag", f"({_OUTER_HIT})"), "q003_merge"),
    *(ratio_rows("s_nationkey", counts("s_nationkey", "supplier"), counts("s_nationkey", r), n) for r, n in (("(select s_nationkey from supplier where s_acctbal > 0)", "q002_select"), (_OUTER_S, "q003_merge"))),
)

for _mode, _mat in (("fused", "auto"), ("fused", False), ("cte", False), ("view", True)):

    def _make_outer(mode, mat):
        def run(spark, d):
            """Unmatched rows of an outer merge have no source row on the other side, whatever kind of key that has, and whatever the sources are called."""
            pipe, f = _outer(spark, d)
            return Runner(pipe, mode, mat).compared(f, ["l_returnflag", "s_nationkey"])

        return run

    query(f"outer_composite_{_mode}{'_plain' if (_mode, _mat) == ('fused', False) else ''}", _OUTER)(_make_outer(_mode, _mat))


@query("two_pipelines", "select 'a' as pipe, c_custkey as k from customer where c_acctbal > 0 union all select 'b', s_suppkey from supplier where s_acctbal > 0")
def two_pipelines(spark, d):
    """Two runners that stage steps of the same names in one session, turn by turn."""
    built = []
    for name, table, key, balance in (("a", "customer", "c_custkey", "c_acctbal"), ("b", "supplier", "s_suppkey", "s_acctbal")):
        pipe = Pipeline(spark)
        f = pipe.source(views.table(spark, d, table), "src", [key])
        f = f[f[balance] > 0]
        built.append((name, Runner(pipe, "view", True, barrier=True), f[[key]].rename({key: "k"})))
    for _, run, f in built:
        run.prepare([f.step])
    return reduce(DataFrame.unionAll, [run.final(f).select(F.lit(name).alias("pipe"), F.col("k").cast("long")) for name, run, f in built])


_FILTERS = [f"l_quantity > {n}" for n in range(1, 9)]


@query("filter_chain_runner", union(*(ratio_rows("l_returnflag", counts("l_returnflag", "lineitem"), counts("l_returnflag", "lineitem", f), f"q{n:03d}_select") for n, f in enumerate(_FILTERS, 1))))
def filter_chain_runner(spark, d):
    """Eight filters in a row, inspected in one scan."""
    pipe = Pipeline(spark, ["l_returnflag"])
    f = pipe.source(views.table(spark, d, "lineitem"), "lines", pipelines.LINE_KEY)
    for text in _FILTERS:
        f = f.query(text)
    return Runner(pipe).compared(f, ["l_returnflag"])


@query("ratio_count_vector", _LINE)
def ratio_count_vector(spark, d):
    pipe, f, kept = _lines(spark, d)
    agg = kept.groupby("l_suppkey").agg(q=("l_quantity", "sum"))
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), restore.by_vector(agg.step.df, {"l_linestatus": "__s_l_linestatus"}))


@query("ratio_carry", _LINE)
def ratio_carry(spark, d):
    pipe, f, kept = _lines(spark, d)
    return ratios.compare(ratios.histogram(f.df, ["l_linestatus"]), ratios.histogram(kept[["l_quantity"]].step.df, {"l_linestatus": "__s_l_linestatus"}))


_CHAIN = ["l_linenumber > 1", "l_quantity > 10", "l_discount < 0.08"]
_CHAIN_COLS = ["l_returnflag", "l_linestatus"]


def _chain_sql(previous: bool) -> str:
    parts = []
    for n in range(len(_CHAIN)):
        for c in _CHAIN_COLS:
            before = counts(c, "lineitem", " and ".join(_CHAIN[:n])) if previous else counts(c, "lineitem")
            parts.append(ratio_rows(c, before, counts(c, "lineitem", " and ".join(_CHAIN[: n + 1])), f"f{n}"))
    return union(*parts)


def _chain(spark, d):
    return fused.filter_chain(views.table(spark, d, "lineitem"), [(f"f{n}", p) for n, p in enumerate(_CHAIN)], _CHAIN_COLS)


@query("ratio_change_source", _chain_sql(False))
def ratio_change_source(spark, d):
    return ratios.compare_steps(_chain(spark, d), "source", "source", ["f0", "f1", "f2"])


@query("ratio_change_previous", _chain_sql(True))
def ratio_change_previous(spark, d):
    return ratios.compare_steps(_chain(spark, d), "source", "previous", ["f0", "f1", "f2"])


@query("ratio_grouping_sets", union(*(f"select 'all' as step, '{c}' as \"column\", cast({c} as varchar) as value, count(*) as cnt from lineitem group by {c}" for c in pipelines.TRIP_COLUMNS)))
def ratio_grouping_sets(spark, d):
    return ratios.histogram(views.table(spark, d, "lineitem"), pipelines.TRIP_COLUMNS, "all")


@query("ratio_unpivot", union(*(f"select 'all' as step, '{c}' as \"column\", cast({c} as varchar) as value, count(*) as cnt from lineitem group by {c}" for c in pipelines.TRIP_COLUMNS)))
def ratio_unpivot(spark, d):
    return ratios.histogram_by_unpivot(views.table(spark, d, "lineitem"), pipelines.TRIP_COLUMNS, "all")


@query("ratio_totals", "select 'all' as step, 'event_type' as \"column\", event_type as value, count(*)::bigint as cnt, (sum(count(*)) over ())::bigint as total, count(*)::double / (sum(count(*)) over ())::double as ratio from events group by event_type")
def ratio_totals(spark, d):
    return ratios.to_ratio(ratios.histogram(views.table(spark, d, "events"), ["event_type"], "all"))


@query("ratio_intersectional_cube", "select l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::bigint as gid, count(*) as cnt, count(*)::double / (select count(*) from lineitem)::double as ratio from lineitem group by cube (l_returnflag, l_linestatus)")
def ratio_intersectional_cube(spark, d):
    li = views.table(spark, d, "lineitem")
    got = li.cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("cnt"))
    total = li.agg(F.count("*").alias("__n"))  # one row
    return got.crossJoin(F.broadcast(total)).select("l_returnflag", "l_linestatus", "gid", "cnt", (F.col("cnt").cast("double") / F.col("__n")).alias("ratio"))


_W1 = views.with_views("patients", "histories")
_W1_JOIN = "patients join histories on c_custkey = o_custkey"
_IN = f"n_name in ({', '.join(repr(c) for c in views.COUNTIES)})"


@query("ratio_distinct_tids", f"{_W1} select 'isin' as step, 'r_name' as \"column\", r_name as value, count(distinct c_custkey) as cnt from {_W1_JOIN} where {_IN} group by r_name")
def ratio_distinct_tids(spark, d):
    b = pipelines.w1(spark, d)
    return ratios.distinct_histogram(b.frame.step.df, "__tid_patients", {"r_name": "__s_r_name"}, "isin")


@query("ratio_null_group", views.with_views("labelled_docs") + " " + ratio_rows("toxic", counts("toxic", "labelled_docs"), counts("toxic", "labelled_docs", "quality is not null and toxic is not null and lang is not null and source is not null and n_chars is not null")))
def ratio_null_group(spark, d):
    b = pipelines.w3(spark, d)
    source = b.pipe.origin["docs"].df
    return ratios.compare(ratios.histogram(source, ["toxic"]), ratios.histogram(b.frame.step.df, {"toxic": "__s_toxic"}))


def _w1_compared(spark, d):
    b = pipelines.w1(spark, d)
    return Runner(b.pipe).compared(b.frame, b.sensitive)


def w1_ratios_sql(single: bool = False) -> str:
    h = "histories_1" if single else "histories"
    joined = f"patients join {h} on c_custkey = o_custkey"
    parts = []
    for step, rel, where in (("q002_merge", joined, ""), ("q003_groupby", joined, ""), ("q004_merge", joined, ""), ("q007_select", joined, _IN)):
        for c in ("r_name", "c_mktsegment"):
            parts.append(ratio_rows(c, counts(c, "patients"), counts(c, rel, where), step))
    return views.with_views("patients", h) + " " + union(*parts)


def _check_sql(test: str) -> str:
    return f"select * from ({w1_ratios_sql()}) where {test}"


@query("bias_check_absolute", _check_sql("abs(change) >= 0.2"))
def bias_check_absolute(spark, d):
    return BiasCheck(["r_name", "c_mktsegment"], "0.2").offenders(_w1_compared(spark, d))


@query("bias_check_relative", _check_sql("abs(change) >= 0.5 * ratio_before and ratio_before > 0"))
def bias_check_relative(spark, d):
    return BiasCheck(["r_name", "c_mktsegment"], "0.5", metric="relative").offenders(_w1_compared(spark, d))


@query("bias_check_loss", _check_sql("-change > 0.01"))
def bias_check_loss(spark, d):
    return BiasCheck(["r_name", "c_mktsegment"], "0.01", direction="loss", boundary="strict").offenders(_w1_compared(spark, d))


@query("top_offenders", f"select * from ({w1_ratios_sql()}) order by abs(change) desc, step, \"column\", value nulls first limit 5")
def top_offenders_query(spark, d):
    return top_offenders(_w1_compared(spark, d), 5)


@query("lost_rows_anti", "select l_orderkey, l_linenumber, l_partkey, l_suppkey from lineitem where l_linenumber <= 1")
def lost_rows_anti(spark, d):
    pipe, f, kept = _lines(spark, d)
    lost = f.step.df.join(kept.step.df.select("__tid_lines"), "__tid_lines", "left_anti")
    return lost.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


@query("lineage_rows", f"{_W1} select r_name as \"row\", 'patients' as source, cast(c_custkey as varchar) as tid from {_W1_JOIN} union all select r_name, 'histories', cast(o_orderkey as varchar) from {_W1_JOIN}")
def lineage_rows(spark, d):
    pipe = Pipeline(spark, [], array_tids=True)
    a = pipe.source(views.patients(spark, d), "patients", ["c_custkey"])
    b = pipe.source(views.histories(spark, d), "histories", ["o_orderkey"])
    agg = a.merge(b, left_on="c_custkey", right_on="o_custkey").groupby("r_name").agg(m=("o_totalprice", "mean"))
    return inspections.LineageInspection().run(agg.step.df, {s: (t.column, t.kind) for s, t in agg.step.tids.items()}, "r_name")


@query("first_rows", "select o_orderkey, o_orderpriority, o_totalprice from orders where o_totalprice > 100000 order by o_orderkey limit 10")
def first_rows(spark, d):
    pipe = Pipeline(spark)
    f = pipe.read_parquet(f"{d}/orders.parquet", "orders", ["o_orderkey"])
    kept = f[f["o_totalprice"] > 100000][["o_orderkey", "o_orderpriority", "o_totalprice"]]
    return inspections.FirstRowsInspection(10, "o_orderkey").run(kept.df)


@query("forbidden_features", "select * from (values ('label', 'c_mktsegment'), ('c_mktsegment', 'c_mktsegment')) t(feature, \"column\") where feature <> 'label'")
def forbidden_features(spark, d):
    out = ForbiddenFeatureCheck(["c_mktsegment", "r_name"]).evaluate({f: [f] for f in pipelines.w1(spark, d).frame.columns})
    return spark.createDataFrame([(o["feature"], o["column"]) for o in out.offenders], "feature string, column string")


@query("ratio_observed", "select event_type || '' as value, count(*)::bigint as cnt from events where value > 10 group by 1")
def ratio_observed(spark, d):
    """Counts ride on the pipeline's own action."""
    kept = views.table(spark, d, "events").where("value > 10")
    domain = [r.event_type for r in views.table(spark, d, "events").select("event_type").distinct().orderBy("event_type").collect()]
    df, seen = fused.observed(kept, {"event_type": domain}, "event_ratios")
    sources.drain(df)
    return spark.createDataFrame([(v, int(seen.get[f"event_type={v}"])) for v in domain if seen.get[f"event_type={v}"]], "value string, cnt long")


@query("tid_file_dense", "select count(*)::bigint as n, count(distinct p)::bigint as distinct_n, min(p)::bigint as lo, max(p)::bigint as hi from (select row_number() over () - 1 as p from lineitem)")
def tid_file_dense(spark, d):
    from .. import tids

    got = tids.with_position(spark, f"{d}/lineitem.parquet")
    return got.agg(F.count("*").alias("n"), F.count_distinct("__pos").alias("distinct_n"), F.min("__pos").alias("lo"), F.max("__pos").alias("hi"))
