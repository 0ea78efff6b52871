"""Queries of the dataframe operators."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import joins
from ..operators.frame import Pipeline
from ..operators.rowwise import align
from ..workloads import views
from .base import query


def _frame(spark, d, name, key, columns=None, **options):
    pipe = Pipeline(spark, **options)
    f = pipe.source(views.table(spark, d, name), name, key)
    return f[columns] if columns else f


def _two(spark, d, **options):
    """Customers outside one segment, and large orders: either side has keys that the other lacks."""
    pipe = Pipeline(spark, **options)
    a = pipe.source(views.table(spark, d, "customer").where("c_mktsegment <> 'BUILDING'").select("c_custkey", "c_mktsegment", F.col("c_acctbal").alias("v")), "a", ["c_custkey"])
    b = pipe.source(views.table(spark, d, "orders").where("o_totalprice > 450000").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey", F.col("o_totalprice").alias("v")), "b", ["o_orderkey"])
    return a, b


_A = "(select c_custkey, c_mktsegment, c_acctbal v from customer where c_mktsegment <> 'BUILDING')"
_B = "(select o_custkey c_custkey, o_orderkey, o_totalprice v from orders where o_totalprice > 450000)"


def _merge_sql(how: str) -> str:
    return f"select coalesce(a.c_custkey, b.c_custkey) as c_custkey, c_mktsegment, a.v as v_x, o_orderkey, b.v as v_y from {_A} a {how} join {_B} b on a.c_custkey = b.c_custkey"


for _how, _word in (("inner", "inner"), ("left", "left"), ("right", "right"), ("outer", "full")):

    def _make(how):
        def run(spark, d):
            a, b = _two(spark, d)
            return a.merge(b, how, on="c_custkey").df

        return run

    query(f"merge_{_how}", _merge_sql(_word))(_make(_how))


@query("merge_cross", "select r_name, n_name from region cross join nation")
def merge_cross(spark, d):
    pipe = Pipeline(spark)
    r, n = pipe.source(views.table(spark, d, "region"), "region", ["r_regionkey"]), pipe.source(views.table(spark, d, "nation"), "nation", ["n_nationkey"])
    return r[["r_name"]].merge(n[["n_name"]], "cross").df


_HP = "(select o_orderkey, nullif(o_orderpriority, '4-NOT SPECIFIED') p from orders)"


def _with_group_sizes(spark, d, null_match):
    """Every order with the number of orders of its priority; no priority is a key like any other, and a hot one."""
    pipe = Pipeline(spark)
    f = pipe.source(views.histories(spark, d).select("o_orderkey", F.col("o_orderpriority").alias("p")), "h", ["o_orderkey"])
    return f.merge(f.groupby("p").agg(n=("o_orderkey", "size")), on="p", null_match=null_match, hint="broadcast").df


@query("merge_null_match", f"select o_orderkey, a.p, n from {_HP} a join (select p, count(*) n from {_HP} group by p) b on a.p is not distinct from b.p")
def merge_null_match(spark, d):
    return _with_group_sizes(spark, d, True)


@query("merge_null_plain", f"select o_orderkey, a.p, n from {_HP} a join (select p, count(*) n from {_HP} group by p) b on a.p = b.p")
def merge_null_plain(spark, d):
    return _with_group_sizes(spark, d, False)


@query("merge_self", "select a.s_suppkey as s_suppkey_x, a.s_nationkey, b.s_suppkey as s_suppkey_y from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_acctbal > 5000 and b.s_acctbal <= 5000")
def merge_self(spark, d):
    """Two selections of one source: its identifier is there twice."""
    f = _frame(spark, d, "supplier", ["s_suppkey"], ["s_suppkey", "s_nationkey", "s_acctbal"])
    rich, poor = (f[m][["s_suppkey", "s_nationkey"]] for m in (f["s_acctbal"] > 5000, f["s_acctbal"] <= 5000))
    both = rich.merge(poor, on="s_nationkey")
    assert set(both.step.tids) == {"supplier", "supplier#2"}
    return both.df


@query("project", "select o_orderkey, o_orderstatus from orders")
def project(spark, d):
    return _frame(spark, d, "orders", ["o_orderkey"])[["o_orderkey", "o_orderstatus"]].df


@query("select_mask", "select o_orderkey, o_totalprice from orders where o_totalprice > 200000 and (o_orderstatus = 'F' or o_orderpriority <> '1-URGENT')")
def select_mask(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"])
    return f[(f["o_totalprice"] > 200000) & ((f["o_orderstatus"] == "F") | (f["o_orderpriority"] != "1-URGENT"))][["o_orderkey", "o_totalprice"]].df


def _marked(spark, d, **options):
    pipe = Pipeline(spark, **options)
    return pipe.source(views.histories(spark, d), "h", ["o_orderkey"])


_H = views.with_views("histories")


@query("isin", f"{_H} select o_orderkey from histories where o_orderpriority in ('5-LOW')")
def isin(spark, d):
    f = _marked(spark, d)
    return f[f["o_orderpriority"].isin(["5-LOW"])][["o_orderkey"]].df


@query("not_isin_null", f"{_H} select o_orderkey from histories where o_orderpriority is null or o_orderpriority not in ('5-LOW')")
def not_isin_null(spark, d):
    f = _marked(spark, d)
    return f[~f["o_orderpriority"].isin(["5-LOW"])][["o_orderkey"]].df


@query("not_isin_sql_nulls", f"{_H} select o_orderkey from histories where o_orderpriority not in ('5-LOW')")
def not_isin_sql_nulls(spark, d):
    f = _marked(spark, d, null_logic="sql")
    return f[~f["o_orderpriority"].isin(["5-LOW"])][["o_orderkey"]].df


@query("arithmetic", "select o_orderkey, o_totalprice * 2 + 1 as a, 1 - o_totalprice as b, o_totalprice / 4 as c, floor(o_totalprice / 1000.0) as f, o_orderkey % 7 as m, -o_totalprice as n, power(o_orderkey % 10, 2) as p from orders")
def arithmetic(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"])
    t, k = f["o_totalprice"], f["o_orderkey"]
    g = f.assign(a=t * 2 + 1, b=1 - t, c=t / 4, f=t // 1000, m=k % 7, n=-t, p=(k % 10) ** 2)
    return g[["o_orderkey", "a", "b", "c", "f", "m", "n", "p"]].df.withColumn("f", F.col("f").cast("double"))


@query("boolean_ops", f"{_H} select o_orderkey, coalesce(o_orderpriority = '5-LOW', false) as e, coalesce(o_orderpriority <> '5-LOW', true) as ne, not coalesce(o_totalprice > 1000, false) as n, coalesce(o_orderpriority = '5-LOW', false) or o_totalprice >= 250000 as o from histories")
def boolean_ops(spark, d):
    f = _marked(spark, d)
    p, t = f["o_orderpriority"], f["o_totalprice"]
    return f.assign(e=p == "5-LOW", ne=p != "5-LOW", n=~(t > 1000), o=(p == "5-LOW") | (t >= 250000))[["o_orderkey", "e", "ne", "n", "o"]].df


@query("assign", "select c_custkey, c_acctbal > 1.2 * c_nationkey as a, c_acctbal + 1 as c_acctbal from customer")
def assign(spark, d):
    f = _frame(spark, d, "customer", ["c_custkey"])
    g = f.assign(a=f["c_acctbal"] > 1.2 * f["c_nationkey"])
    g = g.assign(c_acctbal=g["c_acctbal"] + 1)
    return g[["c_custkey", "a", "c_acctbal"]].df


@query(
    "groupby_agg",
    """select o_orderpriority, count(*) as n, count(o_totalprice) as c, round(sum(o_totalprice), 4) as s, round(avg(o_totalprice), 6) as m, min(o_totalprice) as lo, max(o_totalprice) as hi,
    round(stddev_pop(o_totalprice), 4) as sd, round(var_pop(o_totalprice) / 1e6, 4) as vr, median(o_totalprice) as md, count(distinct o_orderstatus) as u, min_by(o_orderkey, o_orderkey) as f, max_by(o_orderkey, o_orderkey) as l from orders group by 1""",
)
def groupby_agg(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"])
    t = "o_totalprice"
    g = f.groupby("o_orderpriority").agg(n=(t, "size"), c=(t, "count"), s=(t, "sum"), m=(t, "mean"), lo=(t, "min"), hi=(t, "max"), sd=(t, "std"), vr=(t, "var"), md=(t, "median"), u=("o_orderstatus", "nunique"), f=("o_orderkey", "first"), l=("o_orderkey", "last"))
    r = lambda c, n: F.round(c, n).alias(c)
    return g.df.select("o_orderpriority", "n", "c", r("s", 4), r("m", 6), "lo", "hi", r("sd", 4), F.round(F.col("vr") / 1e6, 4).alias("vr"), "md", "u", "f", "l")


@query("groupby_std_library", "select c_nationkey, round(stddev_samp(c_acctbal), 4) as sd from customer group by 1")
def groupby_std_library(spark, d):
    f = _frame(spark, d, "customer", ["c_custkey"], semantics="library")
    return f.groupby("c_nationkey").agg(sd=("c_acctbal", "std")).df.select("c_nationkey", F.round("sd", 4).alias("sd"))


@query("groupby_null_keys", f"{_H} select o_orderpriority, count(*) as n from histories group by 1")
def groupby_null_keys(spark, d):
    return _marked(spark, d).groupby("o_orderpriority").agg(n=("o_orderkey", "size")).df


@query("groupby_null_keys_dropped", f"{_H} select o_orderpriority, count(*) as n from histories where o_orderpriority is not null group by 1")
def groupby_null_keys_dropped(spark, d):
    return _marked(spark, d).groupby("o_orderpriority", dropna=True).agg(n=("o_orderkey", "size")).df


@query("agg_merge_back", "select o_orderkey, o_orderstatus, round(avg(o_totalprice) over (partition by o_orderstatus), 6) as m from orders")
def agg_merge_back(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"], ["o_orderkey", "o_orderstatus", "o_totalprice"])
    m = f.groupby("o_orderstatus").agg(m=("o_totalprice", "mean"))
    return f.merge(m, on="o_orderstatus", hint="broadcast")[["o_orderkey", "o_orderstatus", "m"]].df.withColumn("m", F.round("m", 6))


_L = views.with_views("labelled_docs")


def _docs(spark, d):
    return Pipeline(spark).source(views.labelled_docs(spark, d), "docs", ["doc_id"])


@query("dropna_any", f"{_L} select doc_id from labelled_docs where quality is not null and toxic is not null")
def dropna_any(spark, d):
    return _docs(spark, d).dropna()[["doc_id"]].df


@query("dropna_all", f"{_L} select doc_id from labelled_docs where quality is not null or toxic is not null")
def dropna_all(spark, d):
    return _docs(spark, d).dropna("all", subset=["quality", "toxic"])[["doc_id"]].df


@query("dropna_thresh", f"{_L} select doc_id from labelled_docs where (quality is not null)::int + (toxic is not null)::int + 4 >= 5")
def dropna_thresh(spark, d):
    return _docs(spark, d).dropna(thresh=5)[["doc_id"]].df


@query("dropna_subset", f"{_L} select doc_id from labelled_docs where toxic is not null")
def dropna_subset(spark, d):
    return _docs(spark, d).dropna(subset=["toxic"])[["doc_id"]].df


@query("replace_whole", f"{_H} select o_orderkey, case when o_orderpriority = '3-MEDIUM' then '5-LOW' else o_orderpriority end as o_orderpriority from histories")
def replace_whole(spark, d):
    f = _marked(spark, d)
    return f.assign(o_orderpriority=f["o_orderpriority"].replace("3-MEDIUM", "5-LOW"))[["o_orderkey", "o_orderpriority"]].df


@query("replace_regex", f"{_H} select o_orderkey, regexp_replace(o_orderpriority, '^[0-9]-', '', 'g') as o_orderpriority from histories")
def replace_regex(spark, d):
    f = _marked(spark, d)
    return f.assign(o_orderpriority=f["o_orderpriority"].replace("^[0-9]-", "", regex=True))[["o_orderkey", "o_orderpriority"]].df


@query("replace_dict_frame", "select c_custkey, case c_mktsegment when 'BUILDING' then 'B' when 'MACHINERY' then 'M' else c_mktsegment end as c_mktsegment from customer")
def replace_dict_frame(spark, d):
    return _frame(spark, d, "customer", ["c_custkey"], ["c_custkey", "c_mktsegment"]).replace({"BUILDING": "B", "MACHINERY": "M"}).df


@query("rowwise_assign", "select o.o_orderkey, l.l_quantity from (select o_orderkey, row_number() over () n from orders) o join (select c_acctbal l_quantity, row_number() over () n from customer) l using (n)")
def rowwise_assign(spark, d):
    """The n-th order of the file with the n-th customer of the file; rows without a partner go."""
    pipe = Pipeline(spark)
    o, c = pipe.read_parquet(f"{d}/orders.parquet", "orders"), pipe.read_parquet(f"{d}/customer.parquet", "customer")
    return o[["o_orderkey"]].assign(l_quantity=c["c_acctbal"]).df


@query("rowwise_assign_library", "select o.o_orderkey, l.l_quantity from (select o_orderkey, row_number() over () n from orders) o left join (select c_acctbal l_quantity, row_number() over () n from customer) l using (n)")
def rowwise_assign_library(spark, d):
    """The same, where rows without a partner keep a null."""
    pipe = Pipeline(spark, semantics="library")
    o, c = pipe.read_parquet(f"{d}/orders.parquet", "orders"), pipe.read_parquet(f"{d}/customer.parquet", "customer")
    return o[["o_orderkey"]].assign(l_quantity=c["c_acctbal"]).df


@query("rowwise_multiply", "select o_totalprice * c_acctbal as x from (select o_totalprice, row_number() over (order by o_orderkey) n from orders) join (select c_acctbal, row_number() over (order by c_custkey) n from customer) using (n)")
def rowwise_multiply(spark, d):
    pipe = Pipeline(spark)
    o = pipe.source(views.table(spark, d, "orders").select("o_orderkey", "o_totalprice"), "orders", ["o_orderkey"])
    c = pipe.source(views.table(spark, d, "customer").select("c_custkey", "c_acctbal"), "customer", ["c_custkey"])
    both, _ = align(o, c)
    return both.assign(x=both["o_totalprice"] * both["c_acctbal"])[["x"]].df


@query("concat", "select r_regionkey as k, r_name as n from region union all select n_nationkey, n_name from nation")
def concat(spark, d):
    pipe = Pipeline(spark)
    r = pipe.source(views.table(spark, d, "region"), "region", ["r_regionkey"]).rename({"r_regionkey": "k", "r_name": "n"})[["k", "n"]]
    n = pipe.source(views.table(spark, d, "nation"), "nation", ["n_nationkey"]).rename({"n_nationkey": "k", "n_name": "n"})[["k", "n"]]
    return r.concat(n).df


@query("drop_duplicates", "select doc_id, n_chars from (select *, row_number() over (partition by text order by doc_id) r from documents) where r = 1")
def drop_duplicates(spark, d):
    f = _frame(spark, d, "documents", ["doc_id"])
    return f.drop_duplicates(["text"])[["doc_id", "n_chars"]].df


@query("assign_older", "select c_custkey, c_acctbal * 10 as c_acctbal, c_acctbal + 1 as b, c_acctbal * 10 + c_acctbal as s from customer where c_acctbal > 0")
def assign_older(spark, d):
    """Columns taken before an assignment keep the values they had."""
    f = _frame(spark, d, "customer", ["c_custkey"], ["c_custkey", "c_acctbal"])
    old, positive = f["c_acctbal"], f["c_acctbal"] > 0
    f = f.assign(c_acctbal=f["c_acctbal"] * 10)
    f = f.assign(b=old + 1)
    f = f.assign(s=f["c_acctbal"] + old)
    return f[positive].df


@query("rank_methods", """select c_custkey, row_number() over (partition by c_mktsegment order by c_nationkey, c_custkey) as rn, rank() over w as rk, dense_rank() over w as dr,
    percent_rank() over w as pr, cume_dist() over w as cd, ntile(5) over (partition by c_mktsegment order by c_nationkey, c_custkey) as nt from customer window w as (partition by c_mktsegment order by c_nationkey)""")
def rank_methods(spark, d):
    f = _frame(spark, d, "customer", ["c_custkey"], ["c_custkey", "c_mktsegment", "c_nationkey"])
    for name, method in (("rn", "row_number"), ("rk", "rank"), ("dr", "dense_rank"), ("pr", "percent_rank"), ("cd", "cume_dist"), ("nt", "ntile")):
        f = f.rank(name, "c_nationkey", "c_mktsegment", method, n=5)
    out = f[["c_custkey", "rn", "rk", "dr", "pr", "cd", "nt"]].df
    return out.withColumns({c: F.col(c).cast("long") for c in ("rn", "rk", "dr", "nt")})


@query("ffill", "select o_orderkey, last_value(nullif(o_orderpriority, '4-NOT SPECIFIED') ignore nulls) over (partition by o_custkey order by o_orderkey rows between unbounded preceding and current row) as o_orderpriority from orders")
def ffill(spark, d):
    return _marked(spark, d).ffill("o_orderpriority", "o_orderkey", "o_custkey")[["o_orderkey", "o_orderpriority"]].df


@query("shift", "select event_id, lag(event_type) over w as before, lead(event_type) over w as after from events window w as (partition by user_id order by event_id)")
def shift(spark, d):
    f = _frame(spark, d, "events", ["event_id"], ["event_id", "user_id", "event_type"])
    return f.shift("before", "event_type", "event_id", "user_id").shift("after", "event_type", "event_id", "user_id", -1)[["event_id", "before", "after"]].df


@query("kept_rows", "select c_custkey from customer where c_custkey in (select o_custkey from orders where o_totalprice > 450000)")
def kept_rows(spark, d):
    """Source rows that a merge has left, each once."""
    pipe = Pipeline(spark)
    c = pipe.source(views.table(spark, d, "customer"), "c", ["c_custkey"])[["c_custkey"]]
    o = pipe.source(views.table(spark, d, "orders").where("o_totalprice > 450000").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), "o", ["o_orderkey"])
    return c.kept_rows(c.merge(o, on="c_custkey"), "c")


@query("lost_rows", "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_totalprice > 450000)")
def lost_rows(spark, d):
    pipe = Pipeline(spark)
    c = pipe.source(views.table(spark, d, "customer"), "c", ["c_custkey"])[["c_custkey"]]
    o = pipe.source(views.table(spark, d, "orders").where("o_totalprice > 450000").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), "o", ["o_orderkey"])
    return c.lost_rows(c.merge(o, on="c_custkey"), "c")


def _nations(spark, d):
    pipe = Pipeline(spark)
    c = pipe.source(views.table(spark, d, "customer"), "c", ["c_custkey"])[["c_nationkey"]].rename({"c_nationkey": "k"})
    s = pipe.source(views.table(spark, d, "supplier").where("s_acctbal > 8000"), "s", ["s_suppkey"])[["s_nationkey"]].rename({"s_nationkey": "k"})
    return c, s


for _name, _word, _every in (("intersect", "intersect", False), ("intersect_all", "intersect all", True), ("subtract", "except", False), ("subtract_all", "except all", True)):

    def _make_set(method, every):
        def run(spark, d):
            a, b = _nations(spark, d)
            return getattr(a, method)(b, every)

        return run

    query(_name, f"select c_nationkey as k from customer {_word} select s_nationkey from supplier where s_acctbal > 8000")(_make_set(_name.split("_")[0], _every))


@query("rollup", "select l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::bigint as gid, count(*) as n, min(l_quantity) as lo from lineitem group by rollup (l_returnflag, l_linestatus)")
def rollup(spark, d):
    f = _frame(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    return f.rollup(["l_returnflag", "l_linestatus"], F.count("*").alias("n"), F.min("l_quantity").alias("lo"))


@query("quantile_corr", "select l_returnflag, quantile_cont(l_quantity, 0.9) as q, round(corr(l_quantity, l_extendedprice), 6) as r, round(skewness_pop(l_quantity), 4) as sk from (select *, l_quantity from lineitem) group by 1".replace("skewness_pop(l_quantity)", "(avg(power(l_quantity, 3)) - 3 * avg(l_quantity) * avg(power(l_quantity, 2)) + 2 * power(avg(l_quantity), 3)) / power(stddev_pop(l_quantity), 3)"))
def quantile_corr(spark, d):
    f = _frame(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    g = f.groupby("l_returnflag").agg(q=("l_quantity", "quantile", 0.9), r=("l_quantity", "corr", "l_extendedprice"), sk=("l_quantity", "skew"))
    return g.df.select("l_returnflag", F.col("q").cast("double").alias("q"), F.round("r", 6).alias("r"), F.round("sk", 4).alias("sk"))


@query("approximate_aggregates", "select l_returnflag, true as quantile_close, true as nunique_close from lineitem group by 1")
def approximate_aggregates(spark, d):
    """Sketches instead of exact values, within 1 % of the rows and 10 % of the number of values.

    The exact number is an aggregate of its own: beside a DISTINCT, sketches would be kept for each pair of a group and a value.
    """
    by = _frame(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]).groupby("l_returnflag")
    g = by.agg(a=("l_extendedprice", "quantile", 0.5, "approx"), lo=("l_extendedprice", "quantile", 0.49), hi=("l_extendedprice", "quantile", 0.51), u=("l_partkey", "approx_nunique")).df
    n = by.agg(v=("l_partkey", "nunique")).df.withColumnRenamed("l_returnflag", "flag")
    both = g.join(n, F.col("l_returnflag").eqNullSafe(F.col("flag")))
    return both.select("l_returnflag", F.col("a").between(F.col("lo"), F.col("hi")).alias("quantile_close"), (F.abs(F.col("u") - F.col("v")) <= 0.1 * F.col("v")).alias("nunique_close"))


@query("rlike", "select p_partkey from part where regexp_matches(p_type, '^[A-Z]+ .*(TIN|STEEL)$') or starts_with(p_brand, 'Brand#1') or contains(p_brand, '#23')")
def rlike(spark, d):
    f = _frame(spark, d, "part", ["p_partkey"])
    return f[f["p_type"].rlike("^[A-Z]+ .*(TIN|STEEL)$") | f["p_brand"].startswith("Brand#1") | f["p_brand"].contains("#23")][["p_partkey"]].df


@query("date_functions", "select o_orderkey, year(o_orderdate)::int as y, month(o_orderdate)::int as m, (dayofweek(o_orderdate) + 1)::int as w, date_diff('day', timestamp '1995-01-01', o_orderdate)::int as days, date_trunc('month', o_orderdate)::timestamp as start, o_orderdate + interval 10 day as due from orders")
def date_functions(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"])
    t = f["o_orderdate"]
    g = f.assign(y=t.apply_sql("year"), m=t.apply_sql("month"), w=t.apply_sql("dayofweek"))
    g = g.query("o_orderdate IS NOT NULL")[["o_orderkey", "o_orderdate", "y", "m", "w"]].df
    return g.select("o_orderkey", "y", "m", "w", F.datediff("o_orderdate", F.lit("1995-01-01")).alias("days"), F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("start"), (F.col("o_orderdate") + F.expr("INTERVAL 10 DAYS")).alias("due"))


@query("map_functions", """with a as (select c_nationkey, c_mktsegment v, count(*) n, count(*) filter (c_acctbal > 0) m from customer group by all)
    select c_nationkey, array_to_string(list(v order by v), ',') as values, sum(n)::bigint as before, sum(m)::bigint as after, count(*) filter (m * 2 < n)::int as halved from a group by 1""")
def map_functions(spark, d):
    """Counts by value as maps: joined key by key, filtered, summed."""
    c = views.table(spark, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n"), F.count_if(F.col("c_acctbal") > 0).alias("m"))
    entries = lambda x: F.map_from_entries(F.array_sort(F.collect_list(F.struct("c_mktsegment", x))))
    maps = c.groupBy("c_nationkey").agg(entries("n").alias("a"), entries("m").alias("b"))
    change = F.map_zip_with("a", "b", lambda k, x, y: F.struct(x.alias("x"), F.coalesce(y, F.lit(0)).alias("y")))
    total = lambda m: F.aggregate(F.map_values(m), F.lit(0).cast("long"), lambda s, x: s + x)
    return maps.select("c_nationkey", F.array_join(F.map_keys("a"), ",").alias("values"), total("a").alias("before"), total("b").alias("after"), F.size(F.map_filter(change, lambda k, v: v["y"] * 2 < v["x"])).alias("halved"))


@query("string_math_url", r"""select page_id, lower(regexp_extract(url, '://([^/?#]+)', 1)) as host, regexp_extract(url, '^([a-z]+):', 1) as scheme, length(html)::int as n, upper(left(url, 4)) as head, replace(url, 'example', 'x') as short,
    round(ln(1 + length(html)), 6) as l, round(sqrt(length(html)), 6) as q, (page_id % 7)::bigint as m, lpad(page_id::varchar, 8, '0') as padded from pages""")
def string_math_url(spark, d):
    p = views.table(spark, d, "pages")
    n = F.length("html")
    return p.select("page_id", F.lower(F.parse_url("url", F.lit("HOST"))).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), n.alias("n"), F.upper(F.substring("url", 1, 4)).alias("head"), F.replace("url", F.lit("example"), F.lit("x")).alias("short"), F.round(F.log1p(n), 6).alias("l"), F.round(F.sqrt(n), 6).alias("q"), F.pmod("page_id", F.lit(7)).alias("m"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"))


@query("map_py", "select c_custkey, round(c_acctbal * 0.5 + c_nationkey, 6) as x from customer")
def map_py(spark, d):
    """A column by a vectorised Python function of columns."""

    def half(c_acctbal, c_nationkey):
        return c_acctbal * 0.5 + c_nationkey

    f = _frame(spark, d, "customer", ["c_custkey"], ["c_custkey", "c_acctbal", "c_nationkey"])
    return f.map_py("x", half, "double")[["c_custkey", "x"]].df.withColumn("x", F.round("x", 6))


@query("publish", "select c_mktsegment, count(*) as n from customer where c_acctbal > 0 group by 1")
def publish(spark, d):
    """A frame as a view that SQL users can query."""
    f = _frame(spark, d, "customer", ["c_custkey"])
    f[f["c_acctbal"] > 0].publish("prepscope_published")
    return spark.sql("SELECT c_mktsegment, count(*) AS n FROM prepscope_published GROUP BY c_mktsegment")


@query("rename_sample", "select r_regionkey as k, r_name from region")
def rename_sample(spark, d):
    """A sample of all rows is all rows, under new names."""
    return _frame(spark, d, "region", ["r_regionkey"], ["r_regionkey", "r_name"]).rename({"r_regionkey": "k"}).sample(1.0).df


@query("split_hash")
def split_hash(spark, d):
    a, b = _frame(spark, d, "orders", ["o_orderkey"]).train_test(0.75, 3)
    return a.df.select("o_orderkey", F.lit("train").alias("part")).unionAll(b.df.select("o_orderkey", F.lit("test").alias("part")))


@query("split_arithmetic", "select l_orderkey, l_linenumber, l_partkey, l_suppkey, (l_orderkey * 31 + l_linenumber) % 10 < 8 as is_train from lineitem")
def split_arithmetic(spark, d):
    return views.lines(spark, d).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "is_train")


@query("semi", "select c_custkey from customer where c_custkey in (select o_custkey from orders where o_totalprice > 400000)")
def semi(spark, d):
    pipe = Pipeline(spark)
    c = pipe.source(views.table(spark, d, "customer"), "c", ["c_custkey"])
    o = pipe.source(views.table(spark, d, "orders").where("o_totalprice > 400000").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), "o", ["o_orderkey"])
    return c.keep_in(o, ["c_custkey"])[["c_custkey"]].df


@query("anti", "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_totalprice > 400000)")
def anti(spark, d):
    pipe = Pipeline(spark)
    c = pipe.source(views.table(spark, d, "customer"), "c", ["c_custkey"])
    o = pipe.source(views.table(spark, d, "orders").where("o_totalprice > 400000").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), "o", ["o_orderkey"])
    return c.drop_in(o, ["c_custkey"])[["c_custkey"]].df


_CLICKS = "(select event_id, user_id, ts from events where event_type = 'purchase')"
_VIEWS = "(select event_id as vid, user_id, ts from events where event_type = 'view')"


@query("asof", f"select p.event_id, v.vid as event_id_match from {_CLICKS} p asof left join {_VIEWS} v on p.user_id = v.user_id and p.ts >= v.ts")
def asof(spark, d):
    e = views.table(spark, d, "events")
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'view'").select("event_id", "user_id", "ts")
    return joins.merge_asof(left, right, "ts", "ts", "user_id", ["event_id"], tie="event_id").select("event_id", "event_id_match")


@query("asof_forward", f"select p.event_id, v.vid as event_id_match from {_CLICKS} p asof left join {_VIEWS} v on p.user_id = v.user_id and p.ts <= v.ts")
def asof_forward(spark, d):
    e = views.table(spark, d, "events")
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'view'").select("event_id", "user_id", "ts")
    return joins.merge_asof(left, right, "ts", "ts", "user_id", ["event_id"], "forward", tie="event_id").select("event_id", "event_id_match")


@query("range_join", "select c_custkey, p_size, count(*) as n from customer join (select distinct p_size, p_size * 100.0 as lo, p_size * 100.0 + 250 as hi from part) p on c_acctbal between lo and hi group by all")
def range_join(spark, d):
    c = views.table(spark, d, "customer").select("c_custkey", "c_acctbal")
    p = views.table(spark, d, "part").select("p_size").distinct().select("p_size", (F.col("p_size") * 100.0).alias("lo"), (F.col("p_size") * 100.0 + 250).alias("hi"))
    return joins.merge_range(c, p, "c_acctbal", "lo", "hi", 250.0).groupBy("c_custkey", "p_size").agg(F.count("*").alias("n"))


@query("interval_join", f"select p.event_id, v.vid as event_id_y from {_CLICKS} p join {_VIEWS} v on p.user_id = v.user_id and date_diff('second', date_trunc('second', p.ts), date_trunc('second', v.ts)) between -3600 and 1800")
def interval_join(spark, d):
    e = views.table(spark, d, "events")
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'view'").select(F.col("event_id").alias("event_id_y"), "user_id", F.col("ts").alias("ts_y"))
    return joins.merge_interval(left, right, "ts", "ts_y", "user_id", 3600, 1800).select("event_id", "event_id_y")


@query("theta_join", "select r.r_regionkey, n.n_nationkey from region r join nation n on r.r_regionkey < n.n_regionkey")
def theta_join(spark, d):
    pipe = Pipeline(spark)
    r, n = pipe.source(views.table(spark, d, "region"), "region", ["r_regionkey"]), pipe.source(views.table(spark, d, "nation"), "nation", ["n_nationkey"])
    return r.merge_on(n, "l.r_regionkey < r.n_regionkey")[["r_regionkey", "n_nationkey"]].df


@query("fillna_where_clip", f"{_H} select o_orderkey, coalesce(o_orderpriority, 'none') as p, case when o_totalprice > 250000 then o_totalprice end as w, case when o_totalprice is null then null else least(300000, greatest(100000, o_totalprice)) end as c from histories")
def fillna_where_clip(spark, d):
    f = _marked(spark, d)
    t = f["o_totalprice"]
    return f.assign(p=f["o_orderpriority"].fillna("none"), w=t.where(t > 250000), c=t.clip(100000.0, 300000.0))[["o_orderkey", "p", "w", "c"]].df


@query("text_predicates", "select p_partkey from part where p_type like '%A%' and p_brand >= 'Brand#2' and p_size between 10 and 20")
def text_predicates(spark, d):
    f = _frame(spark, d, "part", ["p_partkey"])
    return f[f["p_type"].like("%A%") & (f["p_brand"] >= "Brand#2") & f["p_size"].between(10, 20)][["p_partkey"]].df


@query("astype", "select o_orderkey, cast(floor(o_totalprice) as bigint) as i, try_cast(left(o_orderpriority, 1) as bigint) as p, try_cast(o_orderpriority as bigint) as bad from orders")
def astype(spark, d):
    f = _frame(spark, d, "orders", ["o_orderkey"])
    g = f.assign(i=f["o_totalprice"].apply_sql("floor").astype(int), p=f["o_orderpriority"].apply_sql("left", 1).astype(int, "null"), bad=f["o_orderpriority"].astype(int, "null"))
    return g[["o_orderkey", "i", "p", "bad"]].df


@query("head_sorted", "select o_orderkey from orders order by o_orderkey limit 7")
def head_sorted(spark, d):
    return _frame(spark, d, "orders", ["o_orderkey"]).head(7)[["o_orderkey"]].df


@query("nlargest", "select c_custkey from customer order by c_acctbal desc, c_custkey limit 9")
def nlargest(spark, d):
    return _frame(spark, d, "customer", ["c_custkey"]).nlargest(9, "c_acctbal")[["c_custkey"]].df


@query("top_k_per_group", "select c_custkey, c_mktsegment from (select *, row_number() over (partition by c_mktsegment order by c_acctbal desc, c_custkey) r from customer) where r <= 3")
def top_k_per_group(spark, d):
    return _frame(spark, d, "customer", ["c_custkey"]).top_k(3, "c_acctbal", "c_mktsegment")[["c_custkey", "c_mktsegment"]].df


@query("value_counts", "select c_mktsegment, count(*) as \"count\", count(*)::double / (select count(*) from customer)::double as proportion from customer group by 1")
def value_counts(spark, d):
    return _frame(spark, d, "customer", ["c_custkey"]).value_counts("c_mktsegment", True)


@query("crosstab", "select o_orderstatus, count(*) filter (o_orderpriority = '1-URGENT') as \"1-URGENT\", count(*) filter (o_orderpriority = '5-LOW') as \"5-LOW\" from orders group by 1")
def crosstab(spark, d):
    return joins.crosstab(views.table(spark, d, "orders"), "o_orderstatus", "o_orderpriority", ["1-URGENT", "5-LOW"])


@query("grouping_sets", "select l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::bigint as gid, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def grouping_sets(spark, d):
    return joins.grouping_sets(views.table(spark, d, "lineitem"), [["l_returnflag"], ["l_linestatus"], []], F.count("*").alias("n"))


@query("rolling_ratio", "select event_id, count(*) filter (event_type = 'error') over w as errors, count(*) over w as n from events window w as (partition by user_id order by ts, event_id rows between 9 preceding and current row)")
def rolling_ratio(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-9, 0)
    return views.table(spark, d, "events").select("event_id", F.count_if(F.col("event_type") == "error").over(w).alias("errors"), F.count("*").over(w).alias("n"))


@query("explode_tokens", "select conv_id, turn, unnest(string_split(text, ' ')) as word from conversations")
def explode_tokens(spark, d):
    pipe = Pipeline(spark)
    f = pipe.source(views.table(spark, d, "conversations").select("conv_id", "turn", F.split("text", " ").alias("word")), "conv", ["conv_id", "turn"])
    return f.explode("word").df


@query("json_field", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events")
def json_field(spark, d):
    return views.table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("pandas_fallback", "select c_custkey, c_acctbal * 2 as twice from customer where c_acctbal > 0")
def pandas_fallback(spark, d):
    f = _frame(spark, d, "customer", ["c_custkey"], ["c_custkey", "c_acctbal"])
    g = f.fallback(lambda p: p[p.c_acctbal > 0].assign(twice=p.c_acctbal * 2), "c_custkey long, c_acctbal double, __tid_customer long, twice double")
    return g[["c_custkey", "twice"]].df
