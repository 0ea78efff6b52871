"""Queries of the feature transformers."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..features import Binarizer, ColumnMap, Imputer, KBins, OneHot, Scaler, binarize, label_binarize
from ..workloads import views
from .base import query

_H = views.with_views("histories")
_L = views.with_views("lines")


def _text(c: str):
    return F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)


@query("impute_most_frequent", f"{_H}, m as (select o_orderpriority v from histories where o_orderpriority is not null group by 1 order by count(*) desc, 1 limit 1) select o_orderkey, coalesce(o_orderpriority, (select v from m)) as o_orderpriority from histories")
def impute_most_frequent(spark, d):
    h = views.histories(spark, d).select("o_orderkey", "o_orderpriority")
    return Imputer("most_frequent").fit(h, ["o_orderpriority"]).transform(h)


@query("impute_constant", f"{_H} select o_orderkey, coalesce(o_orderpriority, 'missing') as o_orderpriority from histories")
def impute_constant(spark, d):
    h = views.histories(spark, d).select("o_orderkey", "o_orderpriority")
    return Imputer("constant", "missing").fit(h, ["o_orderpriority"]).transform(h)


_C = "(select c_custkey, case when c_acctbal >= 0 then c_acctbal end b from customer)"


def _balances(spark, d):
    return views.table(spark, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") >= 0, F.col("c_acctbal")).alias("b"))


@query("impute_mean", f"select c_custkey, round(coalesce(b, (select avg(b) from {_C})), 6) as b from {_C}")
def impute_mean(spark, d):
    c = _balances(spark, d)
    return Imputer("mean").fit(c, ["b"]).transform(c).withColumn("b", F.round("b", 6))


@query("impute_median", f"select c_custkey, round(coalesce(b, (select median(b) from {_C})), 6) as b from {_C}")
def impute_median(spark, d):
    c = _balances(spark, d)
    return Imputer("median").fit(c, ["b"]).transform(c).withColumn("b", F.round("b", 6))


@query("onehot", "with k as (select list(distinct o_orderstatus order by o_orderstatus) c from orders) select o_orderkey, array_to_string(list_transform((select c from k), lambda v: (v = o_orderstatus)::int), ',') as o_orderstatus from orders")
def onehot(spark, d):
    o = views.table(spark, d, "orders").select("o_orderkey", "o_orderstatus")
    return OneHot().fit(o, ["o_orderstatus"]).transform(o).select("o_orderkey", _text("o_orderstatus"))


@query("onehot_unknown", f"{_H}, k as (select list(distinct o_orderpriority order by o_orderpriority) c from histories where o_totalprice < 300000 and o_orderpriority <> '1-URGENT') select o_orderkey, array_to_string(list_transform((select c from k), lambda v: coalesce(v = o_orderpriority, false)::int), ',') as o_orderpriority from histories")
def onehot_unknown(spark, d):
    """Unknown categories and nulls give zeros."""
    h = views.histories(spark, d).select("o_orderkey", "o_orderpriority", "o_totalprice")
    m = OneHot().fit(h.where("o_totalprice < 300000 and o_orderpriority <> '1-URGENT'"), ["o_orderpriority"])
    return m.transform(h).select("o_orderkey", _text("o_orderpriority"))


@query("onehot_null_category", f"{_H}, k as (select list(distinct o_orderpriority order by o_orderpriority) c from histories where o_orderpriority is not null) select o_orderkey, array_to_string(list_append(list_transform((select c from k), lambda v: coalesce(v = o_orderpriority, false)::int), (o_orderpriority is null)::int), ',') as o_orderpriority from histories")
def onehot_null_category(spark, d):
    h = views.histories(spark, d).select("o_orderkey", "o_orderpriority")
    return OneHot(null_as="category").fit(h, ["o_orderpriority"]).transform(h).select("o_orderkey", _text("o_orderpriority"))


@query("scale", "select l_orderkey, l_linenumber, l_partkey, l_suppkey, round((l_quantity - (select avg(l_quantity) from lineitem)) / (select stddev_pop(l_quantity) from lineitem), 6) as q, round((l_extendedprice - (select avg(l_extendedprice) from lineitem)) / (select stddev_pop(l_extendedprice) from lineitem), 6) as p from lineitem")
def scale(spark, d):
    li = views.table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_quantity").alias("q"), F.col("l_extendedprice").alias("p"))
    got = Scaler().fit(li, ["q", "p"]).transform(li)
    return got.withColumns({c: F.round(c, 6) for c in ("q", "p")})


@query("scale_constant", "select r_regionkey, 0.0::double as x from region")
def scale_constant(spark, d):
    r = views.table(spark, d, "region").select("r_regionkey", F.lit(5.0).alias("x"))
    return Scaler().fit(r, ["x"]).transform(r)


def _bins(k: int, fit: str, table: str = "orders") -> str:
    return f"""with f as (select min(o_totalprice) lo, (max(o_totalprice) - min(o_totalprice)) / {k} step from orders where {fit})
    select o_orderkey, least({k - 1}, greatest(0, floor((o_totalprice - (select lo from f)) / (select step from f))))::int as bin from {table}"""


@query("kbins_ordinal", _bins(4, "o_totalprice between 50000 and 400000"))
def kbins_ordinal(spark, d):
    """Fitted on a part; values outside go to the end bins."""
    o = views.table(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").alias("bin"))
    return KBins(4).fit(o.where("bin between 50000 and 400000"), ["bin"]).transform(o)


@query("kbins_onehot", f"select o_orderkey, array_to_string(list_transform(range(4), lambda i: (i = bin)::int), ',') as bin from ({_bins(4, 'true')})")
def kbins_onehot(spark, d):
    o = views.table(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").alias("bin"))
    return KBins(4, "onehot").fit(o, ["bin"]).transform(o).select("o_orderkey", _text("bin"))


@query("kbins_quantile", "with f as (select quantile_cont(o_totalprice, [0.25, 0.5, 0.75]) q from orders) select o_orderkey, ((o_totalprice >= (select q[1] from f))::int + (o_totalprice >= (select q[2] from f))::int + (o_totalprice >= (select q[3] from f))::int)::int as bin from orders")
def kbins_quantile(spark, d):
    o = views.table(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").alias("bin"))
    return KBins(4, strategy="quantile").fit(o, ["bin"]).transform(o)


@query("kbins_constant", "select r_regionkey, 0::int as x from region")
def kbins_constant(spark, d):
    r = views.table(spark, d, "region").select("r_regionkey", F.lit(5.0).alias("x"))
    return KBins(4).fit(r, ["x"]).transform(r)


_KEYS = "l_orderkey, l_linenumber, l_partkey, l_suppkey"


def _quantity(spark, d):
    return views.table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_quantity").alias("q"))


@query("binarize", f"select {_KEYS}, (l_quantity >= 25)::int as q from lineitem")
def binarize_query(spark, d):
    x = _quantity(spark, d)
    return Binarizer(25.0).fit(x, ["q"]).transform(x)


@query("binarize_strict", f"select {_KEYS}, (l_quantity > 25)::int as q from lineitem")
def binarize_strict(spark, d):
    return _quantity(spark, d).withColumn("q", F.expr(binarize("q", 25.0, semantics="library")))


@query("label_binarize", "select l_orderkey, l_linenumber, l_partkey, l_suppkey, (l_linestatus = 'O')::int as label from lineitem")
def label_binarize_query(spark, d):
    return views.table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.expr(label_binarize("l_linestatus", ["O", "F"])).alias("label"))


@query("label_binarize_multi", "select o_orderkey, concat_ws(',', (o_orderstatus = 'F')::int, (o_orderstatus = 'O')::int, (o_orderstatus = 'P')::int) as label from orders")
def label_binarize_multi(spark, d):
    return views.table(spark, d, "orders").withColumn("label", F.expr(label_binarize("o_orderstatus", ["P", "O", "F"]))).select("o_orderkey", _text("label"))


@query(
    "fit_train_apply_test",
    f"""{_L}, t as (select * from lines where is_train), m as (select l_returnflag v from t where l_returnflag is not null group by 1 order by count(*) desc, 1 limit 1)
    select {_KEYS}, coalesce(l_returnflag, (select v from m)) as l_returnflag, round((l_quantity - (select avg(l_quantity) from t)) / (select stddev_pop(l_quantity) from t), 6) as l_quantity from lines where not is_train""",
)
def fit_train_apply_test(spark, d):
    li = views.lines(spark, d)
    m = ColumnMap({"l_returnflag": [Imputer("most_frequent")], "l_quantity": [Scaler()]}).fit(li.where("is_train"))
    got = m.transform(li.where("not is_train"))
    return got.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", F.round("l_quantity", 6).alias("l_quantity"))


@query("impute_then_scale", f"with x as (select c_custkey, coalesce(b, (select avg(b) from {_C})) b from {_C}) select c_custkey, coalesce(nullif(round((b - (select avg(b) from x)) / (select stddev_pop(b) from x), 6), 0), 0.0::double) as b from x")
def impute_then_scale(spark, d):
    """A chain: the scaler's statistics see imputed values."""
    c = _balances(spark, d)
    return ColumnMap({"b": [Imputer("mean"), Scaler()]}).fit_transform(c).withColumn("b", F.expr("coalesce(nullif(round(b, 6), 0D), 0D)"))  # no negative zero
