"""Derived sources over the given tables, each with the same text for DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

COUNTIES = [f"NATION_{i}" for i in (0, 1, 2, 5, 6, 7)]

# Names of views as WITH blocks for the oracle; tables are the driver's views.
ORACLE = {
    "patients": "select c_custkey, c_name, c_mktsegment, n_name, c_acctbal, r_name, c_nationkey from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
    "histories": "select o_orderkey, o_custkey, nullif(o_orderpriority, '4-NOT SPECIFIED') o_orderpriority, o_totalprice, o_orderdate from orders",
    "histories_1": "select o_orderkey, o_custkey, o_orderpriority, o_totalprice from (select *, row_number() over (partition by o_custkey order by o_orderdate, o_orderkey) n from histories) where n = 1",
    "orders_train": "select o_orderkey, o_orderstatus, o_totalprice, nullif(o_orderpriority, '4-NOT SPECIFIED') o_orderpriority from orders where o_orderdate < timestamp '2000-01-01'",
    "orders_test": "select o_orderkey, o_orderstatus, o_totalprice, nullif(o_orderpriority, '4-NOT SPECIFIED') o_orderpriority from orders where o_orderdate >= timestamp '2000-01-01'",
    "labelled_docs": "select d.doc_id, d.lang, d.source, d.n_chars, l.quality, l.toxic from documents d left join labels l on d.doc_id = l.doc_id",
    "lines": "select l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, nullif(l_returnflag, 'N') l_returnflag, l_linestatus, (l_orderkey * 31 + l_linenumber) % 10 < 8 as is_train from lineitem",
}


def with_views(*names: str) -> str:
    """WITH blocks of the named views, for an oracle text."""
    need = [n for n in ORACLE if n in names or (n == "histories" and "histories_1" in names)]
    return "with " + ", ".join(f"{n} as ({ORACLE[n]})" for n in need)


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def patients(spark: SparkSession, d: str) -> DataFrame:
    """One row per customer; nation and region have fixed sizes."""
    small = table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(spark, d, "customer").join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_name", "c_mktsegment", "n_name", "c_acctbal", "r_name", "c_nationkey")


def marked(df: DataFrame, column: str, marker: str) -> DataFrame:
    return df.withColumn(column, F.nullif(F.col(column), F.lit(marker)))


def histories(spark: SparkSession, d: str) -> DataFrame:
    return marked(table(spark, d, "orders"), "o_orderpriority", "4-NOT SPECIFIED").select("o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice", "o_orderdate")


def histories_1(spark: SparkSession, d: str) -> DataFrame:
    """The first order of each customer."""
    h = histories(spark, d)
    first = h.groupBy("o_custkey").agg(F.min_by(F.struct("o_orderkey", "o_orderpriority", "o_totalprice"), F.struct("o_orderdate", "o_orderkey")).alias("x"))
    return first.select("x.o_orderkey", "o_custkey", "x.o_orderpriority", "x.o_totalprice")


def orders_split(spark: SparkSession, d: str, train: bool) -> DataFrame:
    o = marked(table(spark, d, "orders"), "o_orderpriority", "4-NOT SPECIFIED")
    cut = F.lit("2000-01-01").cast("timestamp_ntz")
    return o.where(F.col("o_orderdate") < cut if train else F.col("o_orderdate") >= cut).select("o_orderkey", "o_orderstatus", "o_totalprice", "o_orderpriority")


def labelled_docs(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents").select("doc_id", "lang", "source", "n_chars")
    return docs.join(table(spark, d, "labels").select("doc_id", "quality", "toxic"), "doc_id", "left")


def lines(spark: SparkSession, d: str) -> DataFrame:
    li = marked(table(spark, d, "lineitem"), "l_returnflag", "N")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_returnflag", "l_linestatus", ((F.col("l_orderkey") * 31 + F.col("l_linenumber")) % 10 < 8).alias("is_train"))


def replicate(df: DataFrame, factor: int, keys: list[str] = (), shift: int = 10**9) -> DataFrame:
    """``factor`` copies of each row; keys are shifted per copy, so that joins between copies of one factor do not explode."""
    out = df.withColumn("__copy", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))))
    for k in keys:
        out = out.withColumn(k, F.col(k).cast("long") + F.col("__copy").cast("long") * shift)
    return out.drop("__copy")
