"""Catalogue queries on tables with odd rows, against their DuckDB texts."""

import datetime
import os

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import functions as F

from prepscope import baselines, catalogue


def plain(rows):
    return sorted((tuple(repr(v) for v in r) for r in rows), key=str)


def same(spark, name, d):
    con = duckdb.connect()
    for f in os.listdir(d):
        path = f"{d}/{f}/*.parquet" if os.path.isdir(f"{d}/{f}") else f"{d}/{f}"
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from read_parquet('{path}')")
    df, cur = catalogue.queries()[name](spark, d), con.execute(catalogue.oracle_sql()[name])
    columns = [x[0] for x in cur.description]
    want = plain(cur.fetchall())
    assert sorted(columns) == sorted(df.columns) and want
    assert plain(tuple(r[c] for c in columns) for r in df.collect()) == want


def test_local_library_in_pieces(spark, tmp_path, monkeypatch):
    """Customers whose orders span batches, keys, segments and regions that are null; no table comes to the driver."""
    d = str(tmp_path)
    write = lambda rows, schema, name: spark.createDataFrame(rows, schema).write.parquet(f"{d}/{name}.parquet")
    write([(0, "R0"), (1, None)], "r_regionkey int, r_name string", "region")
    write([(i, f"NATION_{i}", i % 2) for i in range(4)], "n_nationkey int, n_name string, n_regionkey int", "nation")
    customers = [(k, f"c{k}", k % 4, float(k), [None, "A", "B"][k % 3]) for k in range(1, 13)]
    write([*customers, (None, "none", 0, 0.0, "A"), (99, "idle", 0, 0.0, "idle")], "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string", "customer")
    owner = lambda n: None if n % 11 == 0 else 5 if n % 2 else n % 15
    orders = [(n, owner(n), "F", None if n % 13 == 0 else float(n * 37 % 101), datetime.datetime(1999, 1, 1), "1-URGENT") for n in range(200)]
    write(orders, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string", "orders")

    def refuse(*_, **__):
        raise AssertionError("a table comes to the driver")

    monkeypatch.setattr(baselines.local_pandas, "to_pandas", refuse)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    try:
        same(spark, "baseline_pandas_w1", d)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


def test_sketches_keep_their_bounds_in_every_group(spark, tmp_path):
    """100 groups of 5000 parts each, and rows without a group; no sketch is kept for each part."""
    n = F.col("id")
    rows = spark.range(500_000).select(n.alias("l_orderkey"), F.lit(1).alias("l_linenumber"), n.alias("l_partkey"), F.lit(1).cast("long").alias("l_suppkey"), (n * 7919 % 10007).cast("double").alias("l_extendedprice"), F.nullif((n % 100).cast("string"), F.lit("99")).alias("l_returnflag"))
    rows.write.parquet(f"{tmp_path}/lineitem.parquet")
    same(spark, "approximate_aggregates", str(tmp_path))
    plan = catalogue.queries()["approximate_aggregates"](spark, str(tmp_path))._jdf.queryExecution().executedPlan().toString()
    assert not [x for x in plan.splitlines() if "percentile" in x and "l_partkey" in x.split("functions=")[0]]


def test_sliding_windows_over_rounded_seconds(spark, tmp_path):
    """Times within a microsecond of each half second before and after the windows' bounds."""
    start = datetime.datetime(2024, 1, 9, 18)
    near = [start + datetime.timedelta(hours=h, seconds=s, microseconds=u) for h in (0, 6, 24) for s in (-2, -1, 0, 1) for u in (0, 1, 499_999, 500_000, 500_001, 816_118, 999_999)]
    kinds = [["view", "click", None][n % 3] for n in range(len(near))]
    pq.write_table(pa.table({"event_id": range(len(near)), "ts": pa.array(near, pa.timestamp("us")), "event_type": kinds}), f"{tmp_path}/events.parquet")
    same(spark, "stream_sliding", str(tmp_path))
