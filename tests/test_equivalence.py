"""Ways that must agree, and plans that must hold."""

import pytest
from pyspark.sql import functions as F

from prepscope import baselines, functions, measure, sources, streaming, tids
from prepscope.execute import Runner
from prepscope.inspect import ratios, restore
from prepscope.operators.frame import Pipeline
from prepscope.plans import sqlgen
from prepscope.plans.expr import Expr
from prepscope.workloads import pipelines, views

SF = "/root/testdata/sf0.001"


def outcome(rows):
    return sorted((r["step"].split("_")[1], r["column"], str(r["value"]), r["cnt_before"], r["cnt_after"]) for r in rows)


@pytest.mark.parametrize("name", ["w1", "w2", "w3"])
def test_modes_agree(spark, name):
    want = None
    for options, mode, mat, bar in [({}, "fused", False, False), ({}, "cte", False, False), ({}, "view", False, False), ({}, "view", True, False), ({}, "cte", False, True), ({"restore": "join", "array_tids": True}, "fused", False, False)]:
        b = pipelines.BUILD[name](spark, SF, **options)
        r = Runner(b.pipe, mode, mat, bar).run(b.frame, columns=b.sensitive)
        got = outcome(r.compared), sorted(map(str, r.final.collect()))
        want = want or got
        assert got == want, (mode, mat, bar, options)


def test_chained_form_equals_folded_and_joins_more(spark):
    b = pipelines.w1(spark, SF)
    chained, folded = Runner(b.pipe, "cte", False, fold="none").final(b.frame), Runner(b.pipe, "cte", False).final(b.frame)
    assert measure.same_rows(chained, folded)
    joins = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("Join ")
    assert joins(chained) > joins(folded)


def test_baselines_agree(spark):
    b = pipelines.w5(spark, SF, 3)
    key = lambda rows: sorted((r["column"], str(r["value"]), r["cnt"]) for r in rows if r["step"] == b.frame.step.name)
    naive, queries = baselines.naive_rerun.inspect(b.frame, b.sensitive)
    rows = baselines.row_annotation.inspect(b.frame, b.sensitive)
    hist, _ = Runner(b.pipe).histograms(b.frame, b.sensitive)
    assert key(naive) == key(rows) == key([r.asDict() for r in hist.collect()])
    assert queries == 6  # three columns, at the source and at the filter


@pytest.mark.parametrize("name", ["w1", "w2", "w3", "w4"])
def test_local_library_agrees(spark, name):
    b = pipelines.BUILD[name](spark, SF)
    local = baselines.local_pandas.run(name, baselines.local_pandas.load(spark, SF, name))["frame"]
    ours = b.frame.df.toPandas()
    assert len(local) == len(ours) and local["label"].astype(int).sum() == ours["label"].astype(int).sum()


def test_identifiers_do_not_depend_on_files(spark, tmp_path):
    path = str(tmp_path / "many")
    views.table(spark, SF, "lineitem").repartition(7).write.parquet(path)
    got = tids.by_file(spark, path, "x").select("__tid_x", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    n = got.count()
    assert got.select("__tid_x").distinct().count() == n == 6000
    again = tids.by_file(spark, path, "x").where("l_quantity > 25").select(*got.columns)  # stable under filters and re-evaluation
    assert again.exceptAll(got).isEmpty()
    pos = tids.with_position(spark, path)
    assert pos.agg(F.min("__pos"), F.max("__pos"), F.count_distinct("__pos")).first() == (0, n - 1, n)
    assert tids.fingerprint(spark, path).count() == 7
    pipe = Pipeline(spark, ["l_returnflag"], restore="join")
    f = pipe.read_parquet(path, "x")
    cur = f[f["l_quantity"] > 25][["l_tax"]]
    a = restore.by_join(cur.step.df, "__tid_x", f.step.df, "__tid_x", ["l_returnflag"])
    b = ratios.histogram(f[f["l_quantity"] > 25].df, ["l_returnflag"])
    assert measure.same_rows(a, b)


def test_position_column_and_csv(spark, tmp_path):
    p = tmp_path / "a.csv"
    p.write_text(",name,score\n0,ann,1.5\n1,?,2\n2,bob,\n")
    df = sources.read_csv(spark, str(p), na_values=["?"])
    assert sources.detect_position_column(df) == df.columns[0]
    rows = df.collect()
    assert [r["name"] for r in rows] == ["ann", None, "bob"] and [r["score"] for r in rows] == [1.5, 2.0, None]
    pipe = Pipeline(spark)
    f = pipe.read_csv(str(p), "a", na_values=["?"])
    assert f.dropna().df.count() == 1


def test_replication_leaves_ratios(spark):
    one, three = (Runner((b := pipelines.w1(spark, SF, factor=f)).pipe).run(b.frame, columns=b.sensitive).compared for f in (1, 3))
    change = lambda rows: sorted((r["step"], r["column"], r["value"], round(r["change"], 12)) for r in rows)
    assert change(one) == change(three)


def test_shares_sum_to_one_and_changes_to_nothing(spark):
    b = pipelines.w1(spark, SF)
    r = Runner(b.pipe).run(b.frame, columns=b.sensitive)
    for step in {x["step"] for x in r.compared}:
        for c in b.sensitive:
            own = [x for x in r.compared if (x["step"], x["column"]) == (step, c)]
            assert sum(x["ratio_after"] for x in own) == pytest.approx(1) and sum(x["change"] for x in own) == pytest.approx(0)


def test_plans(spark):
    b = pipelines.w5(spark, SF, 5)
    hist, _ = Runner(b.pipe).histograms(b.frame, b.sensitive)
    cost = measure.plan_cost(hist)
    assert cost["scans"] == 1 and cost["nested_loops"] == 0 and cost["python"] == 0 and cost["single_partition"] == 0
    b = pipelines.w1(spark, SF)
    cost, bare = measure.plan_cost(b.frame.df), measure.plan_cost(pipelines.w1(spark, SF, sensitive=()).frame.df)
    assert cost["nested_loops"] == 0 and cost["scans"] == bare["scans"] and cost["exchanges"] == bare["exchanges"]  # nothing is inspected
    kept = Pipeline(spark).read_parquet(f"{SF}/lineitem.parquet", "x", ["l_orderkey"])
    plan = kept[kept["l_quantity"] > 40][["l_tax"]].df._jdf.queryExecution().executedPlan().toString()
    assert "l_comment" not in plan and "l_shipdate" not in plan.split("ReadSchema")[1]


def test_one_pass_for_all_that_hangs_on_a_step(spark):
    b = pipelines.w1(spark, SF)
    run = Runner(b.pipe)
    hist, order = run.histograms(b.frame, b.sensitive)
    assert [b.pipe.steps.steps[i].op for i in run.staged] == ["merge"]
    text = hist._jdf.queryExecution().sparkPlan().toString()
    scans = [x for x in text.splitlines() if "FileScan" in x]
    # each table once: the source for its own ratios (three tables), the others in what was staged
    assert len([x for x in scans if "customer" in x]) == 1 and not [x for x in scans if "orders" in x]
    assert len([x for x in scans if "q002_merge" in x]) == 3
    pipe = Pipeline(spark, ["l_returnflag"])
    f = pipe.source(views.table(spark, SF, "lineitem"), "lines", pipelines.LINE_KEY)
    for n in range(8):
        f = f.query(f"l_quantity > {n}")
    assert measure.plan_cost(Runner(pipe).histograms(f, ["l_returnflag"])[0])["scans"] == 1


def test_folded_steps_are_not_evaluated_on_rows_that_are_gone(spark):
    pipe = Pipeline(spark, ["g"])
    f = pipe.from_rows([(1, "a", 0), (2, "b", 5), (3, "a", 2), (4, "b", 0)], "i int, g string, v int", "t", ["i"])
    f = f.query("v <> 0")
    f = f._assign("w", Expr("sql", ("100 div `v`",)))  # fails on zero
    f = f.query("w > 30")
    got = sorted((r["step"][:4], r["value"], r["cnt"]) for r in Runner(pipe).histograms(f, ["g"])[0].collect())
    assert got == [("q001", "a", 1), ("q001", "b", 1), ("q003", "a", 1), ("sour", "a", 2), ("sour", "b", 2)]


def test_views_do_not_stay(spark):
    before = {t.name for t in spark.catalog.listTables()}
    b = pipelines.w1(spark, SF)
    for mode in ("fused", "cte", "view"):
        Runner(b.pipe, mode).run(b.frame, columns=b.sensitive)
    assert {t.name for t in spark.catalog.listTables()} == before


def test_inspection_text_without_running(spark):
    b = pipelines.w1(spark, SF)
    text = Runner(b.pipe, "cte", False).inspection_text(b.frame, b.sensitive)
    assert len(text) == 10 and all(t.startswith("WITH") for t in text.values())
    run = Runner(b.pipe, "cte", False)
    step = b.frame.step
    got = run.sql(step, sqlgen.histogram(step, "r_name", b.pipe.origin["patients"], lambda s, h: False), also=[b.pipe.origin["patients"]])
    want = [r for r in run.histograms(b.frame, ["r_name"])[0].collect() if r.step == step.name]
    assert sorted(got.collect()) == sorted(want)


def test_positions_of_files_need_no_sort(spark, tmp_path):
    path = str(tmp_path / "many")
    views.table(spark, SF, "customer").repartition(5).write.parquet(path)
    pipe = Pipeline(spark)
    a, o = pipe.read_parquet(path, "a"), pipe.read_parquet(f"{SF}/orders.parquet", "o")
    both = a[["c_custkey"]].assign(x=o["o_totalprice"])
    assert "rangepartitioning" not in both.df._jdf.queryExecution().executedPlan().toString()
    order = sorted(p for p in __import__("os").listdir(path) if p.endswith(".parquet"))
    keys = [r.c_custkey for p in order for r in spark.read.parquet(f"{path}/{p}").collect()]
    prices = [r.o_totalprice for r in spark.read.parquet(f"{SF}/orders.parquet").collect()]
    assert sorted(map(tuple, both.df.collect())) == sorted(zip(keys, prices))


def test_csv_staged_once(spark, tmp_path):
    (tmp_path / "a.csv").write_text("name,score\nann,1\nbob,2\n")
    pipe = Pipeline(spark)
    f = pipe.read_csv(str(tmp_path / "a.csv"), "a", staged=True)
    assert sorted((r["name"], r["__tid_a"]) for r in f.step.df.collect()) == [("ann", 0), ("bob", 1)]


def test_split_by_hash_equals_definition(spark):
    import struct

    xxhash = pytest.importorskip("xxhash")
    f = Pipeline(spark).source(views.table(spark, SF, "orders"), "o", ["o_orderkey"])
    a, b = f.train_test(0.75, 3)

    def of(v):
        signed = xxhash.xxh64_intdigest(struct.pack("<q", 3), xxhash.xxh64_intdigest(struct.pack("<q", v), 42))
        return (signed - (1 << 64) if signed >> 63 else signed) % 1000

    keys = [r.o_orderkey for r in f.df.select("o_orderkey").collect()]
    assert {r.o_orderkey for r in a.df.collect()} == {k for k in keys if of(k) < 750}
    assert {r.o_orderkey for r in b.df.collect()} == {k for k in keys if of(k) >= 750}


def test_fits_keep_no_group_in_one_row(spark):
    from prepscope.features import transformers as fx

    rows = spark.createDataFrame([(i, float(i % 7) if i % 5 else None, f"c{i % 3}") for i in range(200)], "i int, v double, c string").repartition(5)
    values = sorted(r.v for r in rows.collect() if r.v is not None)
    import numpy as np

    shares = [0.0, 0.1, 0.25, 0.5, 0.9, 1.0]
    assert fx.quantiles(rows, "v", shares) == pytest.approx([float(np.quantile(values, q)) for q in shares])
    assert fx.quantiles(rows.where("false"), "v", [0.5]) == [None]
    assert fx.Imputer("most_frequent").fit(rows, ["c"]).chains["c"][0].value == "c0"
    many = spark.range(fx.MAX_CATEGORIES + 5).selectExpr("CAST(id AS STRING) AS c")
    with pytest.raises(ValueError, match="too many categories"):
        fx.OneHot().fit(many, ["c"])


def test_buckets_spare_the_shuffle(spark):
    f = Pipeline(spark).source(views.table(spark, SF, "orders"), "o", ["o_orderkey"]).step.df
    got = restore.by_buckets(f, "__tid_o", f, "__tid_o", ["o_orderstatus"], buckets=4)
    plan = got._jdf.queryExecution().sparkPlan().toString()
    assert "SortMergeJoin" in plan and plan.count("Exchange") == 0
    assert measure.same_rows(got, ratios.histogram(f, ["o_orderstatus"]))


def test_second_engine_reads_the_text(spark):
    import duckdb

    b = pipelines.w2(spark, SF, restore="join")
    run = Runner(b.pipe, "cte", False)
    target = b.frame[["o_orderkey", "o_orderstatus", "label"]].step
    text = sqlgen.ansi(run.text(target))
    con = duckdb.connect()
    for s in b.pipe.steps.reachable(target):
        if s.op == "read":
            con.register("t", b.pipe.raw[s.id].toArrow())
            con.execute(f"create table {sqlgen.SOURCE_VIEW.format(s.rel)} as select * from t")
    assert sorted(con.execute(text).fetchall()) == sorted(map(tuple, run.sql(target).collect()))


def test_stream_equals_batch_over_many_small_batches(spark, tmp_path):
    views.table(spark, SF, "events").repartition(5).write.parquet(str(tmp_path / "ev"))
    schema = spark.read.parquet(str(tmp_path / "ev")).schema
    stream = streaming.read(spark, str(tmp_path / "ev"), "*.parquet", schema=schema, files_per_trigger=1)
    got = streaming.finish(streaming.histogram(stream, "event_type", "1 day"))
    want = views.table(spark, SF, "events").withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.window("ts", "1 day").start.alias("start"), F.col("event_type").alias("value")).agg(F.count("*").alias("cnt"))
    assert measure.same_rows(got.select("start", "value", "cnt"), want)
    counts = streaming.finish(streaming.running_counts(stream, "user_id", "event_type"), "update").groupBy("key", "value").agg(F.max("cnt").alias("cnt"))
    assert counts.agg(F.sum("cnt")).first()[0] == views.table(spark, SF, "events").count()


def test_late_rows_are_dropped_by_the_watermark(spark, tmp_path):
    base = spark.range(3).selectExpr("id AS event_id", "timestamp'2024-01-10 00:00:00' + make_interval(0,0,0,0,id,0,0) AS ts")
    base.coalesce(1).write.parquet(str(tmp_path / "a"))
    import os
    import shutil

    os.makedirs(tmp_path / "in")
    late = spark.range(1).selectExpr("99L AS event_id", "timestamp'2024-01-01 00:00:00' AS ts")
    late.coalesce(1).write.parquet(str(tmp_path / "b"))
    for n, d in enumerate("aab"):  # late rows are told by the watermark of the batch before
        part = next(x for x in os.listdir(tmp_path / d) if x.startswith("part"))
        shutil.copy(tmp_path / d / part, tmp_path / "in" / f"{n}.parquet")
        os.utime(tmp_path / "in" / f"{n}.parquet", (1_700_000_000 + n * 100, 1_700_000_000 + n * 100))
    stream = streaming.read(spark, str(tmp_path / "in"), "*.parquet", files_per_trigger=1)
    got = streaming.finish(streaming.dedup(stream, "event_id", within="1 hour").select("event_id"), "append")
    assert sorted(r.event_id for r in got.collect()) == [0, 1, 2]


def test_sql_functions_and_aggregates(spark):
    functions.register_sql(spark)
    assert spark.sql("SELECT binarize(50, 50), kbins(9, 0, 8, 4), kbins(NULL, 0, 8, 4), kbins(5, 5, 5, 4), bias_change(1, 2, 3, 4)").first() == (1, 3, None, 0, 0.25)
    functions.register_agg(spark, "spread", "max({c}) - min({c})")
    functions.register_agg(spark, "twice_mean", lambda s: float(2 * s.mean()))
    f = Pipeline(spark).from_rows([(1, 1.0), (2, 4.0)], "i int, v double", "t", ["i"])
    f = f.assign(g=f["i"] * 0)
    assert f.groupby("g").agg(s=("v", "spread")).df.first().s == 3.0
    assert f.groupby("g").agg(s=("v", "twice_mean")).df.first().s == 5.0


def test_break_even():
    assert measure.break_even([(10, 1, 2), (100, 3, 2), (1000, 9, 2)]) == 100
    assert measure.break_even([(10, 1, 2)]) is None
    assert measure.accuracy_runs(lambda s: s / 4)["median"] == 0.5
