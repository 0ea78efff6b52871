"""Worked examples with hand-computed results."""

import pytest
from pyspark.sql import functions as F

from prepscope.execute import MaterialisePolicy, Runner
from prepscope.features import Binarizer, ColumnMap, Imputer, KBins, OneHot, Scaler, binarize, label_binarize
from prepscope.inspect import BiasCheck, ForbiddenFeatureCheck, fused, ratios, restore
from prepscope.operators.frame import Pipeline

SIX = [(1, 1, 3, 2), (2, 2, 2, 2), (3, 3, 1, 1), (4, 3, 2, 1), (5, 2, 2, 2), (6, 1, 1, 1)]


def six(spark, **options):
    pipe = Pipeline(spark, ["race", "age_group"], **options)
    f = pipe.from_rows(SIX, "id int, county int, race int, age_group int", "people", ["id"])
    f = f[["county", "race"]]  # age_group leaves
    return pipe, f[f["county"] != 3]


@pytest.mark.parametrize("options,mode,mat,bar", [({}, "fused", False, False), ({}, "cte", False, False), ({}, "view", True, False), ({}, "cte", False, True), ({"restore": "join"}, "fused", False, False), ({"restore": "join"}, "view", False, False)])
def test_six_people(spark, options, mode, mat, bar):
    pipe, f = six(spark, **options)
    strict, loose = BiasCheck(["race", "age_group"], "0.25", boundary="strict"), BiasCheck(["race", "age_group"], "0.25")
    r = Runner(pipe, mode, mat, bar).run(f, [loose, strict])
    got = {(x["column"], x["value"]): (x["ratio_before"], x["ratio_after"]) for x in r.compared}
    assert got["race", "1"] == (2 / 6, 0.25) and got["race", "2"] == (0.5, 0.5) and got["race", "3"] == (1 / 6, 0.25)
    assert got["age_group", "1"] == (0.5, 0.25) and got["age_group", "2"] == (0.5, 0.75)
    assert {o["column"] for o in r.checks[id(loose)].offenders} == {"age_group"}
    assert r.checks[id(strict)].passed and not r.checks[id(loose)].passed
    assert r.checks[id(loose)].introduced_by.endswith("select")


def test_check_as_filter_agrees_with_driver(spark):
    pipe, f = six(spark)
    got = Runner(pipe).compared(f, ["race", "age_group"])
    for check in (BiasCheck(["race", "age_group"], "0.25"), BiasCheck(["race", "age_group"], "0.25", boundary="strict"), BiasCheck(["race", "age_group"], "0.5", metric="relative"), BiasCheck(["race", "age_group"], "0.01", direction="loss")):
        rows = [r.asDict() for r in got.collect()]
        a = {(o["column"], o["value"]) for o in check.evaluate(rows, [rows[0]["step"]]).offenders}
        b = {(r.column, r.value) for r in check.offenders(got).collect()}
        assert a == b


def test_forbidden_features():
    assert ForbiddenFeatureCheck(["race"]).evaluate({"x": ["income"]}).passed
    out = ForbiddenFeatureCheck(["race"]).evaluate({"x": ["Race"], "income": ["income"]})
    assert not out.passed and out.offenders[0]["feature"] == "x"


def test_dropna_keeps_the_text_null(spark):
    pipe = Pipeline(spark)
    f = pipe.from_rows([(1, None, -5, "XX"), (2, None, None, None), (3, 3, 1, "NULL")], "id int, a int, b int, c string", "t", ["id"])
    assert [r.id for r in f.dropna().df.collect()] == [3]
    assert [r.id for r in f.dropna("all", subset=["a", "b", "c"]).df.collect()] == [1, 3]


def test_replace_whole_values_only(spark):
    pipe = Pipeline(spark)
    f = pipe.from_rows([(1, "Medium"), (2, "Medium High"), (3, None), (4, "Medium\n")], "id int, label string", "t", ["id"])
    got = f.assign(label=f["label"].replace("Medium", "Low")).df
    assert [r.label for r in got.orderBy("id").collect()] == ["Low", "Medium High", None, "Medium\n"]


def rows_of(spark, values, kind):
    return spark.createDataFrame([(i, v) for i, v in enumerate(values)], f"i int, x {kind}")


def values_of(df):
    return [r.x for r in df.orderBy("i").collect()]


def test_most_frequent_breaks_ties_and_skips_nulls(spark):
    df = rows_of(spark, ["b", "a", "b", "a", None, None, None], "string")
    assert values_of(Imputer("most_frequent").fit(df, ["x"]).transform(df)) == ["b", "a", "b", "a", "a", "a", "a"]


def test_onehot(spark):
    train, test = rows_of(spark, ["c", "a", "b"], "string"), rows_of(spark, ["a", "d", None], "string")
    m = OneHot().fit(train, ["x"])
    assert values_of(m.transform(test)) == [[1, 0, 0], [0, 0, 0], [0, 0, 0]]
    with pytest.raises(Exception, match="unknown category"):
        OneHot("error").fit(train, ["x"]).transform(test).collect()
    assert values_of(OneHot().fit(test.where("false"), ["x"]).transform(test)) == [[], [], []]


def test_constant_columns(spark):
    df = rows_of(spark, [5.0, 5.0, 5.0], "double")
    assert values_of(Scaler().fit(df, ["x"]).transform(df)) == [0, 0, 0]
    assert values_of(KBins(4).fit(df, ["x"]).transform(df)) == [0, 0, 0]


def test_bins_clamp_and_keep_nulls(spark):
    fit = rows_of(spark, [0.0, 8.0], "double")
    df = rows_of(spark, [-1.0, 0.0, 1.99, 2.0, 8.0, 9.0, None], "double")
    assert values_of(KBins(4).fit(fit, ["x"]).transform(df)) == [0, 0, 0, 1, 3, 3, None]


def test_binarize(spark):
    df = rows_of(spark, [49.9, 50.0, 51.0, None], "double")
    assert values_of(Binarizer(50.0).fit(df, ["x"]).transform(df)) == [0, 1, 1, None]
    assert values_of(df.withColumn("x", F.expr(binarize("x", 50.0, semantics="library")))) == [0, 0, 1, None]
    assert values_of(rows_of(spark, ["O", "F", None], "string").withColumn("x", F.expr(label_binarize("x", ["O", "F"])))) == [1, 0, None]


def test_one_aggregate_for_each_level_and_one_query_for_each_grouped_statistic(spark):
    df = spark.createDataFrame([(1.0, "a", 3.0), (None, None, 4.0)], "p double, q string, r double")
    m = ColumnMap({"p": [Imputer("mean"), Scaler()], "q": [Imputer(), OneHot()], "r": [Scaler()]}).fit(df)
    assert m.plan.queries == 4  # two levels; the most frequent value and the categories are grouped by value
    assert [r.q for r in m.transform(df).collect()] == [[1], [1]]


def test_null_rules_of_the_library(spark):
    pipe = Pipeline(spark)
    f = pipe.from_rows([(1, "a"), (2, None), (3, "b")], "i int, x string", "t", ["i"])
    ids = lambda g: sorted(r.i for r in g.df.collect())
    assert ids(f[f["x"] == "a"]) == [1] and ids(f[f["x"] != "a"]) == [2, 3]
    assert ids(f[~f["x"].isin(["a"])]) == [2, 3] and ids(f[f["x"].isin(["a", None])]) == [1, 2]
    assert ids(f[f["x"].isna()]) == [2]


def test_merge_matches_nulls_and_keeps_both_identifiers(spark):
    pipe = Pipeline(spark)
    a = pipe.from_rows([(1, 1), (2, None), (3, None)], "i int, k int", "a", ["i"])
    b = pipe.from_rows([(7, 1), (8, None)], "j int, k int", "b", ["j"])
    both = a.merge(b, on="k")
    assert both.df.count() == 3 and set(both.step.tids) == {"a", "b"}
    assert a.merge(b, on="k", null_match=False).df.count() == 1
    assert a.merge(b, "outer", on="k", null_match=False).df.count() == 4
    with pytest.raises(ValueError):
        a.merge(b, "cross", max_cross=2)


def test_outer_merge_leaves_unmatched_rows_out_of_ratios(spark):
    pipe = Pipeline(spark, ["s"])
    a = pipe.from_rows([(1, "x"), (2, "y")], "i int, s string", "a", ["i"])
    b = pipe.from_rows([(1, 5), (3, 6)], "i int, v int", "b", ["i"])
    got = {r.value: (r.cnt_before, r.cnt_after) for r in Runner(pipe).compared(a.merge(b, "outer", on="i"), ["s"]).collect()}
    assert got == {"x": (1, 1), "y": (1, 1)}


def test_null_group_and_empty_result(spark):
    before = spark.createDataFrame([("s", "c", None, 3), ("s", "c", "a", 1)], "step string, column string, value string, cnt long")
    got = {r.value: r.change for r in ratios.compare(before, before.where("false")).collect()}
    assert got == {None: -0.75, "a": -0.25}
    new = before.withColumn("value", F.lit("new"))
    assert {r.value for r in ratios.compare(before, new, keep="all").collect()} == {None, "a", "new"}
    assert {r.value for r in ratios.compare(before, new).collect()} == {None, "a"}


def test_rows_by_position(spark):
    pipe = Pipeline(spark)
    a = pipe.from_rows([(i, i * 10) for i in range(1, 8)], "i int, v int", "a", ["i"])
    b = pipe.from_rows([(i, i * 100) for i in range(5, 9)], "j int, w int", "b", ["j"])
    got = a.assign(w=b["w"]).df.orderBy("i").collect()
    assert [(r.i, r.w) for r in got] == [(1, 500), (2, 600), (3, 700), (4, 800)]
    lib = Pipeline(spark, semantics="library")
    a = lib.from_rows([(1,), (2,)], "i int", "a", ["i"])
    b = lib.from_rows([(9, 4)], "j int, w int", "b", ["j"])
    assert [r.w for r in a.assign(w=b["w"]).df.orderBy("i").collect()] == [4, None]


def test_count_vectors_equal_unnesting(spark):
    df = spark.createDataFrame([(i % 3, i % 4 if i % 4 else None, i) for i in range(60)], "g int, s int, i int")
    vec = restore.by_vector(restore.count_vectors(df, ["g"], ["s"]), {"s": "__v_s"})
    arrays = df.groupBy("g").agg(F.collect_list("i").alias("t"))
    unnested = restore.by_unnest(arrays, "t", df, "i", ["s"])
    key = lambda r: (str(r.value), r.cnt)
    assert sorted(map(key, vec.collect())) == sorted(map(key, unnested.collect())) == sorted(map(key, ratios.histogram(df, ["s"]).collect()))


def test_filter_chain_is_one_scan_and_guards_later_filters(spark):
    df = spark.createDataFrame([(i, i % 5) for i in range(50)], "x int, s int")
    chain = fused.filter_chain(df, [("a", "s <> 0"), ("b", "10 / s > 3")], ["s"])  # the second would divide by zero on rows that the first removed
    got = {(r.step, r.value): r.cnt for r in chain.collect()}
    assert got["source", "0"] == 10 and ("a", "0") not in got and got["b", "3"] == 10 and ("b", "4") not in got


def test_policy_stages_what_is_read_twice(spark):
    pipe, f = six(spark)
    chosen = MaterialisePolicy().choose(pipe, [f.step, f.step])
    assert [s.op for s in chosen] == ["select"]
    assert MaterialisePolicy(enabled=False).choose(pipe, [f.step, f.step]) == []


def test_unused_relations_are_left_out(spark):
    pipe, f = six(spark)
    f[["county"]]
    assert "project" not in Runner(pipe, "cte").text(pipe.origin["people"])


def test_observed_counts_ride_along(spark):
    df, seen = fused.observed(spark.createDataFrame([("a",), (None,), ("a",)], "s string"), {"s": ["a", None]}, "t_obs")
    df.write.format("noop").mode("overwrite").save()
    assert seen.get == {"s=a": 2, "s=None": 1}


@pytest.mark.parametrize("baseline", ["source", "previous"])
def test_columns_are_compared_only_where_they_can_be_seen(spark, baseline):
    pipe = Pipeline(spark, ["s", "t"])
    a = pipe.from_rows([(1, "x"), (2, "y")], "i int, s string", "a", ["i"])
    b = pipe.from_rows([(1, 7, "p"), (2, 8, "q"), (3, 9, "q")], "j int, v int, t string", "b", ["j"])
    b = b[b["v"] > 7]  # before the merge, column s is nowhere in sight
    both = a.merge(b, left_on="i", right_on="j")
    both = both[both["v"] < 8]
    got = Runner(pipe).compared(both, ["s", "t"], baseline).collect()
    steps = {(r.step.split("_")[1], r.step[1:4], r.column) for r in got}
    assert {c for op, n, c in steps if n == "002"} == {"t"}
    last = {(r.column, r.value): (r.cnt_before, r.cnt_after, r.change) for r in got if r.step.startswith("q004")}
    assert set(last) == ({("s", "x"), ("s", "y"), ("t", "p"), ("t", "q")} if baseline == "source" else {("s", "y"), ("t", "q")})
    assert all(after == 0 and change < 0 for _, after, change in last.values())  # nothing is left
    r = Runner(pipe).run(both, columns=["s", "t"])
    assert {x["column"] for x in r.compared if x["step"].startswith("q002")} == {"t"}
