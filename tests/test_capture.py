import warnings

import pandas as pd
import pytest

from prepscope.capture import inspect_file, inspect_source
from prepscope.capture.script import SCRIPT
from prepscope import measure
from prepscope.execute import Runner
from prepscope.inspect import BiasCheck, ForbiddenFeatureCheck
from prepscope.workloads import pipelines, views

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def csvs(spark, tmp_path_factory):
    root = tmp_path_factory.mktemp("csv")
    views.patients(spark, SF).toPandas().to_csv(root / "people.csv", index=False)
    h = spark.read.parquet(f"{SF}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice").toPandas()
    h.to_csv(root / "stays.csv", index=False)
    return str(root / "people.csv"), str(root / "stays.csv")


def test_script_equals_builder_and_library(spark, csvs, tmp_path):
    text = pipelines.w1_script(*csvs)
    path = tmp_path / "script.py"
    path.write_text(text)
    check = BiasCheck(["r_name", "c_mktsegment"], "0.2")
    r = inspect_file(str(path)).check(check).execute(spark)
    b = pipelines.w1(spark, SF)
    want = Runner(b.pipe).run(b.frame, [BiasCheck(["r_name", "c_mktsegment"], "0.2")])
    key = lambda x: (x["step"].split("_")[1], x["column"], x["value"], x["cnt_before"], x["cnt_after"])
    assert sorted(map(key, r.compared)) == sorted(map(key, want.compared))
    out = r.checks[id(check)]
    assert not out.passed and "isin(wanted)" in out.offenders[0]["code"].text and out.offenders[0]["code"].line == 16
    space = {}
    exec("\n".join(x for x in text.splitlines() if "sklearn" not in x), space)
    local = space["joined"].reset_index(drop=True)
    ours = r.final.toPandas()
    cols = sorted(local.columns)
    norm = lambda f: f[cols].astype(object).where(f[cols].notna(), None).sort_values(["c_name", "c_acctbal", "o_orderpriority", "label"], key=lambda s: s.astype(str)).values.tolist()
    assert norm(local) == norm(ours)


def test_text_only(spark, csvs):
    ins = inspect_source(pipelines.w1_script(*csvs)).inspect(["r_name"])
    text = ins.to_sql(spark, "cte")
    assert text.startswith("WITH q000_read") and "src_q000" in text
    parts = ins.to_sql(spark, "view")
    assert len(parts) == 10 and parts[0].startswith("CREATE OR REPLACE TEMPORARY VIEW")


def test_process_modules_stay(spark):
    inspect_source("import pandas as pd\nx = pd.DataFrame({'a': [1, 2]})").capture(spark)
    assert pd.DataFrame({"a": [1]}).shape == (1, 1)
    assert SCRIPT not in str(pd)


def test_uncovered_calls_fall_back_with_a_warning(spark):
    text = "import pandas as pd\nx = pd.DataFrame({'a': [3, 1, 2]})\ny = x.describe()\n"
    with warnings.catch_warnings(record=True) as seen:
        warnings.simplefilter("always")
        got = inspect_source(text).capture(spark)
    assert got.namespace["y"].loc["mean", "a"] == 2
    assert any("DataFrame.describe" in str(w.message) and "line 3" in str(w.message) for w in seen)


def test_assignment_keeps_older_columns(spark):
    text = "import pandas as pd\nx = pd.DataFrame({'a': [1, 2, 3]})\nold = x['a']\nx['a'] = x['a'] * 10\nx['b'] = old + 1\nz = x[x['a'] > 10]\n"
    got = inspect_source(text).capture(spark)
    assert sorted(map(tuple, got.target("z").df.collect())) == [(20, 3), (30, 4)]
    space = {}
    exec(text, space)
    assert sorted(map(tuple, space["z"].values.tolist())) == [(20, 3), (30, 4)]


def test_older_columns_in_masks_sums_and_after_projections(spark):
    text = """
import pandas as pd
x = pd.DataFrame({'a': [1, 2, 3, 4], 'c': [5, 6, 7, 8]})
old, mask = x['a'], x['a'] > 2
x['a'] = x['a'] * 10
x['s'] = x['a'] + old
x['t'] = old - x['a']
x = x[['s', 't', 'a']]
x['u'] = old * 2
y = x[mask]
"""
    got = inspect_source(text).capture(spark)
    space = {}
    exec(text, space)
    for name in ("x", "y"):
        ours = got.target(name)
        assert ours.columns == list(space[name].columns)
        assert sorted(map(tuple, ours.df.collect())) == sorted(map(tuple, space[name].values.tolist()))
    for mode in ("cte", "view"):
        assert sorted(map(tuple, Runner(got.pipe, mode, False).final(got.target("y")).collect())) == sorted(map(tuple, space["y"].values.tolist()))


@pytest.mark.parametrize("name", ["w2", "w3", "w4"])
def test_scripts_equal_builders(spark, name):
    """The other pipelines, as scripts: rows, labels, training and scoring."""
    got = inspect_source(pipelines.SCRIPTS[name](SF, learn=True)).inspect(pipelines.SCRIPT_TARGETS[name][1]).capture(spark)
    b = pipelines.BUILD[name](spark, SF)
    target = pipelines.SCRIPT_TARGETS[name][0]
    ours, want = got.target(target).df, b.frame.df
    assert ours.count() == want.count() and ours.selectExpr("sum(label)").first() == want.selectExpr("sum(CAST(label AS INT))").first()
    assert 0.3 < got.namespace["accuracy"] <= 1
    text = Runner(got.pipe, "cte", False).text(got.target(target).step)
    assert text.startswith("WITH") and measure.same_rows(Runner(got.pipe, "cte", False).final(got.target(target)), ours)


def test_training_script(spark):
    text = f"""
import pandas as pd
from sklearn.compose import ColumnTransformer
from sklearn.impute import SimpleImputer
from sklearn.linear_model import LogisticRegression
from sklearn.model_selection import train_test_split
from sklearn.pipeline import Pipeline
from sklearn.preprocessing import OneHotEncoder, StandardScaler, label_binarize
orders = pd.read_parquet("{SF}/orders.parquet")
orders = orders[orders["o_orderstatus"] != "P"]
train, test = train_test_split(orders, test_size=0.3, random_state=2)
prep = ColumnTransformer([("c", Pipeline([("i", SimpleImputer(strategy="most_frequent")), ("o", OneHotEncoder(handle_unknown="ignore"))]), ["o_orderpriority"]), ("n", StandardScaler(), ["o_totalprice"])])
model = Pipeline([("p", prep), ("m", LogisticRegression())])
model.fit(train, label_binarize(train["o_orderstatus"], classes=["F", "O"]))
accuracy = model.score(test, label_binarize(test["o_orderstatus"], classes=["F", "O"]))
"""
    check = ForbiddenFeatureCheck(["o_totalprice"])
    r = inspect_source(text).check(check).execute(spark, target="orders")
    assert 0.3 < r.captured.namespace["accuracy"] < 0.8
    assert not r.checks[id(check)].passed
