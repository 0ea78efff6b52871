"""Every query with an oracle against DuckDB, on the smallest tables."""

import os

import duckdb
import pytest

from prepscope import catalogue

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def plain(rows):
    return sorted((tuple(repr(v) for v in r) for r in rows), key=str)


@pytest.mark.skipif(not os.path.isdir(SF), reason="tables are not here")
@pytest.mark.parametrize("name", sorted(catalogue.oracle_sql()))
def test_query_equals_duckdb(spark, con, name):
    df = catalogue.queries()[name](spark, SF)
    cur = con.execute(catalogue.oracle_sql()[name])
    columns = [x[0] for x in cur.description]
    assert sorted(columns) == sorted(df.columns)
    assert plain(tuple(r[c] for c in columns) for r in df.collect()) == plain(cur.fetchall())
