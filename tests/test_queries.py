import os

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = [n for n in entry.queries() if not n.startswith("op") and n != "pipeline"]
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_entry(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, small, name):
    df = entry.queries()[name](spark, small)
    got = df.toPandas()
    sql = entry.oracle_sql().get(name)
    if sql is None:
        assert len(got.columns) > 0
        return
    c = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{small}/{t}.parquet"):
            c.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    want = c.execute(sql).df()
    assert sorted(got.columns) == sorted(want.columns)
    clean = lambda d: sorted(str(tuple(None if x != x else x for x in r)) for r in d[sorted(want.columns)].astype(object).itertuples(index=False))
    assert clean(got) == clean(want)
