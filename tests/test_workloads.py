"""Workload queries against their SQL on the smallest tables."""

import duckdb
import pytest

from quadlets.queries import workloads
from tests.test_queries import rows


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    c.execute("set timezone='UTC'")
    for t in "customer supplier part orders lineitem events documents pages".split():
        c.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(workloads.oracle_sql()))
def test_workload(spark, tiny, con, name):
    df = workloads.queries()[name](spark, tiny)
    got = con.execute(workloads.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(df.columns) == sorted(names)
    assert rows(df.columns, df.collect()) == rows(names, got.fetchall())
