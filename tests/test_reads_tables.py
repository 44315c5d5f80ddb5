"""Queries of the plan and of its measures read given tables, and have their SQL's rows."""

import duckdb
import pytest

import __spark_entry__ as driver
from tests.test_queries import rows

NAMES = [
    "choose_rho",
    "dup_expected",
    "reads_expected_sweep",
    "task_arcs_r4",
    "tuples_r4",
    "tasks_r4",
    "tasks_r8",
    "udtf_tasks",
    "worlds_check",
]


@pytest.mark.parametrize("name", NAMES)
def test_reads_lineitem(spark, tiny, name):
    df = driver.queries()[name](spark, tiny)
    assert any("lineitem" in f for f in df.inputFiles())
    con = duckdb.connect()
    con.execute(f"create view lineitem as select * from '{tiny}/lineitem.parquet'")
    got = con.execute(driver.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(df.columns) == sorted(names)
    assert rows(df.columns, df.collect()) == rows(names, got.fetchall())
