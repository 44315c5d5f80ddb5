"""Brute force over whole graphs."""

import duckdb

from quadlets.operators import baselines
from quadlets.queries import graphs


def test_fixture(spark):
    edges = [(1, 2), (1, 3), (2, 3), (3, 4), (4, 500), (500, 501)]
    got = {(r.gtype, tuple(r.vs)) for r in baselines.brute_force(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert got == {("tailed", (1, 2, 3, 4)), ("path", (1, 3, 4, 500)), ("path", (2, 3, 4, 500)), ("path", (3, 4, 500, 501))}


def test_whole_graph(spark, tiny):
    assert "brute_force" not in graphs.queries()
    con = duckdb.connect()
    for t in ("orders", "lineitem", "customer", "supplier"):
        con.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    want = con.execute(graphs.oracle_sql()["brute_force_nation_trade"]).fetchall()
    assert want and sorted(map(tuple, graphs.queries()["brute_force_nation_trade"](spark, tiny).collect())) == sorted(want)
