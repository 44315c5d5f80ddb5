"""Closed forms read the arcs between vertices of two neighbours and more, and send no table of rows to all tasks."""

import random
from math import comb

import pytest

from quadlets.operators import enumerate as en
from quadlets.plans import counts


def test_stars_are_counted_from_degrees(spark):
    """Customers of nations: no arc joins two vertices of two neighbours, and no hash table of vertices or arcs is sent around."""
    e = spark.range(20_000).selectExpr("2 * id as src", "2 * (id % 25) + 1 as dst").selectExpr("least(src, dst) as src", "greatest(src, dst) as dst")
    got = counts.noninduced_counts(e)
    found = {r.gtype: r.n for r in got.collect()}
    assert found == {"star": 25 * comb(800, 3), "path": 0, "square": 0, "tailed": 0, "diamond": 0, "k4": 0}
    assert "BroadcastHashJoin" not in got._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("seed, rows", [(1, 300_000), (2, 0)])
def test_leaves_and_dense_parts(spark, monkeypatch, seed, rows):
    """Random graphs with leaves, against enumeration; degrees sent to all tasks, or joined by sorting."""
    monkeypatch.setattr(counts, "BROADCAST_ROWS", rows, raising=False)
    rng = random.Random(seed)
    pairs = {tuple(sorted(rng.sample(range(14), 2))) for _ in range(45)} | {(rng.randrange(14), 100 + k) for k in range(12)} | {(200, 201)}
    e = spark.createDataFrame(sorted(pairs), "src long, dst long")
    want = {r.gtype: r.n for r in en.graphlets(e, 2, emit="counts").collect()}
    assert {r.gtype: r.n for r in counts.closed_form(e).collect() if r.n} == {t: n for t, n in want.items() if n}


def test_no_edges(spark):
    assert all(r.n == 0 for r in counts.closed_form(spark.createDataFrame([], "src long, dst long")).collect())
