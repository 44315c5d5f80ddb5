"""Products in two-mode graphs, counted without the graphlets, against enumeration."""

import random

import pytest

from quadlets.operators import prob, two_mode

GAMMAS = [0, 1, 30, 125, 200, 500]


@pytest.mark.parametrize("left, right, m, seed", [(6, 9, 30, 1), (3, 40, 70, 2), (12, 12, 25, 3)])
def test_digests(spark, left, right, m, seed):
    rng = random.Random(seed)
    pairs = sorted({(2 * rng.randrange(left), 2 * rng.randrange(right) + 1) for _ in range(m)})
    rows = [(min(p), max(p), rng.choice([1, 500, 1000, rng.randrange(1, 1001), rng.randrange(600, 1001)])) for p in pairs]
    e = spark.createDataFrame(rows, "src long, dst long, pk int")
    got = two_mode.digests(e, GAMMAS).collect()
    assert {(r.gtype, r.gamma): r.n for r in got if r.gamma is not None} == {(r.gtype, r.gamma): r.n for r in prob.sweep(e, GAMMAS, 2).collect()}
    assert {r.gtype: round(r.total, 6) for r in got if r.gamma is None} == pytest.approx({r.gtype: r["mean"] for r in prob.expected(e, rho=2).collect()}, abs=2e-6)


def test_no_edges(spark):
    got = two_mode.digests(spark.createDataFrame([], "src long, dst long, pk int"), [200]).collect()
    assert len(got) == 12 and all(r.n == 0 and r.total == 0 for r in got)
