"""Squares counted by their largest vertex: hubs make no pairs of their neighbours."""

from math import comb

from quadlets.plans import counts
from quadlets.queries import graphs


def test_star_makes_no_pairs(spark):
    star = spark.range(1, 5001).selectExpr("0L as src", "id as dst")
    assert counts.squares(star).count() == 0
    assert {r.gtype: r.n for r in counts.closed_form(star).collect() if r.n} == {"star": comb(5000, 3)}


def test_two_hubs(spark):
    """Leaves below both hubs: one pair of hubs, C(n, 2) squares."""
    e = spark.range(2, 1002).selectExpr("explode(array(0L, 1L)) as src", "id as dst")
    assert [tuple(r) for r in counts.squares(e).select("c").collect()] == [(1000,)]
    found = {r.gtype: r.n for r in counts.closed_form(e).collect()}
    assert found["square"] == comb(1000, 2) and found["star"] == 2 * comb(1000, 3) and found["path"] == 0
