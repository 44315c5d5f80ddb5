"""Reads of both schemes by a plain count, and the error of mean counts."""

from quadlets.plans import catalogue, measures
from quadlets.operators import baselines


def test_group_reads_gap(spark):
    pairs = [(i, j) for i in range(12) for j in range(i + 1, 12) if (i * j) % 5 != 1]
    edges = spark.createDataFrame(pairs, "src long, dst long").coalesce(1)
    arcs = [(a % 5, b % 5) for x, y in pairs for a, b in ((x, y), (y, x))]
    tasks = [(r.ca, r.cb) for r in catalogue.catalogue(spark, 5).collect()]
    groups = [(a, b) for g in baselines.group_catalogue(5) for a in g for b in g if a != b or len(g) < 4]
    ours, theirs = (sum(arcs.count(s) for s in sets) for sets in (tasks, groups))
    assert tuple(measures.group_reads_gap(edges, 5).first()) == (ours, theirs, ours - theirs)


def test_navg_error(spark):
    means = spark.createDataFrame([("path", 9.0), ("star", 5.0), ("k4", 0.0)], "gtype string, mean double")
    exact = spark.createDataFrame([("path", 10.0), ("star", 4.0), ("k4", 0.0)], "gtype string, mean double")
    assert {r.gtype: r.error for r in measures.navg_error(means, exact).collect()} == {"path": 0.1, "star": 0.25, "k4": None}
