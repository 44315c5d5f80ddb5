"""Queries against their DuckDB oracles on the smallest tables, and what SQL cannot express."""

import duckdb
import pytest
from pyspark.sql import functions as F

from quadlets.operators import baselines, graph, prob
from quadlets.operators import enumerate as en
from quadlets.plans import optimize
from quadlets.queries import graphs
from quadlets.sources import recipes, tables
from quadlets.sources.random_graph import RandomGraph

NAMES = ["graph_profile_co_supply48", "eta_order", "tasks_r4", "reads_r4_measured", "reads_formula_sweep", "triangles", "bases_by_kind", "triads", "quads_rows_co_supply48", "quads_counts_web_links", "quads_counts_relational", "k4_rows", "closed_form_counts", "noninduced_from_induced", "matcher_path", "group_owned_counts", "prob_strict_g30", "prob_pruned_g30", "prob_sweep", "prob_expected_mid", "worlds_check", "base_visits", "fourth_work", "clustering_coefficient", "type_by_segment_rollup", "asof_event", "interval_edges", "udtf_quads"]


def rows(columns, values):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(round(v[i], 9) if isinstance(v[i], float) else v[i] for i in order) for v in values), key=str)


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    c.execute("set timezone='UTC'")
    for t in "region nation customer supplier part orders lineitem events documents pages labels".split():
        c.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, tiny, con, name):
    df = graphs.queries()[name](spark, tiny)
    got = con.execute(graphs.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(df.columns) == sorted(names)
    assert rows(df.columns, df.collect()) == rows(names, got.fetchall())


def counts(df):
    return {r.gtype: r.n for r in df.collect() if r.n}


def test_normalize(spark):
    raw = spark.createDataFrame([(1, 2), (2, 1), (1, 1), (None, 3), (-4, 2), (2, -4)], "src long, dst long")
    assert sorted(map(tuple, graph.normalize_edges(raw).collect())) == [(-4, 2), (1, 2)]


def test_negative_ids_and_empty(spark):
    e = spark.createDataFrame([(-4, 2), (2, 3), (3, 7), (-4, 7)], "src long, dst long")
    assert counts(en.graphlets(graph.normalize_edges(e), 3, emit="counts")) == {"square": 1}
    assert counts(en.graphlets(e.limit(0), 3, emit="counts")) == {}


def test_weak_edge_semantics(spark):
    """A diamond with a weak hub edge: pruned sees a square, strict sees nothing."""
    e = spark.createDataFrame([(1, 2, 50), (1, 3, 900), (1, 4, 900), (2, 3, 900), (2, 4, 900)], "src long, dst long, pk int")
    assert counts(prob.run(e, 500, "pruned")) == {"square": 1}
    assert counts(prob.run(e, 500, "strict")) == {}


def test_group_scheme_repeats_and_owned_does_not(spark, tiny):
    e = recipes.graph(spark, tiny, "nation_trade").persist()
    raw = baselines.duplicates(baselines.group_partition(e, 5, mode="guarded")).collect()
    assert sum(r.emitted for r in raw) > sum(r.unique for r in raw)
    owned = baselines.group_partition(e, 5, mode="owned")
    assert owned.count() == owned.dropDuplicates(["vs"]).count() == sum(r.unique for r in raw)


def test_random_graph_source(spark):
    spark.dataSource.register(RandomGraph)
    e = spark.read.format("random_graph").option("kind", "complete").option("n", 6).load()
    assert counts(en.graphlets(e, 2, emit="counts")) == {"k4": 15}
    ring = spark.read.format("random_graph").option("kind", "ring").option("n", 6).load()
    assert counts(optimize.enumerate_auto(ring, emit="counts")) == {"path": 6}


@pytest.mark.parametrize("kind", ["parquet", "csv", "tsv", "json", "text", "adjacency"])
def test_edge_list_round_trip(spark, tiny, tmp_path, kind):
    e = recipes.graph(spark, tiny, "co_supply48")
    tables.write_edges(e, str(tmp_path / kind), kind)
    assert sorted(tables.edge_list(spark, str(tmp_path / kind), kind).collect()) == sorted(e.collect())


def test_ledger_resumes(spark, tiny, tmp_path):
    e = recipes.graph(spark, tiny, "co_supply48").persist()
    path = str(tmp_path / "ledger")
    first = counts(en.with_ledger(e, path, 4, batch=3))
    assert first == counts(en.with_ledger(e, path, 4, batch=3)) == counts(en.graphlets(e, 4, emit="counts"))


def test_large_catalogue_by_executors(spark):
    from quadlets.plans import catalogue

    got = catalogue.catalogue(spark, 41).where("size(array(ca)) = 1").groupBy("task_id").agg(F.count("*").alias("c"))
    assert got.count() == catalogue.n_tasks(41)


def test_probabilities_of_large_ids(spark):
    """Products of 64-bit ids don't overflow, and small ids keep the probabilities of the plain formula."""
    e = spark.createDataFrame([(-(2**62), 2**62), (3, 5)], "src long, dst long")
    pk = lambda a, b: (a % 1000 * 7919 + b % 1000 * 104729) % 1000 + 1
    assert [r.pk for r in prob.assign(e).collect()] == [pk(-(2**62), 2**62), pk(3, 5)] and pk(3, 5) == (3 * 7919 + 5 * 104729) % 1000 + 1
