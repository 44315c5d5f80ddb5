"""The paper's workloads on the given tables: timed runs that return one row each."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.operators import baselines, prob
from quadlets.operators import enumerate as en
from quadlets.plans import catalogue, measures
from quadlets.schemas import TYPES
from quadlets.sources.recipes import BIPARTITE, graph

SWEEP = (2, 3, 4, 6, 8, 12, 16)


def _loaded(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, str]:
    e = graph(spark, sf_dir, name).persist()
    e.count()
    return e, "hash" if name in BIPARTITE else "mod"


def _timed(df: DataFrame) -> tuple[float, dict]:
    began = time.time()
    rows = df.collect()
    return time.time() - began, {r.gtype: r.n for r in rows if "gtype" in r and "n" in r}


def rho_sweep(spark: SparkSession, sf_dir: str, name: str, rhos=SWEEP) -> list[dict]:
    """Time against the number of colours."""
    e, how = _loaded(spark, sf_dir, name)
    return [{"graph": name, "rho": r, "tasks": catalogue.n_tasks(r), "seconds": _timed(en.graphlets(e, r, emit="counts", coloring=how))[0]} for r in rhos]


def scheme_comparison(spark: SparkSession, sf_dir: str, names: list[str], rho: int = 8) -> list[dict]:
    """Group partition (raw and owned) against the color-tuple plan, and their emissions."""
    out = []
    for name in names:
        e, how = _loaded(spark, sf_dir, name)
        ours, n = _timed(en.graphlets(e, rho, emit="counts", coloring=how))
        began = time.time()
        emitted = baselines.group_partition(e, rho, "quads", "raw").count()
        raw = time.time() - began
        began = time.time()
        baselines.group_partition(e, rho, "quads", "owned").groupBy("gtype").count().collect()
        out.append({"graph": name, "ours": ours, "group_raw": raw, "group_owned": time.time() - began, "graphlets": sum(n.values()), "emitted_raw": emitted, "speed_up": raw / ours})
    return out


def clique_comparison(spark: SparkSession, sf_dir: str, names: list[str], rho: int = 8) -> list[dict]:
    """4-cliques: group partition with the pattern matcher against the oriented kernel."""
    out = []
    for name in names:
        e, how = _loaded(spark, sf_dir, name)
        began = time.time()
        n = en.cliques(e, 4, rho, "counts", how).first().n
        ours = time.time() - began
        began = time.time()
        baselines.group_partition(e, rho, "matcher", pattern="k4").count()
        out.append({"graph": name, "k4": n, "ours": ours, "group_matcher": time.time() - began})
    return out


def duplicates(spark: SparkSession, sf_dir: str, name: str, rho: int = 8) -> dict[str, list]:
    e, _ = _loaded(spark, sf_dir, name)
    return {k: [r.asDict() for r in measures.measured_duplicates(e, rho, k).collect()] for k in ("quads", "k4", "matcher")}


def work_correlation(spark: SparkSession, sf_dir: str, names: list[str], rho: int = 8) -> DataFrame:
    """Pearson correlation of run time with d(W + D) over graphs."""
    rows = []
    for name in names:
        e, how = _loaded(spark, sf_dir, name)
        s = measures.graph_stats(e).first()
        rows.append((name, float(s.d_max * (s.wedges_open + s.triangles)), _timed(en.graphlets(e, rho, emit="counts", coloring=how))[0]))
    return measures.corr_time_work(spark.createDataFrame(rows, "name string, work double, seconds double"))


def one_pass_gain(spark: SparkSession, sf_dir: str, name: str, rho: int = 4) -> dict:
    e, how = _loaded(spark, sf_dir, name)
    return {"graph": name, "one_pass": _timed(en.graphlets(e, rho, emit="counts", coloring=how))[0], "six_runs": _timed(baselines.one_type_at_a_time(e, rho, coloring=how))[0]}


def gamma_sweep(spark: SparkSession, sf_dir: str, name: str, gammas=(0, *prob.GAMMAS), rho: int = 4) -> list[dict]:
    """Time and counts against the threshold, with pruning; and the naive way for comparison."""
    e, how = _loaded(spark, sf_dir, name)
    p = prob.assign(e)
    rows = []
    for g in gammas:
        s, n = _timed(prob.run(p, g, "pruned", rho, coloring=how))
        rows.append({"graph": name, "gamma": g, "seconds": s, **{t: n.get(t, 0) for t in TYPES}})
    return rows


def mean_counts(spark: SparkSession, sf_dir: str, name: str, rho: int = 4) -> DataFrame:
    e, how = _loaded(spark, sf_dir, name)
    out = None
    for method in ("exact", "lower", "mid", "upper"):
        one = prob.expected_pct(prob.assign(e), method, rho, how).withColumn("method", F.lit(method))
        out = one if out is None else out.unionByName(one)
    return out
