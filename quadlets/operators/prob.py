"""Probabilistic graphs: edge probabilities in per mille, threshold enumeration, sweeps, mean counts, possible worlds.

A graphlet's probability is the product of its edges' probabilities. Products of per-mille integers are exact in 64
bits (at most 10**18), so thresholds are integer comparisons. Two semantics: `strict` tests the induced graphlets of
the whole graph, weak edges still block induced shapes; `pruned` cuts edges below the threshold first, so shapes are
those of the kept graph.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadlets.operators.enumerate import graphlets
from quadlets.schemas import N_EDGES, TYPES

GAMMAS = tuple(range(100, 1000, 100))


def assign(edges: DataFrame, how: str = "uniform_hash", column: str | None = None) -> DataFrame:
    """edges with pk (1..1000): a hash of the ends, a probability column, or relative frequency of a count column."""
    if how == "uniform_hash":
        # remainders first: products of large ids would overflow
        return edges.withColumn("pk", F.expr("cast((pmod(src, 1000) * 7919 + pmod(dst, 1000) * 104729) % 1000 + 1 as int)"))
    if how == "from_column":
        return edges.withColumn("pk", F.greatest(F.lit(1), F.least(F.lit(1000), F.round(F.col(column) * 1000).cast("int"))))
    if how == "frequency":
        top = edges.agg(F.max(column).alias("__top"))
        return edges.join(F.broadcast(top), how="cross").withColumn("pk", F.greatest(F.lit(1), F.ceil(1000 * F.col(column) / F.col("__top")).cast("int"))).drop("__top")
    raise ValueError(f"unknown way to assign probabilities: {how}")


def edges_of_type() -> Column:
    """Number of edges of gtype."""
    e = F.lit(None).cast("int")
    for t, n in N_EDGES.items():
        e = F.when(F.col("gtype") == t, n).otherwise(e)
    return e


def passes(gamma: int) -> Column:
    """prod >= gamma (per mille) in exact integers."""
    c = F.lit(False)
    for t, n in N_EDGES.items():
        c = F.when(F.col("gtype") == t, F.col("prod") >= F.lit(gamma * 1000 ** (n - 1))).otherwise(c)
    return c


def weighted(edges: DataFrame, rho: int = 4, **options) -> DataFrame:
    """gtype, prod, n: counts by exact product; `edges` has pk."""
    return graphlets(edges, rho, emit="weighted", **options)


def run(edges: DataFrame, gamma: int, semantics: str = "strict", rho: int = 4, cuts: Iterable[str] = ("edge", "base", "final"), types: Iterable[str] = TYPES, coloring: str = "mod") -> DataFrame:
    """gtype, n of graphlets with probability >= gamma (per mille), with cuts at three stages.

    edge: arcs below gamma are dropped (pruned) or marked as blocking only (strict) before they are replicated; base:
    bases below gamma are dropped in the kernel; final: the product of all edges is tested.
    """
    cuts = set(cuts)
    if semantics not in ("strict", "pruned"):
        raise ValueError(f"unknown semantics: {semantics}")
    if semantics == "pruned":
        kept = edges.where(F.col("pk") >= gamma)  # reaches the scan if pk is stored
    else:
        kept = edges.withColumn("weak", F.col("pk") < gamma) if "edge" in cuts else edges
    found = graphlets(kept, rho, types, "weighted", coloring, cut=gamma if "base" in cuts else None)
    got = found.where("prod > 0").where(passes(gamma)).groupBy("gtype").agg(F.sum("n").alias("n"))
    kinds = edges.sparkSession.createDataFrame([(t,) for t in types], "gtype string")
    return F.broadcast(kinds).join(got, "gtype", "left").select("gtype", F.coalesce("n", F.lit(0)).alias("n"))


def post_filter(edges: DataFrame, gamma: int, rho: int = 4, coloring: str = "mod") -> DataFrame:
    """The naive way: everything is enumerated, then filtered; its cost does not depend on gamma."""
    return run(edges, gamma, "strict", rho, cuts=(), coloring=coloring)


def sweep(edges: DataFrame, gammas: Iterable[int] = GAMMAS, rho: int = 4, semantics: str = "strict", coloring: str = "mod") -> DataFrame:
    """gtype, gamma, n (counts at or above gamma). strict: one run and a reverse running sum; pruned: a run for each."""
    gammas = sorted(gammas)
    spark = edges.sparkSession
    if semantics == "pruned":
        parts = [run(edges, g, "pruned", rho, coloring=coloring).withColumn("gamma", F.lit(g)) for g in gammas]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out.select("gtype", "gamma", "n")
    level = F.lit(0)
    for g in gammas:
        level = F.when(passes(g), g).otherwise(level)
    hist = weighted(edges, rho, coloring=coloring).withColumn("gamma", level).groupBy("gtype", "gamma").agg(F.sum("n").alias("n"))
    grid = spark.createDataFrame([(t, g) for t in TYPES for g in gammas], "gtype string, gamma int")
    full = grid.join(hist, ["gtype", "gamma"], "left").select("gtype", "gamma", F.coalesce("n", F.lit(0)).alias("n"))
    w = Window.partitionBy("gtype").orderBy(F.desc("gamma")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return full.withColumn("n", F.sum("n").over(w))


def differential(swept: DataFrame) -> DataFrame:
    """gtype, gamma, n: counts within [gamma, next gamma)."""
    w = Window.partitionBy("gtype").orderBy("gamma")
    return swept.withColumn("n", F.col("n") - F.coalesce(F.lead("n").over(w), F.lit(0)))


def expected(edges: DataFrame, method: str = "exact", step: int = 100, rho: int = 4, coloring: str = "mod") -> DataFrame:
    """gtype, mean: the exact sum of probabilities, or interval counts times the interval's lower end, middle or upper end."""
    spark = edges.sparkSession
    if method == "exact":
        scale = F.pow(F.lit(1000.0), edges_of_type())
        got = weighted(edges, rho, coloring=coloring).groupBy("gtype").agg(F.sum(F.col("n") * F.col("prod") / scale).alias("mean"))
    else:
        shift = {"lower": 0.0, "mid": step / 2000, "upper": step / 1000}[method]
        gammas = range(0, 1000, step)
        got = differential(sweep(edges, gammas, rho, coloring=coloring)).groupBy("gtype").agg(F.sum(F.col("n") * (F.col("gamma") / 1000 + shift)).alias("mean"))
    kinds = spark.createDataFrame([(t,) for t in TYPES], "gtype string")
    return F.broadcast(kinds).join(got, "gtype", "left").select("gtype", F.round(F.coalesce("mean", F.lit(0.0)), 6).alias("mean"))


def expected_pct(edges: DataFrame, method: str = "exact", rho: int = 4, coloring: str = "mod") -> DataFrame:
    """gtype, pct of the deterministic count."""
    base = graphlets(edges.select("src", "dst"), rho, emit="counts", coloring=coloring)
    return expected(edges, method, rho=rho, coloring=coloring).join(base, "gtype").select("gtype", F.when(F.col("n") > 0, F.round(100 * F.col("mean") / F.col("n"), 6)).alias("pct"))


def k4(edges: DataFrame, gamma: int, rho: int = 4, coloring: str = "mod") -> DataFrame:
    """n of 4-cliques with probability >= gamma; cutting weak edges first changes nothing for cliques."""
    return run(edges, gamma, "pruned", rho, types=("k4",), coloring=coloring).select("n")


def worlds(edges: DataFrame) -> DataFrame:
    """world_id, present (bits over the edges by rank), pr: all possible worlds of a toy graph of at most 12 edges."""
    w = Window.orderBy("src", "dst")
    e = edges.withColumn("bit", F.row_number().over(w) - 1)
    m = e.count()
    if m > 12:
        raise ValueError("possible worlds are for at most 12 edges")
    ids = edges.sparkSession.range(1 << m).withColumnRenamed("id", "world_id")
    each = ids.join(F.broadcast(e), how="cross")
    on = F.expr("(shiftright(world_id, bit) & 1) = 1")
    return each.groupBy("world_id").agg(F.product(F.when(on, F.col("pk") / 1000).otherwise(1 - F.col("pk") / 1000)).alias("pr"), F.sort_array(F.collect_list(F.when(on, F.struct("src", "dst")))).alias("present"))
