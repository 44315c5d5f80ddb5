"""Cost and accuracy measures: reads, base work, fourth-vertex work, duplicates, balance, scaling."""

from __future__ import annotations

from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import baselines, graph, relational
from quadlets.operators.enumerate import graphlets, replicate, tagged_arcs
from quadlets.plans import catalogue


def graph_stats(edges: DataFrame) -> DataFrame:
    """n, m, d_max, wedges_open, wedges_all, triangles, dag_max: one row, from degrees and triangles alone."""
    d = graph.degrees(edges).agg(F.count("*").alias("n"), (F.sum("deg") / 2).cast("long").alias("m"), F.max("deg").alias("d_max"), F.sum(F.expr("deg * (deg - 1) div 2")).alias("wedges_all"))
    t = relational.triangles(edges).agg(F.count("*").alias("triangles"))
    out = relational.dag(edges).groupBy("a").agg(F.count("*").alias("o")).agg(F.max("o").alias("dag_max"))
    row = d.join(F.broadcast(t), how="cross").join(F.broadcast(out), how="cross")
    return row.select("n", "m", "d_max", "dag_max", (F.col("wedges_all") - 3 * F.col("triangles")).alias("wedges_open"), "wedges_all", "triangles")


def color_split(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """m_eq, m_neq: edges within and across colours."""
    same = graph.color_of("src", rho, coloring) == graph.color_of("dst", rho, coloring)
    return edges.agg(F.count_if(same).alias("m_eq"), F.count_if(~same).alias("m_neq"))


def reads(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """measured (undirected edges that all tasks got) and formula."""
    arcs = tagged_arcs(edges, rho, coloring, directed=True)
    measured = replicate(arcs, catalogue.catalogue(edges.sparkSession, rho)).agg(F.count("*").alias("measured"))
    formula = F.lit(comb(rho, 2)) * (F.col("m_eq") + F.col("m_neq")) - F.lit(rho - 2) * F.col("m_neq")
    return measured.join(F.broadcast(color_split(edges, rho, coloring).select(formula.cast("long").alias("formula"))), how="cross")


def role_vertices(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """c0..c3, vertices (how many the four roles choose from, by their colours), colors of the task."""
    n = graph.degrees(edges).groupBy(graph.color_of("id", rho, coloring).alias("c")).agg(F.count("*").alias("n"))
    out = catalogue.tuples_df(edges.sparkSession, rho)
    for i in range(4):
        out = out.join(F.broadcast(n.select(F.col("c").alias(f"c{i}"), F.col("n").alias(f"n{i}"))), f"c{i}")
    return out.select("c0", "c1", "c2", "c3", F.expr("n0 + n1 + n2 + n3").alias("vertices"), F.concat_ws(",", F.col("colors").cast("array<string>")).alias("colors"))


def reads_sweep(edges: DataFrame, rhos: list[int], coloring: str = "mod") -> DataFrame:
    """rho, reads_ours, reads_group, reads_gap for several rho from one pass over the edges."""
    each = edges.withColumn("rho", F.explode(F.array(*(F.lit(r) for r in rhos))))
    c = (lambda x: F.pmod(F.col(x), F.col("rho"))) if coloring == "mod" else (lambda x: F.pmod(F.xxhash64(x), F.col("rho")))
    got = each.groupBy("rho").agg(F.count("*").alias("m"), F.count_if(c("src") != c("dst")).alias("q"))
    ours, group = F.expr("rho * (rho - 1) div 2 * m - (rho - 2) * q"), F.expr("(rho - 1) * (rho - 2) div 2 * m")
    return got.select("rho", ours.cast("long").alias("reads_ours"), group.cast("long").alias("reads_group"), (ours - group).cast("long").alias("reads_gap"))


def reads_expected(edges: DataFrame, rhos: list[int]) -> DataFrame:
    """rho, reads: expected reads of the edges under random colours."""
    m = edges.agg(F.count("*").alias("m"))
    each = F.array(*(F.struct(F.lit(r).alias("rho"), F.round(catalogue.expected_reads(r, F.col("m")), 6).alias("reads")) for r in rhos))
    return m.select(F.explode(each).alias("r")).select("r.*")


def base_work(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """Bounds on the work for bases: ours, group, gap, and the exact sum over arcs of both ends' degrees."""
    split = color_split(edges, rho, coloring)
    d = graph.degrees(edges)
    exact = d.agg(F.sum(F.expr("deg * deg")).alias("s"), F.max("deg").alias("d"))
    x = split.join(F.broadcast(exact), how="cross")
    # m counts arcs in both directions, as the symmetrised graph has them
    ours = 2 * comb(rho, 2) * 2 * F.col("m_eq") * F.col("d") + 2 * (1 + comb(rho - 1, 2)) * 2 * F.col("m_neq") * F.col("d")
    group = 2 * comb(rho - 1, 2) * 2 * (F.col("m_eq") + F.col("m_neq")) * F.col("d")
    return x.select(ours.cast("long").alias("ours"), group.cast("long").alias("group_partition"), (ours - group).cast("long").alias("gap"), (2 * F.col("s")).cast("long").alias("exact"))


def base_work_gap(rho: int, m: int, d: int) -> float:
    """Expected difference of the bounds under random colours."""
    return (4 - 4 / rho) * m * d


def bases_by_colors(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """shape (triangle, wedge), colors (1..3), n of base shapes by how many colours they have."""
    t = relational.triangles(edges).select(F.lit("triangle").alias("shape"), "u", "v", "w")
    o = relational.wedges(edges).select(F.lit("wedge").alias("shape"), F.col("center").alias("u"), F.col("x").alias("v"), F.col("y").alias("w"))
    n = F.size(F.array_distinct(F.array(*(graph.color_of(c, rho, coloring) for c in "uvw"))))
    return t.unionByName(o).groupBy("shape", n.alias("colors")).agg(F.count("*").alias("n"))


def fourth_work(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """Bounds on the fourth vertex's work: group scheme, ours (3 rho d (D + W)), and the work saved.

    A base of one colour is in C(rho-1,2) three-colour and, without same-colour arcs, no four-colour groups; of two in
    rho-2; of three in one three-colour and rho-3 four-colour groups. A wedge of two colours with equal ends is also in
    C(rho-2,2) four-colour groups.
    """
    b = bases_by_colors(edges, rho, coloring)
    d = graph.degrees(edges).agg(F.max("deg").alias("d"))
    visits = F.when(F.col("colors") == 1, comb(rho - 1, 2)).when(F.col("colors") == 2, rho - 2).otherwise(rho - 2)
    got = b.agg(F.sum(F.col("n") * visits).alias("g"), F.sum("n").alias("s")).join(F.broadcast(d), how="cross")
    return got.select((3 * F.col("d") * F.col("g")).cast("long").alias("group_partition"), (3 * rho * F.col("d") * F.col("s")).cast("long").alias("ours"), (3 * F.col("d") * (F.col("g") - rho * F.col("s"))).cast("long").alias("saved"))


def tradeoff(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """base_gap (work for bases that we add) against saved (fourth-vertex work that we save) and which is larger."""
    a, b = base_work(edges, rho, coloring).select("gap"), fourth_work(edges, rho, coloring).select("saved")
    return a.join(F.broadcast(b), how="cross").select(F.col("gap").alias("base_gap"), "saved", (F.col("saved") > F.col("gap")).alias("worth_it"))


def base_visits(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """visits of bases in all tasks, counted by the kernel; rho * (D + W) by formula for rho >= 4."""
    return graphlets(edges, rho, emit="visits", coloring=coloring).agg(F.sum("base_visits").alias("base_visits"), F.sum("candidates").alias("candidates"), F.sum("emitted").alias("emitted"))


def balance(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """tasks, max and mean arcs and candidates of a task, and max over mean."""
    v = graphlets(edges, rho, emit="visits", coloring=coloring)
    return v.agg(F.count("*").alias("tasks"), F.max("arcs").alias("max_arcs"), F.max("candidates").alias("max_work"), F.round(F.max("candidates") / F.avg("candidates"), 6).alias("imbalance"))


def expected_duplicates(rho: int) -> dict[str, float]:
    """Percent of repeated emissions of the right type that the group scheme makes under random colours, by type."""
    def share(k: int) -> float:
        return {1: 1, 2: 7 * (rho - 1), 3: 6 * (rho - 1) * (rho - 2), 4: (rho - 1) * (rho - 2) * (rho - 3)}[k] / rho**3

    found = share(1) * comb(rho - 1, 2) + share(2) * (rho - 2) + share(3) + share(4)
    # colourings without an edge inside a colour are found by four-colour groups as well: (three colours, two colours)
    more = {"path": (3, 1), "star": (3, 1), "square": (2, 1), "tailed": (2, 0), "diamond": (1, 0), "k4": (0, 0)}
    extra = {t: a * (rho - 1) * (rho - 2) * (rho - 3) / rho**3 + b * (rho - 1) * comb(rho - 2, 2) / rho**3 for t, (a, b) in more.items()}
    return {t: 100 * (found + e - 1) for t, e in extra.items()}


def expected_repeats(edges: DataFrame, rho: int) -> DataFrame:
    """gtype, n, pct, repeats: what the group scheme emits again of a graph's graphlets, under random colours."""
    pct = F.coalesce(*(F.when(F.col("gtype") == t, F.lit(round(v, 6))) for t, v in expected_duplicates(rho).items()))
    found = graphlets(edges, 4, emit="counts").withColumn("pct", pct)
    return found.withColumn("repeats", F.round(F.col("n") * F.col("pct") / 100, 2))


def measured_duplicates(edges: DataFrame, rho: int, kernel: str = "quads", pattern: str = "k4", coloring: str = "hash") -> DataFrame:
    """gtype, emitted, unique, duplicate_pct of the group scheme: right types only for the quad kernel."""
    return baselines.duplicates(baselines.group_partition(edges, rho, kernel, "guarded" if kernel == "quads" else "raw", pattern, coloring))


def predictor(profiles: DataFrame) -> DataFrame:
    """name, d(W + D): the measure that run time follows."""
    return profiles.withColumn("work", F.col("d_max") * (F.col("wedges_open") + F.col("triangles")))


def corr_time_work(runs: DataFrame) -> DataFrame:
    """Pearson correlation of seconds with work, plain and in logarithms."""
    return runs.agg(F.corr("work", "seconds").alias("pearson"), F.corr(F.ln("work"), F.ln("seconds")).alias("log_log"))


def scaling_slope(runs: DataFrame) -> DataFrame:
    """Slope of log2 seconds over log2 workers; -1 is perfect scaling."""
    return runs.agg(F.regr_slope(F.log2("seconds"), F.log2("workers")).alias("slope"))


def gamma_gain(runs: DataFrame) -> DataFrame:
    """gamma, seconds(0) / seconds(gamma)."""
    base = runs.where("gamma = 0").select(F.col("seconds").alias("s0"))
    return runs.join(F.broadcast(base), how="cross").select("gamma", (F.col("s0") / F.col("seconds")).alias("gain"))


def navg_error(means: DataFrame, exact: DataFrame) -> DataFrame:
    """gtype, error: relative error of mean counts (gtype, mean) against the exact ones."""
    e = exact.select("gtype", F.col("mean").alias("exact"))
    return means.join(e, "gtype").select("gtype", F.when(F.col("exact") != 0, F.round(F.abs(F.col("mean") - F.col("exact")) / F.col("exact"), 9)).alias("error"))


def group_reads_gap(edges: DataFrame, rho: int, coloring: str = "mod") -> DataFrame:
    """Arcs that all tasks read, under the color-tuple plan and under the group baseline, measured; and their difference."""
    from quadlets.plans import catalogue

    arcs = graph.color(graph.arcs_of(edges), rho, coloring)
    n = arcs.groupBy("ca", "cb").agg(F.count("*").alias("n"))
    spark = edges.sparkSession
    tuples = catalogue.catalogue(spark, rho).groupBy("ca", "cb").agg(F.count("*").alias("tasks"))
    groups = baselines.group_catalogue(rho)
    rows = [(a, b) for g in groups for a in g for b in g if a != b or len(g) < 4]
    grouped = spark.createDataFrame(rows, "ca int, cb int").groupBy("ca", "cb").agg(F.count("*").alias("groups"))
    both = n.join(F.broadcast(tuples), ["ca", "cb"], "left").join(F.broadcast(grouped), ["ca", "cb"], "left")
    out = both.agg(F.coalesce(F.sum(F.col("n") * F.col("tasks")), F.lit(0)).alias("ours"), F.coalesce(F.sum(F.col("n") * F.col("groups")), F.lit(0)).alias("group_partition"))
    return out.withColumn("gap", F.col("ours") - F.col("group_partition"))
