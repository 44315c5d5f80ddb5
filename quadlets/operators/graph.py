"""Preparation of graphs: clean edges, total order, orientation, both directions, colours, adjacency."""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadlets.sources.shared import written


def normalize_edges(df: DataFrame, src: str = "src", dst: str = "dst", p: str | None = None, merge: str = "max") -> DataFrame:
    """Edges with src < dst, once each; nulls and loops go. Of repeated probabilities the largest stays, or noisy-or."""
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    ends = df.where(a.isNotNull() & b.isNotNull() & (a != b)).select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), *([F.col(p).alias("p")] if p else []))
    if not p:
        return ends.distinct()
    joined = F.max("p") if merge == "max" else 1 - F.product(1 - F.col("p"))
    return ends.groupBy("src", "dst").agg(joined.alias("p"))


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("deg"))


def with_order(edges: DataFrame, by: str = "degree") -> DataFrame:
    """Adds ka and kb, the keys of src and dst in the total order: (degree, id), or the id alone."""
    if by == "id":
        key = lambda c: F.struct(F.lit(0).cast("long").alias("deg"), F.col(c).alias("id"))
        return edges.withColumns({"ka": key("src"), "kb": key("dst")})
    if by == "degeneracy":
        d = degeneracy(edges).withColumnRenamed("core", "deg")
    elif by == "degree":
        d = degrees(edges)
    else:
        raise ValueError(f"unknown order: {by}")
    a, b = (d.select(F.col("id").alias(c), F.struct("deg", "id").alias(k)) for c, k in (("src", "ka"), ("dst", "kb")))
    return edges.join(a, "src").join(b, "dst")


def degeneracy(edges: DataFrame, most_rounds: int | None = None) -> DataFrame:
    """id, core: core numbers by repeated h-index of neighbours, until none falls.

    A round counts a vertex's neighbours by their core (so a hub is a row per different core and no list) and is written to
    the shared folder, so that rounds cost alike. Dense graphs take a few rounds, a chain half as many as it has vertices.
    Raises if `most_rounds` are not enough.
    """
    arcs = written(arcs_of(edges.select("src", "dst")), "arcs")
    core = written(arcs.groupBy(F.col("a").alias("id")).agg(F.count("*").alias("core")), "cores")
    above = Window.partitionBy("a").orderBy(F.desc("near")).rowsBetween(Window.unboundedPreceding, 0)
    for turn in count(1):
        near = arcs.join(core.select(F.col("id").alias("b"), F.col("core").alias("near")), "b").groupBy("a", "near").agg(F.count("*").alias("n"))
        h = near.withColumn("h", F.least("near", F.sum("n").over(above))).groupBy(F.col("a").alias("id")).agg(F.max("h").alias("core"))
        now = written(h.join(core.withColumnRenamed("core", "old"), "id"), "cores")
        moved = now.where("core < old").count()
        core = now.select("id", "core")
        if not moved:
            return core
        if turn == most_rounds:
            raise RuntimeError(f"core numbers still fall after {most_rounds} rounds")


def dense_order(edges: DataFrame) -> DataFrame:
    """id, rank: positions in the order (degree, id) from 0, by a range shuffle and per-partition offsets.

    The ranges are written before their sizes are taken, so that both readings see the same partitions.
    """
    d = written(degrees(edges).repartitionByRange("deg", "id").withColumn("part", F.spark_partition_id()), "ranges")
    sizes = d.groupBy("part").agg(F.count("*").alias("size"))
    offset = sizes.select("part", (F.sum("size").over(Window.orderBy("part")) - F.col("size")).alias("offset"))
    inner = F.row_number().over(Window.partitionBy("part").orderBy("deg", "id")) - 1
    return d.withColumn("inner", inner).join(F.broadcast(offset), "part").select("id", (F.col("offset") + F.col("inner")).alias("rank"))


def orient(ordered: DataFrame) -> DataFrame:
    """Arcs a -> b from the smaller to the larger end, with the ends' keys and other columns of the edge."""
    up = F.col("ka") < F.col("kb")
    pick = lambda x, y: F.when(up, F.col(x)).otherwise(F.col(y))
    rest = [c for c in ordered.columns if c not in ("src", "dst", "ka", "kb")]
    return ordered.select(pick("src", "dst").alias("a"), pick("dst", "src").alias("b"), pick("ka", "kb").alias("ka"), pick("kb", "ka").alias("kb"), *rest)


def symmetrize(arcs: DataFrame) -> DataFrame:
    """Both directions of every arc, from one scan."""
    rest = [c for c in arcs.columns if c not in ("a", "b", "ka", "kb")]
    keyed = "ka" in arcs.columns

    def way(a: str, b: str, ka: str, kb: str) -> Column:
        return F.struct(F.col(a).alias("a"), F.col(b).alias("b"), *([F.col(ka).alias("ka"), F.col(kb).alias("kb")] if keyed else []), *rest)

    return arcs.select(F.explode(F.array(way("a", "b", "ka", "kb"), way("b", "a", "kb", "ka"))).alias("e")).select("e.*")


def arcs_of(edges: DataFrame) -> DataFrame:
    """Both directions of unordered edges: a, b and the edge's other columns."""
    return symmetrize(edges.withColumnsRenamed({"src": "a", "dst": "b"}))


def color_of(column: Column | str, rho: int, how: str = "mod") -> Column:
    c = F.col(column) if isinstance(column, str) else column
    if how not in ("mod", "hash"):
        raise ValueError(f"unknown colouring: {how}")
    return F.pmod(c if how == "mod" else F.xxhash64(c), F.lit(rho)).cast("int")


def color(arcs: DataFrame, rho: int, how: str = "mod") -> DataFrame:
    return arcs.withColumns({"ca": color_of("a", rho, how), "cb": color_of("b", rho, how)})


def partition_arcs(arcs: DataFrame, path: str | None = None) -> DataFrame:
    """Coloured arcs dealt out by colour pair, in memory or as Parquet folders."""
    if path is None:
        return arcs.repartition("ca", "cb")
    arcs.repartition("ca", "cb").write.partitionBy("ca", "cb").parquet(path)
    return arcs.sparkSession.read.parquet(path)


def adjacency(edges: DataFrame, chunk: int | None = None) -> DataFrame:
    """id, chunk, nbrs (ascending), deg of the chunk; hubs are cut into chunks by the neighbour's hash."""
    arcs = arcs_of(edges)
    if not chunk:
        return arcs.groupBy(F.col("a").alias("id")).agg(F.array_sort(F.collect_list("b")).alias("nbrs"), F.count("*").alias("deg"))
    d = degrees(edges).select(F.col("id").alias("a"), F.ceil(F.col("deg") / chunk).alias("parts"))
    arcs = arcs.join(d, "a").withColumn("chunk", F.pmod(F.xxhash64("b"), F.col("parts")))
    return arcs.groupBy(F.col("a").alias("id"), "chunk").agg(F.array_sort(F.collect_list("b")).alias("nbrs"), F.count("*").alias("deg"))


def induced(edges: DataFrame, vertices: DataFrame, column: str = "id") -> DataFrame:
    """Edges with both ends among the vertices."""
    v = vertices.select(F.col(column).alias("__v"))
    return reduce(lambda e, end: e.join(v, e[end] == v["__v"], "left_semi"), ("src", "dst"), edges)


def edge_induced(edges: DataFrame, predicate: Column | str) -> DataFrame:
    """End nodes of the chosen edges."""
    return edges.where(predicate).select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def is_clique(edges: DataFrame, vertices: DataFrame, column: str = "id") -> DataFrame:
    """One row: whether all pairs of the vertices are edges."""
    k = vertices.agg(F.countDistinct(column).alias("k"))
    return induced(edges, vertices, column).agg(F.count("*").alias("m")).join(F.broadcast(k), how="cross").select((F.col("m") == F.expr("k * (k - 1) div 2")).alias("is_clique"))
