"""Catalyst-only twins of the kernels: triangles, wedges, bases and all six types by joins."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import graph
from quadlets.schemas import TYPES


def dag(edges: DataFrame, order: str = "degree") -> DataFrame:
    """a, b, ka, kb: arcs up in the order, so out-degrees stay small at hubs."""
    return graph.orient(graph.with_order(edges, order))


def triangles(edges: DataFrame, order: str = "degree") -> DataFrame:
    """u, v, w ascending in the order: pairs of out-arcs of the least vertex, closed by a semi-join."""
    return triangles_of(dag(edges, order))


def triangles_of(d: DataFrame) -> DataFrame:
    """The triangles of arcs as `dag` makes them."""
    x, y = d.select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("kb").alias("kv")), d.select(F.col("a").alias("u"), F.col("b").alias("w"), F.col("kb").alias("kw"))
    open_ = x.join(y, "u").where("kv < kw")
    close = d.select(F.col("a").alias("v"), F.col("b").alias("w"))
    return open_.join(close, ["v", "w"], "left_semi").select("u", "v", "w")


def wedges(edges: DataFrame, open: bool = True) -> DataFrame:  # noqa: A002
    """center, x, y (x < y): pairs of neighbours; open ones lack the edge x-y."""
    arcs = graph.arcs_of(edges)
    x, y = arcs.select(F.col("a").alias("center"), F.col("b").alias("x")), arcs.select(F.col("a").alias("center"), F.col("b").alias("y"))
    pairs = x.join(y, "center").where("x < y")
    return pairs.join(edges.select(F.col("src").alias("x"), F.col("dst").alias("y")), ["x", "y"], "left_anti").select("center", "x", "y") if open else pairs


def bases(edges: DataFrame, order: str = "degree") -> DataFrame:
    """kind, u, v, w of the base shapes: triangle, center_wedge (u is the centre and the least), end_wedge (centre v, least u)."""
    arcs = graph.symmetrize(dag(edges, order))
    e = arcs.where("ka < kb").select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("ka").alias("ku"), F.col("kb").alias("kv"))
    of_u = e.join(arcs.select(F.col("a").alias("u"), F.col("b").alias("w"), F.col("kb").alias("kw")), "u").withColumn("tag", F.lit(1))
    of_v = e.join(arcs.select(F.col("a").alias("v"), F.col("b").alias("w"), F.col("kb").alias("kw")), "v").withColumn("tag", F.lit(2))
    both = of_u.unionByName(of_v).where("w != u and w != v and kw > ku").groupBy("u", "v", "w", "ku", "kv", "kw").agg(F.bit_or("tag").alias("tag"))
    kind = F.when((F.col("tag") == 3) & (F.col("kw") > F.col("kv")), "triangle").when((F.col("tag") == 1) & (F.col("kw") > F.col("kv")), "center_wedge").when(F.col("tag") == 2, "end_wedge")
    return both.withColumn("kind", kind).where("kind is not null").select("kind", "u", "v", "w", "ku", "kv", "kw")


def quads(edges: DataFrame, types: Iterable[str] = TYPES, order: str = "degree") -> DataFrame:
    """gtype, u, v, w, z by three joins of the bases and a bit-or of adjacency tags; the rule table as one CASE."""
    b = bases(edges, order)
    arcs = graph.symmetrize(dag(edges, order)).select(F.col("a"), F.col("b").alias("z"), F.col("kb").alias("kz"))
    reached = None
    for end, tag in (("u", 4), ("v", 2), ("w", 1)):
        one = b.join(arcs, b[end] == arcs["a"]).where("z != u and z != v and z != w").drop("a").withColumn("tag", F.lit(tag))
        reached = one if reached is None else reached.unionByName(one)
    g = reached.groupBy("kind", "u", "v", "w", "ku", "kv", "kw", "z", "kz").agg(F.bit_or("tag").alias("s"))
    rule = F.expr("""
        case when kind = 'triangle' then
               case bit_count(s) when 3 then if(kz > kw, 'k4', null)
                                 when 2 then if(kz > (case s when 3 then ku when 5 then kv else kw end), 'diamond', null)
                                 else 'tailed' end
             when kind = 'center_wedge' then
               case s when 3 then if(kz > ku, 'square', null) when 4 then if(kz > kw, 'star', null)
                      when 2 then if(kz > ku, 'path', null) when 1 then if(kz > ku, 'path', null) end
             else case s when 2 then if(kz > kw, 'star', null) when 1 then if(kz > ku, 'path', null) end end""")
    return g.withColumn("gtype", rule).where(F.col("gtype").isin(*types)).select("gtype", "u", "v", "w", "z")


def k4(edges: DataFrame) -> DataFrame:
    """vs of all 4-cliques: two triangles on one least arc, closed by a semi-join."""
    d = dag(edges)
    return k4_of(d, triangles_of(d))


def k4_of(d: DataFrame, t: DataFrame) -> DataFrame:
    """The 4-cliques of arcs as `dag` makes them and their triangles."""
    x = t.join(t.select("u", "v", F.col("w").alias("z")), ["u", "v"])
    return x.join(d.select(F.col("a").alias("w"), F.col("b").alias("z")), ["w", "z"], "left_semi").select(F.array_sort(F.array("u", "v", "w", "z")).alias("vs"))
