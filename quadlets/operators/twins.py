"""Graphs of items that share keys, by classes of twins: items with the same set of keys have the same neighbours.

All members of a class are adjacent to one another and to all members of the neighbouring classes, so counts of the graph
follow from the classes, their sizes and the edges between them, exactly; a graph of copies costs what one copy costs.
Without twins every class has one member and the counts are the plain closed forms. A class is named by its least member.

Tables whose keys fit a task go by `operators.egos`, which writes no edge; larger ones by joins of the edges between classes.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import egos, graph, relational
from quadlets.operators.extras import co_occurrence
from quadlets.sources.shared import written


@dataclass(frozen=True)
class Classes:
    """members: id (item), class; sizes: id (class), w, deg (of each member; above 0); edges: src, dst between classes."""

    members: DataFrame
    sizes: DataFrame
    edges: DataFrame

    def weighed(self) -> DataFrame:
        """src, dst, wa, wb, da, db."""
        a, b = (self.sizes.select(F.col("id").alias(c), F.col("w").alias(f"w{k}"), F.col("deg").alias(f"d{k}")) for c, k in (("src", "a"), ("dst", "b")))
        return self.edges.join(a, "src").join(b, "dst")


def classes(df: DataFrame, key: str, item: str) -> Classes:
    """The classes of the graph that `extras.co_occurrence` makes of the same rows."""
    one = df.select(F.col(key).alias("k"), F.col(item).cast("long").alias("i")).where("k is not null and i is not null").distinct()
    sets = written(one.groupBy("i").agg(F.array_sort(F.collect_list("k")).alias("ks")), "key-sets")
    found = written(sets.groupBy("ks").agg(F.min("i").alias("class"), F.count("*").alias("w")), "twins")
    edges = written(graph.normalize_edges(co_occurrence(found.select("class", F.explode("ks").alias("k")), "k", "class")), "class-edges")
    w = found.select(F.col("class").alias("b"), "w")
    near = graph.arcs_of(edges).join(w, "b").groupBy(F.col("a").alias("class")).agg(F.sum("w").alias("near"))
    sizes = found.select("class", "w").join(near, "class", "left").select(F.col("class").alias("id"), "w", (F.col("w") - 1 + F.coalesce("near", F.lit(0))).alias("deg")).where("deg > 0")
    return Classes(sets.join(found, "ks").select(F.col("i").alias("id"), "class"), written(sizes, "class-sizes"), edges)


def classes_or_egos(df: DataFrame, key: str, item: str) -> Classes | egos.Egos:
    """The classes as packed key sets, or by joins where they are too many for a task or the keys are no whole numbers."""
    one = df.select(F.col(key).alias("k"), F.col(item).cast("long").alias("i")).where("k is not null and i is not null").distinct()
    if one.schema["k"].dataType.simpleString() not in ("tinyint", "smallint", "int", "bigint"):
        return classes(df, key, item)
    one = written(one.select(F.col("k").cast("long"), "i"), "memberships")
    some = one.join(one.groupBy("k").agg(F.count("*").alias("c")).where("c > 1").select("k"), "k")
    sets = written(some.groupBy("i").agg(F.array_sort(F.collect_list("k")).alias("ks")), "key-sets")
    size = sets.agg(F.count("*").alias("items"), F.coalesce(F.sum(F.size("ks")), F.lit(0)).alias("n")).first()
    return egos.egos(sets) if size["n"] <= egos.FITS and size["items"] <= egos.ITEMS else classes(one, "k", "i")


def row_of(parts: list[DataFrame]) -> DataFrame:
    """One row of the columns of one-row tables."""
    return reduce(lambda a, b: a.join(F.broadcast(b), how="cross"), parts)


def weighed_by(rows: DataFrame, sizes: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """rows with w_<column>, the size of the class in each of the columns."""
    return reduce(lambda r, c: r.join(sizes.select(F.col("id").alias(c), F.col("w").alias(f"w_{c}")), c), columns, rows)


def most_above(c: Classes) -> DataFrame:
    """dag_max: the most neighbours that a vertex has above itself in the order (degree, id).

    Within a class the least member has the most. Classes of its own degree are compared member by member.
    """
    e = c.weighed()
    both = e.select(F.col("src").alias("id"), F.col("da").alias("mine"), F.col("dst").alias("class"), F.col("wb").alias("w"), F.col("db").alias("deg")).unionByName(e.select(F.col("dst").alias("id"), F.col("db").alias("mine"), F.col("src").alias("class"), F.col("wa").alias("w"), F.col("da").alias("deg")))
    larger = both.where("deg > mine").groupBy("id").agg(F.sum("w").alias("n"))
    even = both.where("deg = mine").select("id", "class").join(c.members.withColumnRenamed("id", "member"), "class").where("member > id").groupBy("id").agg(F.count("*").alias("n"))
    own = c.sizes.select("id", (F.col("w") - 1).alias("n"))
    return own.unionByName(larger).unionByName(even).groupBy("id").agg(F.sum("n").alias("o")).agg(F.max("o").alias("dag_max"))


def stats(c: Classes | egos.Egos) -> DataFrame:
    """The columns of measures.graph_stats."""
    d = c.sizes.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("n"), F.coalesce(F.expr("sum(w * deg) div 2"), F.lit(0)).alias("m"), F.max("deg").alias("d_max"), F.sum(F.expr("w * (deg * (deg - 1) div 2)")).alias("wedges_all"), F.sum(F.expr("w * (w - 1) * (w - 2) div 6")).alias("t1"))
    if isinstance(c, egos.Egos):
        rest = [egos.summed(c, egos.STATS, egos.stats_of).select(*(F.col(n).cast("long") for n in egos.STATS))]
    else:
        t2 = c.weighed().agg(F.sum(F.expr("wa * wb * (wa + wb - 2) div 2")).alias("t2"))
        t3 = weighed_by(corners(c), c.sizes, ("x", "y", "z")).agg(F.sum(F.expr("w_x * w_y * w_z")).alias("t3"))
        rest = [t2, t3, most_above(c)]
    row = row_of([d, *rest]).withColumn("triangles", F.expr("coalesce(t1, 0) + coalesce(t2, 0) + coalesce(t3, 0)"))
    return row.select("n", "m", "d_max", "dag_max", (F.col("wedges_all") - 3 * F.col("triangles")).alias("wedges_open"), "wedges_all", "triangles")


def noninduced(c: Classes | egos.Egos) -> DataFrame:
    """One row: path, star, square, tailed, diamond, k4, the numbers of non-induced copies.

    An edge between classes has as many triangles as the classes' other members and the members of the classes that both
    adjoin; an edge within a class has its ends' degree less one. Pairs of one class share all neighbours.
    """
    of_sizes = c.sizes.agg(
        F.sum(F.expr("w * (deg * (deg - 1) * (deg - 2) div 6)")).alias("star"), F.sum(F.expr("(w * (w - 1) div 2) * (deg - 1) * (deg - 1)")).alias("path1"), F.sum(F.expr("(w * (w - 1) div 2) * ((deg - 1) * (deg - 2) div 2)")).alias("pairs1"),
        F.sum(F.expr("(w * (w - 1) div 2) * (deg - 1)")).alias("closed1"), F.sum(F.expr("cast(w * (w - 1) * (w - 2) div 6 as decimal(38, 0)) * (w - 3) div 4")).alias("k1"), F.sum(F.expr("w * (w - 1) * (deg - 1) * (deg - 2)")).alias("tailed1"),
    )
    of_edges = [egos.summed(c, egos.COUNTS, egos.counts_of)] if isinstance(c, egos.Egos) else joined(c)
    row = row_of([of_sizes, *of_edges])
    z = {n: f"coalesce({n}, 0)" for n in row.columns}
    return row.select(*(F.expr(f"cast({e} as bigint)").alias(n) for n, e in {
        "path": f"{z['path1']} + {z['path2']} - ({z['closed1']} + {z['closed2']})", "star": "star", "square": f"({z['pairs1']} + {z['pairs2']} + {z['apart']}) div 2", "tailed": f"({z['tailed1']} + {z['tailed']}) div 2",
        "diamond": f"{z['pairs1']} + {z['pairs2']}", "k4": f"{z['k1']} + {z['k2']} + {z['k3']} + {z['k4_']}",
    }.items()))


def joined(c: Classes) -> list[DataFrame]:
    """One-row tables with the columns `egos.COUNTS`, by joins of the edges between classes."""
    arcs = graph.arcs_of(c.edges)
    mid = c.sizes.select(F.col("id").alias("c"), "w")
    x, y = arcs.select(F.col("a").alias("c"), F.col("b").alias("src")), arcs.select(F.col("a").alias("c"), F.col("b").alias("dst"))
    shared = written(x.join(y, "c").where("src < dst").join(mid, "c").groupBy("src", "dst").agg(F.sum("w").alias("s")), "co-degrees")
    e = written(c.weighed().join(shared, ["src", "dst"], "left").withColumn("t", F.expr("wa + wb - 2 + coalesce(s, 0)")), "class-edges")
    of_edges = e.agg(
        F.sum(F.expr("wa * wb * (da - 1) * (db - 1)")).alias("path2"), F.sum(F.expr("wa * wb * (t * (t - 1) div 2)")).alias("pairs2"), F.sum(F.expr("wa * wb * t")).alias("closed2"), F.sum(F.expr("wa * wb * t * (da + db - 4)")).alias("tailed"),
        F.sum(F.expr("(wa * (wa - 1) * (wa - 2) div 6) * wb + wa * (wb * (wb - 1) * (wb - 2) div 6) + (wa * (wa - 1) div 2) * (wb * (wb - 1) div 2)")).alias("k2"),
    )
    apart = weighed_by(shared.join(c.edges, ["src", "dst"], "left_anti"), c.sizes, ("src", "dst")).agg(F.sum(F.expr("w_src * w_dst * (s * (s - 1) div 2)")).alias("apart"))
    k3 = weighed_by(corners(c), c.sizes, ("x", "y", "z")).agg(F.sum(F.expr("w_x * w_y * w_z * (w_x + w_y + w_z - 3) div 2")).alias("k3"))
    four = relational.k4(c.edges).select(*(F.col("vs")[i].alias(n) for i, n in enumerate("pqrs")))
    k4 = weighed_by(four, c.sizes, tuple("pqrs")).agg(F.sum(F.expr("w_p * w_q * w_r * w_s")).alias("k4_"))
    return [of_edges, apart, k3, k4]


def corners(c: Classes) -> DataFrame:
    """x, y, z of the triangles of three classes."""
    return relational.triangles(c.edges).toDF("x", "y", "z")
