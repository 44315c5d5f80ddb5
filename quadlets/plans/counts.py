"""Counts without enumeration, and conversion between induced and non-induced counts."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import egos, graph, relational, twins
from quadlets.schemas import PATTERN_EDGES, SPANNING, TYPES, inverse_spanning
from quadlets.sources.shared import written

#: Vertices whose degrees are sent to all tasks at most.
BROADCAST_ROWS = 300_000


def _long(df: DataFrame, columns: tuple[str, ...] = TYPES) -> DataFrame:
    return df.select(F.explode(F.array(*(F.struct(F.lit(c).alias("gtype"), F.coalesce(F.col(c), F.lit(0)).cast("long").alias("n")) for c in columns))).alias("r")).select("r.*")


def squares(edges: DataFrame) -> DataFrame:
    """u, w, c: c two-edge paths between u and w whose other vertices are all below u in the order; two of them make a square.

    Every square has one largest vertex, so it is counted once. A middle costs its degree for each neighbour above it: hubs
    are seldom below a neighbour, so no pairs of a hub's neighbours are made.
    """
    return squares_of(relational.dag(edges))


def squares_of(up: DataFrame) -> DataFrame:
    """The squares of arcs as `relational.dag` makes them."""
    first = up.select(F.col("a").alias("v"), F.col("b").alias("u"), F.col("kb").alias("ku"))
    second = graph.symmetrize(up).select(F.col("a").alias("v"), F.col("b").alias("w"), F.col("kb").alias("kw"))
    return first.join(second, "v").where("kw < ku").groupBy("u", "w").agg(F.count("*").alias("c"))


def arcs_of_inner(edges: DataFrame, d: DataFrame) -> DataFrame:
    """Arcs, as `relational.dag` makes them, between vertices of two neighbours and more; d: degrees in the whole graph.

    Vertices of one neighbour have no part in triangles and squares, and are no inner vertices of paths.
    """
    inner = d.where("deg >= 2")
    ends = (inner.select(F.col("id").alias(c), F.struct("deg", "id").alias(k)) for c, k in (("src", "ka"), ("dst", "kb")))
    a, b = ends if inner.count() <= BROADCAST_ROWS else (e.hint("merge") for e in ends)
    return graph.orient(edges.join(a, "src").join(b, "dst"))


def noninduced_counts(edges: DataFrame) -> DataFrame:
    """gtype, n of non-induced copies by closed forms: degrees, triangles per edge and vertex, squares by their largest vertex, 4-cliques.

    Degrees and the arcs between inner vertices are written once. The joins of arcs are by sorting, as a compressed size says
    little of the memory that sending the rows to all tasks would take.
    """
    edges = edges.select("src", "dst")
    d = written(graph.degrees(edges), "degrees")
    up = written(arcs_of_inner(edges, d), "inner-arcs").hint("merge")
    t = relational.triangles_of(up).hint("merge")
    per_edge = t.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("u"), F.col("w").alias("v")), F.struct(F.col("v").alias("u"), F.col("w").alias("v")))).alias("e")).groupBy("e.u", "e.v").agg(F.count("*").alias("t"))
    per_vertex = t.select(F.explode(F.array("u", "v", "w")).alias("id")).groupBy("id").agg(F.count("*").alias("t"))
    one = [
        up.agg(F.sum(F.expr("(ka.deg - 1) * (kb.deg - 1)")).alias("p")),
        d.agg(F.sum(F.expr("deg * (deg - 1) * (deg - 2) div 6")).alias("star")),
        squares_of(up).agg(F.sum(F.expr("c * (c - 1) div 2")).alias("square")),
        per_vertex.join(d.where("deg >= 2").hint("merge"), "id").agg(F.sum(F.expr("t * (deg - 2)")).alias("tailed")),
        per_edge.agg(F.sum(F.expr("t * (t - 1) div 2")).alias("diamond"), F.expr("sum(t) div 3").alias("d")),
        relational.k4_of(up, t).agg(F.count("*").alias("k4")),
    ]
    row = reduce(lambda a, b: a.join(F.broadcast(b), how="cross"), one)  # one row each
    return _long(row.withColumn("path", F.col("p") - 3 * F.coalesce("d", F.lit(0))))


def _convert(counts: DataFrame, matrix: tuple[tuple[int, ...], ...]) -> DataFrame:
    rows = [(TYPES[i], TYPES[j], matrix[i][j]) for i in range(6) for j in range(6) if matrix[i][j]]
    m = counts.sparkSession.createDataFrame(rows, "to string, gtype string, f long")
    got = F.broadcast(m).join(counts, "gtype", "left").groupBy("to").agg(F.sum(F.col("f") * F.coalesce("n", F.lit(0))).alias("n"))
    return got.select(F.col("to").alias("gtype"), "n")


def to_noninduced(induced: DataFrame) -> DataFrame:
    """(gtype, n) induced -> non-induced: each type's spanning copies in each other type."""
    return _convert(induced, SPANNING)


def to_induced(noninduced: DataFrame) -> DataFrame:
    return _convert(noninduced, inverse_spanning())


def closed_form(edges: DataFrame) -> DataFrame:
    """Induced counts of all six types without enumerating them: the only way to all counts of huge graphs."""
    return to_induced(noninduced_counts(edges))


def twin_counts(classes: twins.Classes | egos.Egos) -> DataFrame:
    """closed_form of a graph given by classes of twins."""
    return to_induced(_long(twins.noninduced(classes)))


def spanning_copies(pattern: str, host: str) -> list[tuple[int, ...]]:
    """The mappings of a pattern's vertices onto the host's that make different spanning copies."""
    from itertools import permutations

    edges = {frozenset(e) for e in PATTERN_EDGES[host]}
    seen, out = set(), []
    for p in permutations(range(4)):
        copy = frozenset(frozenset((p[a], p[b])) for a, b in PATTERN_EDGES[pattern])
        if copy <= edges and copy not in seen:
            seen.add(copy)
            out.append(p)
    return out


def expand_noninduced(graphlets: DataFrame, edges: DataFrame, pattern: str) -> DataFrame:
    """Every non-induced copy of the pattern in (gtype, vs): vs again, and the copy's edges.

    A copy is a spanning subgraph of an induced graphlet; the graphlet's own edges choose which templates hold.
    """
    pairs = [(i, j) for i in range(4) for j in range(i + 1, 4)]
    templates = sorted({tuple(sorted(tuple(sorted((p[a], p[b]))) for a, b in PATTERN_EDGES[pattern])) for p in spanning_copies(pattern, "k4")})
    ends = graphlets.select("gtype", "vs", F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.col("vs")[i].alias("src"), F.col("vs")[j].alias("dst")) for k, (i, j) in enumerate(pairs)))).alias("e")).select("gtype", "vs", "e.*")
    mask = ends.join(edges.select("src", "dst"), ["src", "dst"], "left_semi").groupBy("gtype", "vs").agg(F.sum(F.expr("shiftleft(1, k)")).alias("mask"))
    copies = F.array(*(F.struct(F.lit(sum(1 << pairs.index(e) for e in t)).alias("m"), F.array(*(F.array(F.col("vs")[a], F.col("vs")[b]) for a, b in t)).alias("edges")) for t in templates))
    return mask.withColumn("c", F.explode(copies)).where("(mask & c.m) = c.m").select("gtype", "vs", F.col("c.edges").alias("edges"))
