"""Operators around the methods: they prepare graphs from tables and digest graphlets. All built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadlets.operators import graph, relational


def co_occurrence(df: DataFrame, key: str, item: str, hint: str | None = None) -> DataFrame:
    """src, dst: pairs of different items that share a key; each pair once per key after a distinct on (key, item)."""
    one = df.select(F.col(key).alias("k"), F.col(item).cast("long").alias("i")).where("k is not null and i is not null").distinct()
    other = one.select("k", F.col("i").alias("j"))
    return one.join(other.hint(hint) if hint else other, "k").where("i < j").select(F.col("i").alias("src"), F.col("j").alias("dst"))


def shared_lines(docs: DataFrame, least_chars: int = 20, most_docs: int = 50) -> DataFrame:
    """src, dst: documents that share a line of at least `least_chars` characters found in 2 to `most_docs` documents."""
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least_chars).distinct()
    groups = lines.groupBy("line").agg(F.count("*").alias("c")).where(f"c between 2 and {most_docs}").select("line")
    return co_occurrence(lines.join(groups, "line"), "line", "doc_id")


def common_lines(docs: DataFrame, least_chars: int = 20, most_docs: int = 50) -> DataFrame:
    """line, doc_id, first_doc, docs: members of every line found in more than `most_docs` documents, which shared_lines leaves out.

    All pairs of a line's members are edges: a row per member is the exact form of that clique, linear in the input.
    """
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= least_chars).distinct()
    groups = lines.groupBy("line").agg(F.count("*").alias("docs"), F.min("doc_id").alias("first_doc")).where(F.col("docs") > most_docs)
    return lines.join(groups, "line").select("line", "doc_id", "first_doc", "docs")


def extract_links(pages: DataFrame) -> DataFrame:
    """page_id, path of every distinct href in a page."""
    return pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("path")).distinct()


def vertex_hash(name: Column) -> Column:
    """A vertex id of 60 bits for a name (leading hex digits of its md5), the same in every engine; null stays null."""
    return F.conv(F.substring(F.md5(name), 1, 15), 16, 10).cast("long")


def interval_edges(events: DataFrame, seconds: int, kind: str | None = None) -> DataFrame:
    """src, dst: users with events at most `seconds` apart; an equi join on buckets (own and next) and a residual range."""
    e = (events.where(F.col("event_type") == kind) if kind else events).select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    width = seconds * 1_000_000
    left = e.select(F.col("user_id").alias("a"), F.col("t").alias("ta"), F.floor(F.col("t") / width).alias("b"))
    right = e.select(F.col("user_id").alias("c"), F.col("t").alias("tc"), F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) - 1)).alias("b"))
    pairs = left.join(right, "b").where((F.col("tc") >= F.col("ta")) & (F.col("tc") - F.col("ta") <= width) & (F.col("a") != F.col("c")))
    return graph.normalize_edges(pairs, "a", "c")


def asof_event(left: DataFrame, right: DataFrame, key: str = "user_id", time: str = "ts", value: str = "event_type") -> DataFrame:
    """Each left row with the last value of `right` of its key at or before it: one sort per key, no range join.

    Rows of both sides are put in one sequence; a window carries the last right value forward.
    """
    l = left.select(key, time, F.lit(1).alias("side"), F.struct(*left.columns).alias("row"), F.lit(None).cast(right.schema[value].dataType).alias("v"))
    r = right.select(key, time, F.lit(0).alias("side"), F.lit(None).cast(l.schema["row"].dataType).alias("row"), F.col(value).alias("v"))
    w = Window.partitionBy(key).orderBy(time, "side").rowsBetween(Window.unboundedPreceding, 0)
    return l.unionByName(r).withColumn("last_value", F.last("v", ignorenulls=True).over(w)).where("side = 1").select("row.*", "last_value")


def attach_vertex_attrs(graphlets: DataFrame, attrs: DataFrame, vertex: str = "u", key: str = "id", small: bool = False) -> DataFrame:
    """Attributes of one role's vertex; `small` (a checked size) broadcasts them."""
    side = attrs.withColumnRenamed(key, vertex)
    return graphlets.join(F.broadcast(side) if small else side, vertex, "left")


def close_triangles(wedges: DataFrame, edges: DataFrame) -> DataFrame:
    return wedges.join(edges.select(F.col("src").alias("x"), F.col("dst").alias("y")).hint("shuffle_hash"), ["x", "y"], "left_semi")


def open_only(wedges: DataFrame, edges: DataFrame) -> DataFrame:
    return wedges.join(edges.select(F.col("src").alias("x"), F.col("dst").alias("y")), ["x", "y"], "left_anti")


def filter_edges(edges: DataFrame, predicate: Column | str) -> DataFrame:
    return edges.where(predicate)


def cap_degree(edges: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    """Edges between vertices of at most that degree, and the vertices that went (a guard that reports what it drops)."""
    d = graph.degrees(edges)
    gone = d.where(F.col("deg") > most)
    return edges.join(gone.select(F.col("id").alias("src")), "src", "left_anti").join(gone.select(F.col("id").alias("dst")), "dst", "left_anti").select(*edges.columns), gone


def restrict_to(graphlets: DataFrame, vertices: DataFrame, column: str = "id") -> DataFrame:
    """Graphlets (gtype, vs) all of whose vertices are in the table."""
    rows = graphlets.select("gtype", "vs", F.explode("vs").alias("v"))
    return rows.join(vertices.select(F.col(column).alias("v")).distinct(), "v", "left_semi").groupBy("gtype", "vs").agg(F.count("*").alias("c")).where("c = size(vs)").select("gtype", "vs")


def compare_runs(a: DataFrame, b: DataFrame) -> DataFrame:
    """gtype, n_a, n_b, equal: a full join of two runs' counts."""
    return a.withColumnRenamed("n", "n_a").join(b.withColumnRenamed("n", "n_b"), "gtype", "full").withColumn("equal", F.col("n_a").eqNullSafe(F.col("n_b")))


def type_counts(graphlets: DataFrame) -> DataFrame:
    return graphlets.groupBy("gtype").agg(F.count("*").alias("n"))


def wide_counts(counts: DataFrame, types: list[str]) -> DataFrame:
    return counts.groupBy().pivot("gtype", types).agg(F.first("n"))


def vertices_touched(graphlets: DataFrame, approximate: bool = False) -> DataFrame:
    v = graphlets.select("gtype", F.explode("vs").alias("v"))
    return v.groupBy("gtype").agg((F.approx_count_distinct("v") if approximate else F.countDistinct("v")).alias("vertices"))


def graphlet_degree_vector(graphlets: DataFrame) -> DataFrame:
    """id, gtype, n: in how many graphlets of each type a vertex is."""
    return graphlets.select("gtype", F.explode("vs").alias("id")).groupBy("id", "gtype").agg(F.count("*").alias("n"))


def edge_support(edges: DataFrame) -> DataFrame:
    """src, dst, support: triangles on each edge, 0 included."""
    t = relational.triangles(edges)
    ends = t.select(F.explode(F.array(*(F.struct(F.least(x, y).alias("src"), F.greatest(x, y).alias("dst")) for x, y in (("u", "v"), ("u", "w"), ("v", "w"))))).alias("e"))
    n = ends.groupBy("e.src", "e.dst").agg(F.count("*").alias("support"))
    return edges.select("src", "dst").join(n, ["src", "dst"], "left").select("src", "dst", F.coalesce("support", F.lit(0)).alias("support"))


def clustering_coefficient(edges: DataFrame) -> DataFrame:
    """id, deg, triangles, cc: triangles over pairs of neighbours (null below degree 2)."""
    t = relational.triangles(edges).select(F.explode(F.array("u", "v", "w")).alias("id")).groupBy("id").agg(F.count("*").alias("triangles"))
    d = graph.degrees(edges).join(t, "id", "left").withColumn("triangles", F.coalesce("triangles", F.lit(0)))
    return d.withColumn("cc", F.when(F.col("deg") > 1, F.round(2 * F.col("triangles") / (F.col("deg") * (F.col("deg") - 1)), 9)))


def type_by_segment(graphlets: DataFrame, attrs: DataFrame, outer: str, inner: str, how: str = "rollup", role: str = "u") -> DataFrame:
    """Counts by type along two attributes of one vertex: rollup, cube, or the two grouping sets alone."""
    g = attach_vertex_attrs(graphlets, attrs, role, small=False)
    if how == "sets":
        g.createOrReplaceTempView("__segments")
        return g.sparkSession.sql(f"select {outer}, {inner}, gtype, cast(grouping_id() as bigint) as level, count(*) as n from __segments group by grouping sets (({outer}, gtype), ({inner}, gtype))")
    grouped = g.rollup(outer, inner, "gtype") if how == "rollup" else g.cube(outer, inner, "gtype")
    return grouped.agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"))


def top_edges(edges: DataFrame, k: int) -> DataFrame:
    return edge_support(edges).orderBy(F.desc("support"), "src", "dst").limit(k)


def top_vertices(graphlets: DataFrame, gtype: str, k: int) -> DataFrame:
    v = graphlet_degree_vector(graphlets.where(F.col("gtype") == gtype))
    return v.orderBy(F.desc("n"), "id").limit(k)


def rank_vertices(vector: DataFrame) -> DataFrame:
    """Ranks of vertices within each type."""
    w = Window.partitionBy("gtype").orderBy(F.desc("n"), "id")
    tie = Window.partitionBy("gtype").orderBy(F.desc("n"))
    return vector.select("gtype", "id", "n", F.row_number().over(w).alias("row"), F.rank().over(tie).alias("rank"), F.dense_rank().over(tie).alias("dense_rank"), F.ntile(10).over(w).alias("decile"))


def degree_deciles(edges: DataFrame) -> DataFrame:
    """decile, vertices, least and largest degree; ties in id order. Degrees are counted first, so the window is over distinct degrees."""
    d = graph.degrees(edges).groupBy("deg").agg(F.count("*").alias("c"))
    total = d.agg(F.sum("c").alias("n"))
    upto = F.sum("c").over(Window.orderBy("deg"))
    return d.withColumn("upto", upto).join(F.broadcast(total), how="cross").select(F.least(F.lit(10), F.floor((F.col("upto") - 1) * 10 / F.col("n")) + 1).cast("int").alias("decile"), "c", "deg").groupBy("decile").agg(F.sum("c").alias("vertices"), F.min("deg").alias("least"), F.max("deg").alias("largest"))


def cumulative_ge(histogram: DataFrame, key: str = "gamma", count: str = "n", by: str = "gtype") -> DataFrame:
    w = Window.partitionBy(by).orderBy(key).rowsBetween(Window.currentRow, Window.unboundedFollowing)
    return histogram.withColumn(count, F.sum(count).over(w))


def runs_union(a: DataFrame, b: DataFrame, how: str = "union") -> DataFrame:
    """Set operations on two runs' rows: union, intersect, except, and their `_all` forms."""
    ops = {"union": lambda: a.unionByName(b).distinct(), "union_all": lambda: a.unionByName(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}
    return ops[how]()


def dedupe(graphlets: DataFrame) -> DataFrame:
    return graphlets.dropDuplicates(["vs"])


def sample_types(graphlets: DataFrame, fractions: dict[str, float], seed: int = 1) -> DataFrame:
    """A reproducible sample by type: a hash of the vertices decides, so partitions do not matter."""
    u = F.pmod(F.xxhash64("vs", F.lit(seed)), F.lit(1_000_000)) / 1_000_000
    keep = F.lit(False)
    for t, f in fractions.items():
        keep = keep | ((F.col("gtype") == t) & (u < f))
    return graphlets.where(keep)


def time_bucket(events: DataFrame, minutes: int) -> DataFrame:
    return events.groupBy(F.window("ts", f"{minutes} minutes").alias("w"), "event_type").agg(F.countDistinct("user_id").alias("users")).select(F.col("w.start").alias("start"), "event_type", "users")


def gap_sessions(events: DataFrame, minutes: int) -> DataFrame:
    """user_id, start, events of each session: a new one after a gap longer than `minutes`."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("t", "event_id")
    e = events.select("user_id", "event_id", t.alias("t")).withColumn("new", (F.coalesce(F.col("t") - F.lag("t").over(w), F.lit(2**62)) > minutes * 60_000_000).cast("long"))
    return e.withColumn("s", F.sum("new").over(w)).groupBy("user_id", "s").agg(F.min("t").alias("start_us"), F.count("*").alias("events")).drop("s")


def counts_map(counts: DataFrame) -> DataFrame:
    return counts.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("gtype", "n")))).alias("counts"))


def add_counts(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def codegree(edges: DataFrame) -> DataFrame:
    """x, y, c: common neighbours of every pair that has some."""
    return relational.wedges(edges, open=False).groupBy("x", "y").agg(F.count("*").alias("c"))


def props_key(events: DataFrame, field: str) -> DataFrame:
    return events.withColumn(field, F.get_json_object("props", f"$.{field}"))


def _packed(vectors: DataFrame, k: int) -> DataFrame:
    """e, ids: each different vector once, with the k + 1 least ids that have it; nulls and zero vectors have no cosine and go.

    Equal vectors are at cosine 1 and ties go by id, so no vector needs more of them.
    """
    v = vectors.where("vec_id is not null and embedding is not null and exists(embedding, x -> x <> 0)").select(F.col("vec_id").alias("id"), F.col("embedding").alias("e"))
    some = v.groupBy("e", F.pmod(F.xxhash64("id"), F.lit(16)).alias("salt")).agg(F.slice(F.array_sort(F.collect_set("id")), 1, k + 1).alias("ids"))
    return some.groupBy("e").agg(F.slice(F.array_sort(F.flatten(F.collect_list("ids"))), 1, k + 1).alias("ids"))


def _unit(column) -> "np.ndarray":  # noqa: F821
    import numpy as np

    e = np.array(column.to_pylist(), np.float64)
    return e / np.sqrt((e * e).sum(1, keepdims=True))


def _nearest(a: "pa.Table", b: "pa.Table", k: int) -> tuple[list, list, list]:  # noqa: F821
    """Of each id in a, the k best ids in b by (cosine rounded to 9 digits, id), in slices of bounded memory."""
    import numpy as np

    x, y = _unit(a.column("e")), _unit(b.column("e"))
    ids = [np.array(r) for r in b.column("ids").to_pylist()]
    flat, at = np.concatenate(ids), np.repeat(np.arange(len(ids)), [len(r) for r in ids])
    src, dst, cosine = [], [], []
    step = max(1, (1 << 22) // len(flat))
    for lo in range(0, len(x), step):
        c = np.round(x[lo : lo + step] @ y.T, 9)[:, at]
        for own, row in zip(a.column("ids")[lo : lo + step].to_pylist(), c):
            kept = np.flatnonzero(row >= np.partition(row, -min(k + 1, len(row)))[-min(k + 1, len(row))])
            kept = kept[np.lexsort((flat[kept], -row[kept]))]
            for i in own:
                best = kept[flat[kept] != i][:k]
                src += [i] * len(best)
                dst += flat[best].tolist()
                cosine += row[best].tolist()
    return src, dst, cosine


def knn_edges(vectors: DataFrame, k: int = 3, recall: float = 0.95, bits: int | None = None, seed: int = 5, block: int = 1024, most_tables: int = 64) -> DataFrame:
    """src, dst: each vector's k nearest by cosine (ties by id), undirected.

    With `bits` = 0 the search is exact: blocks of vectors meet pairwise, two blocks a group, so every vector is sent once
    to each block.
    Else vectors meet in buckets of random planes through the medians of a sample. There are enough planes that a
    bucket holds about `block` vectors, whatever their number, and enough tables that the true nearest of 200 vectors,
    found by an exact scan, share a bucket in `recall` of cases; if `most_tables` do not do, the search is exact.
    """
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    v = _packed(vectors, k).persist()
    n = v.count()
    if bits is None:
        bits = max(0, int(np.ceil(np.log2(max(n, 1) / block))))
    tables = 0
    if bits:
        sample = v.orderBy(F.xxhash64("e", F.lit(seed))).limit(1000).toArrow()
        asked = sample.slice(0, 200)

        def scan(batches):
            for batch in batches:
                if len(batch):
                    b = pa.Table.from_batches([batch])
                    s, d, c = _nearest(asked, b, k)
                    where = {i: r for r, x in enumerate(b.column("ids").to_pylist()) for i in x}
                    yield pa.record_batch({"s": pa.array(s, pa.int64()), "d": pa.array(d, pa.int64()), "c": pa.array(c, pa.float64()), "f": b.column("e").combine_chunks().take(pa.array([where[i] for i in d], pa.int64())).cast(pa.list_(pa.float64()))})

        w = Window.partitionBy("s").orderBy(F.desc("c"), "d")
        true = v.mapInArrow(scan, "s long, d long, c double, f array<double>").withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).toArrow()
        own = {i: r for r, x in enumerate(asked.column("ids").to_pylist()) for i in x}
        units = _unit(sample.column("e"))
        planes = np.random.default_rng(seed).normal(size=(most_tables * bits, units.shape[1]))
        middle = np.median(units @ planes.T, axis=0)
        left, right = units[[own[i] for i in true.column("s").to_pylist()]], _unit(true.column("f"))
        same = ((left @ planes.T > middle) == (right @ planes.T > middle)).reshape(-1, most_tables, bits).all(2)
        found = np.maximum.accumulate(same, axis=1).mean(0)
        tables = int(np.argmax(found >= recall)) + 1 if (found >= recall).any() else 0

    def meet(key, table):
        src, dst, c = [], [], []
        a = b = table
        if "mine" in table.column_names:
            a, b = table.filter(table.column("mine")), table.filter(pc.invert(table.column("mine")))
        for x in (a.slice(lo, block) for lo in range(0, len(a), block)):
            for out, more in zip((src, dst, c), _nearest(x, b, k) if len(b) else ()):
                out += more
        return pa.table({"id": pa.array(src, pa.int64()), "o": pa.array(dst, pa.int64()), "c": pa.array(c, pa.float64())})

    kind = "id long, o long, c double"
    if tables:
        planes, middle = planes[: tables * bits], middle[: tables * bits]

        def keyed(batches):
            for batch in batches:
                if len(batch):
                    bit = (_unit(batch.column(0)) @ planes.T > middle).reshape(-1, tables, bits)
                    code = bit @ (1 << np.arange(bits)) + (np.arange(tables) << bits)
                    yield pa.record_batch({"e": batch.column(0), "ids": batch.column(1), "keys": pa.array(code.tolist(), pa.list_(pa.int64()))})

        near = v.mapInArrow(keyed, f"e {v.schema['e'].dataType.simpleString()}, ids array<long>, keys array<long>").select("e", "ids", F.explode("keys").alias("key")).groupBy("key").applyInArrow(meet, kind)
    else:
        # a pair of blocks a task: every vector goes once with its own block as asking, and once to every block as asked
        blocks = max(1, -(-n // block))
        b = v.withColumn("b", F.pmod(F.xxhash64("e"), F.lit(blocks)))
        every = F.sequence(F.lit(0), F.lit(blocks - 1))
        asking = b.select("e", "ids", F.lit(True).alias("mine"), F.col("b").cast("int").alias("p"), F.explode(every).alias("q"))
        others = b.select("e", "ids", F.lit(False).alias("mine"), F.explode(every).alias("p"), F.col("b").cast("int").alias("q"))
        near = asking.union(others).groupBy("p", "q").applyInArrow(meet, kind)
    w = Window.partitionBy("id").orderBy(F.desc("c"), "o")
    best = near.distinct().withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("id", "o")
    # ids beyond the k + 1 least of equal vectors: their nearest are the k least, as any other's with that vector
    lesser = v.where(F.size("ids") == k + 1).select("e", F.slice("ids", 1, k).alias("first"), F.col("ids")[k].alias("last"))
    rest = vectors.select(F.col("vec_id").alias("id"), F.col("embedding").alias("e")).join(lesser, "e").where("id > last").select("id", F.explode("first").alias("o"))
    return graph.normalize_edges(best.union(rest), "id", "o")
