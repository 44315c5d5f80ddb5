"""Queries of the graph engine: name -> (query, SQL or None)."""

from __future__ import annotations

from collections.abc import Callable
from math import comb

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.functions import sql as fsql
from quadlets.operators import baselines, egos, extras, graph, prob, relational, twins
from quadlets.operators import enumerate as en
from quadlets.plans import catalogue, counts, measures, optimize
from quadlets.queries import sql_parts as sp
from quadlets.schemas import TYPES
from quadlets.sources import recipes, tables

Query = Callable[[SparkSession, str], DataFrame]
FOUND: dict[str, tuple[Query, str | None]] = {}
MAIN = "co_supply48"


def to_text() -> Column:
    return F.concat_ws(",", F.col("vs").cast("array<string>")).alias("vs")


def add(name: str, query: Query, sql: str | None = None) -> None:
    FOUND[name] = (query, sql)


def on(name: str, f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(recipes.graph(spark, sf_dir, name))


def event_classes(spark: SparkSession, sf_dir: str) -> twins.Classes | egos.Egos:
    return twins.classes_or_egos(recipes.event_slots(spark, sf_dir), "slot", "user_id")


def how(name: str) -> str:
    return "hash" if name in recipes.BIPARTITE else "mod"


def text(df: DataFrame) -> DataFrame:
    """gtype and the sorted vertices as one string."""
    return df.select("gtype", to_text())


def vs_sql(of: str = "v") -> str:
    return f"array_to_string({of}, ',')"


# profiles and preparation
ORDERED = ", o as (select if((p.deg, e.src) < (q.deg, e.dst), e.src, e.dst) as a, if((p.deg, e.src) < (q.deg, e.dst), e.dst, e.src) as b from e join d p on p.id = e.src join d q on q.id = e.dst)"
PROFILE = """, x as (select count(*) as n, max(deg) as d_max, sum(deg * (deg - 1) // 2) as wedges_all from d)
    select n, (select count(*) from e) as m, d_max, (select max(c) from (select count(*) as c from o group by a) y) as dag_max,
    cast(wedges_all - 3 * (select count(*) from t) as bigint) as wedges_open, cast(wedges_all as bigint) as wedges_all, (select count(*) from t) as triangles from x"""
for _g in recipes.RECIPES:
    add(f"graph_profile_{_g}", (lambda s, d: twins.stats(event_classes(s, d))) if _g == "co_event10" else on(_g, measures.graph_stats), sp.base(_g) + ORDERED + PROFILE)
add("degrees", on(MAIN, graph.degrees), sp.base(MAIN) + " select id, deg from d")
add("eta_order", on(MAIN, graph.dense_order), sp.base(MAIN) + " select id, row_number() over (order by deg, id) - 1 as rank from d")
add("dag_outdegree", on(MAIN, lambda e: relational.dag(e).groupBy(F.col("a").alias("id")).agg(F.count("*").alias("out"))), sp.base(MAIN) + ORDERED + " select a as id, count(*) as out from o group by a")
add("symmetrized_arcs", on(MAIN, lambda e: graph.arcs_of(e)), sp.base(MAIN) + " select a, b from s")
add("color_split_r4", on(MAIN, lambda e: measures.color_split(e, 4)), sp.base(MAIN) + " select cast(count(*) filter (src % 4 = dst % 4) as bigint) as m_eq, cast(count(*) filter (src % 4 <> dst % 4) as bigint) as m_neq from e")
add("arc_partition_sizes_r4", on(MAIN, lambda e: graph.partition_arcs(graph.color(graph.arcs_of(e), 4)).groupBy("ca", "cb").agg(F.count("*").alias("n"))), sp.base(MAIN) + " select cast(a % 4 as int) as ca, cast(b % 4 as int) as cb, count(*) as n from s group by 1, 2")
add("adjacency", on(MAIN, lambda e: graph.adjacency(e).select("id", F.concat_ws(",", F.col("nbrs").cast("array<string>")).alias("nbrs"), "deg")), sp.base(MAIN) + " select a as id, string_agg(b, ',' order by b) as nbrs, count(*) as deg from s group by a")
add("adjacency_chunked", on(MAIN, lambda e: graph.adjacency(e, 4).groupBy("id").agg(F.sum("deg").alias("deg"))), sp.base(MAIN) + " select id, cast(deg as bigint) as deg from d")
CORES = """, r as (select 0 as turn, id, deg as core from d union all select turn + 1, id, max(least(core, near))
    from (select r.turn, s.a as id, r.core, count(*) over (partition by s.a order by r.core desc) as near from r join s on s.b = r.id where r.turn < 60) x group by turn, id)
    select id, core from r where turn = 60"""
add("core_numbers", on(MAIN, graph.degeneracy), sp.base(MAIN).replace("with e", "with recursive e", 1) + CORES)
add("induced_subgraph", on(MAIN, lambda e: graph.induced(e, graph.degrees(e).where("deg >= 8"))), sp.base(MAIN) + " select src, dst from e where src in (select id from d where deg >= 8) and dst in (select id from d where deg >= 8)")
add("edge_induced_vertices", on(MAIN, lambda e: graph.edge_induced(e, "src % 3 = 0")), sp.base(MAIN) + " select distinct id from (select src as id from e where src % 3 = 0 union all select dst from e where src % 3 = 0) x")
add("is_clique_nations", on("nation_trade", lambda e: graph.is_clique(e, graph.degrees(e).orderBy(F.desc("deg"), "id").limit(5))), sp.base("nation_trade") + ", v as (select id from d order by deg desc, id limit 5) select (select count(*) from e where src in (select id from v) and dst in (select id from v)) = (select count(*) * (count(*) - 1) // 2 from v) as is_clique")

# the color-tuple plan
TUPLES = "with c as (select unnest(range({r}))::int as c), x as (select a.c as c0, b.c as c1, p.c as c2, q.c as c3, list_sort(list_distinct([a.c, b.c, p.c, q.c])) as s from c a, c b, c p, c q), y as (select c0, c1, c2, c3, array_to_string(if(len(s) = 1, list_sort([c0, ((c0 + 1) % {r})::int]), s), ',') as colors from x)"
# the same over the colours that a graph's vertices have
VERTEX_TUPLES = sp.base(MAIN) + TUPLES.replace("with c as (select unnest(range({r}))::int as c)", ", c as (select cast(id % {r} as int) as c, count(*) as n from d group by 1)").replace("q.c as c3,", "q.c as c3, a.n + b.n + p.n + q.n as vertices,").replace("c2, c3, array", "c2, c3, vertices, array")
add("tuples_r4", on(MAIN, lambda e: measures.role_vertices(e, 4)), VERTEX_TUPLES.format(r=4) + " select * from y")
for _r in (4, 8):
    add(f"tasks_r{_r}", on(MAIN, lambda e, r=_r: measures.role_vertices(e, r).groupBy("colors").agg(F.count("*").alias("n_tuples"), F.sum("vertices").alias("vertices"))), VERTEX_TUPLES.format(r=_r) + " select colors, count(*) as n_tuples, cast(sum(vertices) as bigint) as vertices from y group by colors")
add("task_arcs_r4", on(MAIN, lambda e: en.replicate(graph.color(graph.arcs_of(e), 4), catalogue.catalogue(e.sparkSession, 4)).groupBy("task_id").agg(F.countDistinct("ca", "cb").alias("arc_sets"), F.count("*").alias("arcs"))), sp.base(MAIN) + TUPLES.replace("with c as", ", c as", 1).format(r=4) + ", z as (select distinct string_split(colors, ',') as l from y) select cast(list_sum([(cast(l[i] as bigint) + 1) * cast(pow(4096, i - 1) as bigint) for i in range(1, len(l) + 1)]) as bigint) as task_id, count(distinct (s.a % 4) * 4 + s.b % 4) as arc_sets, count(*) as arcs from z join s on list_contains(l, cast(s.a % 4 as varchar)) and list_contains(l, cast(s.b % 4 as varchar)) and (len(l) < 4 or s.a % 4 <> s.b % 4) group by l")
add("reads_r4_measured", on(MAIN, lambda e: measures.reads(e, 4)), sp.base(MAIN) + ", x as (select 6 * count(*) - 2 * count(*) filter (src % 4 <> dst % 4) as r from e) select cast(r as bigint) as measured, cast(r as bigint) as formula from x")
RHOS = [2, 3, 4, 6, 8, 12, 16, 25]
add("reads_formula_sweep", on(MAIN, lambda e: measures.reads_sweep(e, RHOS)), sp.base(MAIN) + f", r as (select unnest({RHOS})::int as rho), x as (select rho, count(*) as m, count(*) filter (src % rho <> dst % rho) as q from e, r group by rho) select rho, cast(rho * (rho - 1) // 2 * m - (rho - 2) * q as bigint) as reads_ours, cast((rho - 1) * (rho - 2) // 2 * m as bigint) as reads_group, cast(rho * (rho - 1) // 2 * m - (rho - 2) * q - (rho - 1) * (rho - 2) // 2 * m as bigint) as reads_gap from x")
add("reads_expected_sweep", on(MAIN, lambda e: measures.reads_expected(e, RHOS)), sp.base(MAIN) + f" select rho, round((select count(*) from e)::double * (rho * (rho - 1) / 2 - rho + 3 - 2.0::double / rho), 6) as reads from (select unnest({RHOS})::int as rho) x")

# bases, triangles, wedges, three-node graphlets
add("triangles", on(MAIN, lambda e: relational.triangles(e).select(F.concat_ws(",", F.array_sort(F.array("u", "v", "w")).cast("array<string>")).alias("vs"))), sp.base(MAIN) + " select concat_ws(',', x, y, z) as vs from t")
add("forward_triangle_kernel", on(MAIN, lambda e: en.cliques(e, 3, 3).select(to_text())), sp.base(MAIN) + " select concat_ws(',', x, y, z) as vs from t")
WEDGE = ", w as (select p.a as center, p.b as x, q.b as y from s p join s q on p.a = q.a and p.b < q.b), ow as (select w.* from w left join e on e.src = w.x and e.dst = w.y where e.src is null)"
add("open_wedges", on(MAIN, relational.wedges), sp.base(MAIN) + WEDGE + " select center, x, y from ow")
add("all_wedges", on(MAIN, lambda e: relational.wedges(e, open=False)), sp.base(MAIN) + WEDGE + " select center, x, y from w")
KINDED = WEDGE + ", k as (select case when (c.deg, c.id) < (p.deg, p.id) and (c.deg, c.id) < (q.deg, q.id) then 'center_wedge' else 'end_wedge' end as kind from ow join d c on c.id = center join d p on p.id = x join d q on q.id = y union all select 'triangle' from t)"
add("bases_by_kind", on(MAIN, lambda e: relational.bases(e).groupBy("kind").agg(F.count("*").alias("n"))), sp.base(MAIN) + KINDED + " select kind, count(*) as n from k group by kind")
COLORED = WEDGE + ", k as (select 'wedge' as shape, len(list_distinct([center % 4, x % 4, y % 4])) as colors from ow union all select 'triangle', len(list_distinct([x % 4, y % 4, z % 4])) from t)"
add("bases_by_colors", on(MAIN, lambda e: measures.bases_by_colors(e, 4)), sp.base(MAIN) + COLORED + " select shape, cast(colors as int) as colors, count(*) as n from k group by shape, colors")
add("triads", on(MAIN, lambda e: en.triads(e, 3)), sp.base(MAIN) + WEDGE + " select 'triangle' as gtype, x as a, y as b, z as c from t union all select 'wedge', l[1], l[2], l[3] from (select list_sort([center, x, y]) as l from ow) z")
add("triangle_partition", on(MAIN, lambda e: baselines.triangle_partition(e, 4).select(to_text())), sp.base(MAIN) + " select concat_ws(',', x, y, z) as vs from t")
add("triangle_partition_undirected", on(MAIN, lambda e: baselines.triangle_partition(e, 4, directed=False).select(to_text())), sp.base(MAIN) + " select concat_ws(',', x, y, z) as vs from t")

# all six types
add("quads_rows_co_supply48", on(MAIN, lambda e: text(en.graphlets(e, 4, emit="vertices"))), sp.sets(MAIN) + f" select gtype, {vs_sql()} as vs from q")
add("quads_counts_co_event10", lambda s, d: counts.twin_counts(event_classes(s, d)), sp.induced_counts("co_event10"))
for _g in recipes.RECIPES:
    if _g not in ("cust_nation", "co_event10", "web_links"):
        add(f"quads_counts_{_g}", lambda s, d, g=_g: en.graphlets(recipes.graph(s, d, g), 4, emit="counts", coloring=how(g)), sp.induced_counts(_g))
add("quads_counts_web_links", on("web_links", counts.closed_form), sp.induced_counts("web_links"))
add("quads_counts_cust_nation", on("cust_nation", lambda e: optimize.enumerate_auto(e, emit="counts")), sp.induced_counts("cust_nation"))
add("quads_counts_relational", on(MAIN, lambda e: optimize.enumerate_auto(e, emit="counts", strategy="relational")), sp.sets(MAIN) + " select gtype, count(*) as n from q group by gtype")
add("quads_rows_relational", on(MAIN, lambda e: text(optimize.enumerate_auto(e, emit="vertices", strategy="relational"))), sp.sets(MAIN) + f" select gtype, {vs_sql()} as vs from q")
for _r in (1, 2, 3, 5, 8, 16):
    add(f"quads_counts_rho_{_r}", on(MAIN, lambda e, r=_r: en.graphlets(e, r, emit="counts")), sp.induced_counts(MAIN))
add("quads_counts_split_tasks", on(MAIN, lambda e: en.graphlets(e, 3, emit="counts", splits=3)), sp.induced_counts(MAIN))
add("quads_counts_id_order", on(MAIN, lambda e: en.graphlets(e, 4, emit="counts", order="id")), sp.induced_counts(MAIN))
add("quads_counts_degeneracy_order", on(MAIN, lambda e: en.graphlets(e, 4, emit="counts", order="degeneracy")), sp.induced_counts(MAIN))
for _t in TYPES:
    add(f"quads_mask_{_t}", on(MAIN, lambda e, t=_t: text(en.graphlets(e, 4, (t,), "vertices"))), sp.sets(MAIN) + f" select gtype, {vs_sql()} as vs from q where gtype = '{_t}'")
add("one_type_at_a_time", on(MAIN, lambda e: baselines.one_type_at_a_time(e, 3)), sp.induced_counts(MAIN))
add("k4_rows", on("doc_lines", lambda e: en.cliques(e, 4, 4).select(to_text())), sp.base("doc_lines") + " select concat_ws(',', x, y, z, e.dst) as vs from t join e on e.src = t.z join e f on f.src = t.x and f.dst = e.dst join e g on g.src = t.y and g.dst = e.dst")
add("k4_count_relational", on("doc_lines", lambda e: relational.k4(e).agg(F.count("*").alias("n"))), sp.base("doc_lines") + " select count(*) as n from t join e on e.src = t.z join e f on f.src = t.x and f.dst = e.dst join e g on g.src = t.y and g.dst = e.dst")
add("k5_count", on("nation_trade", lambda e: en.cliques(e, 5, 5, "counts")), sp.base("nation_trade") + ", q as (select x, y, z, e.dst as w from t join e on e.src = t.z join e f on f.src = t.x and f.dst = e.dst join e g on g.src = t.y and g.dst = e.dst) select count(*) as n from q join e a on a.src = w join e b on b.src = x and b.dst = a.dst join e c on c.src = y and c.dst = a.dst join e f on f.src = z and f.dst = a.dst")
add("closed_form_counts", on("co_supply45", counts.closed_form), sp.induced_counts("co_supply45"))
add("noninduced_from_induced", on(MAIN, lambda e: counts.to_noninduced(en.graphlets(e, 4, emit="counts"))), sp.noninduced_counts(MAIN))
add("induced_from_noninduced", on(MAIN, lambda e: counts.to_induced(counts.noninduced_counts(e))), sp.induced_counts(MAIN))
add("noninduced_path_copies", on(MAIN, lambda e: counts.expand_noninduced(en.graphlets(e, 4, emit="vertices"), e, "path").groupBy().agg(F.count("*").alias("n"))), sp.noninduced(MAIN) + " select path as n from n")

# baselines
NON = {t: sp.noninduced(MAIN) + f" select {t} as n from n" for t in TYPES}
for _t in TYPES:
    add(f"matcher_{_t}", on(MAIN, lambda e, t=_t: baselines.match(e, baselines.Pattern.named(t)).agg(F.count("*").alias("n"))), NON[_t])
add("matcher_induced_diamond", on(MAIN, lambda e: baselines.match(e, baselines.Pattern.named("diamond"), induced=True).agg(F.count("*").alias("n"))), sp.sets(MAIN) + " select count(*) as n from q where gtype = 'diamond'")
add("group_owned_counts", on(MAIN, lambda e: extras.type_counts(baselines.group_partition(e, 4, mode="owned"))), sp.sets(MAIN) + " select gtype, count(*) as n from q group by gtype")
add("group_guarded_distinct", on(MAIN, lambda e: extras.type_counts(extras.dedupe(baselines.group_partition(e, 5, mode="guarded")))), sp.sets(MAIN) + " select gtype, count(*) as n from q group by gtype")
# a graphlet of k colours is found by every group of three colours that has them, and by those of four that miss no arc of it
GROUPS_8 = sp.sets(MAIN) + """, c as (select *, len(list_distinct([v1 % 8, v2 % 8, v3 % 8, v4 % 8])) as k,
    (e1 = 1 and v1 % 8 = v2 % 8) or (e2 = 1 and v1 % 8 = v3 % 8) or (e3 = 1 and v1 % 8 = v4 % 8) or (e4 = 1 and v2 % 8 = v3 % 8) or (e5 = 1 and v2 % 8 = v4 % 8) or (e6 = 1 and v3 % 8 = v4 % 8) as inner from q),
    g as (select gtype, case k when 1 then 21 when 2 then 6 when 3 then 1 else 0 end + if(inner, 0, case k when 1 then 35 when 2 then 15 when 3 then 5 else 1 end) as n from c)
    select gtype, cast(sum(n) as bigint) as emitted, count(*) as "unique", round(100 * (sum(n) - count(*)) / count(*), 4) as duplicate_pct from g group by gtype"""
add("group_raw_duplicates", on(MAIN, lambda e: measures.measured_duplicates(e, 8, coloring="mod")), GROUPS_8.replace("as inner", "as same").replace("if(inner", "if(same"))
add("group_k4_kernel", on("doc_lines", lambda e: baselines.group_partition(e, 4, "k4", "owned").agg(F.count("*").alias("n"))), FOUND["k4_count_relational"][1])
add("group_matcher_distinct_paths", on(MAIN, lambda e: baselines.group_partition(e, 4, "matcher", pattern="path").select("vs").distinct().agg(F.count("*").alias("n"))), NON["path"])
add("brute_force_nation_trade", on("nation_trade", lambda e: text(baselines.brute_force(e))), sp.sets("nation_trade") + f" select gtype, {vs_sql()} as vs from q")
add("compare_runs", on(MAIN, lambda e: extras.compare_runs(en.graphlets(e, 3, emit="counts"), counts.closed_form(e))), sp.induced_counts(MAIN).replace(" select 'path' as gtype", ", r as (select 'path' as gtype", 1) + ") select gtype, n as n_a, n as n_b, true as equal from r")

# probabilistic graphs
add("prob_assign", on(MAIN, lambda e: prob.assign(e)), sp.base(MAIN) + f" select src, dst, cast({sp.PK.format(a='src', b='dst')} as int) as pk from e")


def strict_sql(gamma: int, graph_: str = MAIN) -> str:
    return sp.weighted_sets(graph_) + f" select k.gtype, count(z.v) as n from {sp.KINDS} left join z on z.gtype = k.gtype and z.prod >= {gamma} * cast(pow(1000, z.m - 1) as bigint) group by k.gtype"


def pruned_sql(gamma: int, graph_: str = MAIN) -> str:
    kept = f"select * from ({sp.GRAPH_SQL[graph_]}) g where {sp.PK.format(a='src', b='dst')} >= {gamma}"
    return strict_sql(gamma, graph_).replace(sp.GRAPH_SQL[graph_], kept, 1)


for _gamma in (100, 300, 500):
    add(f"prob_strict_g{_gamma // 10}", on(MAIN, lambda e, g=_gamma: prob.run(prob.assign(e), g)), strict_sql(_gamma))
    add(f"prob_pruned_g{_gamma // 10}", on(MAIN, lambda e, g=_gamma: prob.run(prob.assign(e), g, "pruned")), pruned_sql(_gamma))
add("prob_pruned_nation_g40", on("nation_trade", lambda e: prob.run(prob.assign(e), 400, "pruned")), pruned_sql(400, "nation_trade"))
add("prob_postfilter_g30", on(MAIN, lambda e: prob.post_filter(prob.assign(e), 300)), strict_sql(300))
add("prob_strict_no_base_cut", on(MAIN, lambda e: prob.run(prob.assign(e), 300, cuts=("edge", "final"))), strict_sql(300))
SWEEP = sp.weighted_sets(MAIN) + ", g as (select unnest([100, 200, 300, 400, 500, 600, 700, 800, 900])::int as gamma), sw as (select k.gtype, gamma, count(z.v) as n from (select * from " + sp.KINDS + " cross join g) k left join z on z.gtype = k.gtype and z.prod >= gamma * cast(pow(1000, z.m - 1) as bigint) group by 1, 2)"
add("prob_sweep", on(MAIN, lambda e: prob.sweep(prob.assign(e))), SWEEP + " select gtype, gamma, n from sw")
add("prob_differential", on(MAIN, lambda e: prob.differential(prob.sweep(prob.assign(e)))), SWEEP + " select gtype, gamma, n - coalesce(lead(n) over (partition by gtype order by gamma), 0) as n from sw")
EXACT = sp.weighted_sets(MAIN) + f" select k.gtype, round(coalesce(sum(prod / pow(1000, m)), 0), 6) as mean from {sp.KINDS} left join z on z.gtype = k.gtype group by k.gtype"
add("prob_expected_exact", on(MAIN, lambda e: prob.expected(prob.assign(e)).select("gtype", F.round("mean", 3).alias("mean"))), EXACT.replace(", 6) as mean", ", 3) as mean"))
for _m, _shift in (("lower", 0), ("mid", 50), ("upper", 100)):
    add(f"prob_expected_{_m}", on(MAIN, lambda e, m=_m: prob.expected(prob.assign(e), m).select("gtype", F.round("mean", 3).alias("mean"))), sp.weighted_sets(MAIN) + f", c as (select gtype, least(9, cast(floor(prod / pow(1000, m) * 10 + 1e-12) as int)) as i from z) select k.gtype, round(coalesce(sum((100 * i + {_shift}) / 1000), 0), 3) as mean from {sp.KINDS} left join c on c.gtype = k.gtype group by k.gtype")
add("prob_expected_pct", on(MAIN, lambda e: prob.expected_pct(prob.assign(e)).select("gtype", F.round("pct", 3).alias("pct"))), sp.weighted_sets(MAIN) + " select gtype, round(100 * round(sum(prod / pow(1000, m)), 6) / count(*), 3) as pct from z group by gtype")
add("prob_k4", on("nation_trade", lambda e: prob.k4(prob.assign(e), 100)), sp.weighted_sets("nation_trade") + " select count(*) as n from z where gtype = 'k4' and prod >= 100 * cast(pow(1000, 5) as bigint)")
add("worlds_check", on(MAIN, lambda e: prob.worlds(prob.assign(e.orderBy("src", "dst").limit(10))).agg(F.count("*").alias("worlds"), F.round(F.sum("pr"), 9).alias("total"), F.round(F.max_by("pr", F.size("present")), 12).alias("all_present"))), sp.base(MAIN) + ", p as (select (src * 7919 + dst * 104729) % 1000 + 1 as pk from e order by src, dst limit 10) select cast(pow(2, count(*)) as bigint) as worlds, 1.0::double as total, round(product(pk / 1000), 12) as all_present from p")

# cost measures
add("base_work", on(MAIN, lambda e: measures.base_work(e, 8)), sp.base(MAIN) + ", x as (select count(*) filter (src % 8 = dst % 8) as q, count(*) filter (src % 8 <> dst % 8) as p, (select max(deg) from d) as dm, (select sum(deg * deg) from d) as s2 from e) select cast(2 * 28 * 2 * q * dm + 2 * 22 * 2 * p * dm as bigint) as ours, cast(2 * 21 * 2 * (q + p) * dm as bigint) as group_partition, cast(2 * 28 * 2 * q * dm + 2 * 22 * 2 * p * dm - 2 * 21 * 2 * (q + p) * dm as bigint) as gap, cast(2 * s2 as bigint) as exact from x")
_FW = COLORED.replace("% 4", "% 8")
add("fourth_work", on(MAIN, lambda e: measures.fourth_work(e, 8)), sp.base(MAIN) + _FW + f", x as (select sum(case colors when 1 then {comb(7, 2)} else 6 end) as g, count(*) as s, (select max(deg) from d) as dm from k) select cast(3 * dm * g as bigint) as group_partition, cast(24 * dm * s as bigint) as ours, cast(3 * dm * (g - 8 * s) as bigint) as saved from x")
add("tradeoff", on(MAIN, lambda e: measures.tradeoff(e, 8)), f"select gap as base_gap, saved, saved > gap as worth_it from ({FOUND['base_work'][1]}) a cross join ({FOUND['fourth_work'][1]}) b")
add("base_visits", on(MAIN, lambda e: measures.base_visits(e, 4).select("base_visits", "emitted")), sp.sets(MAIN) + ", ow as (select p.a, p.b, q.b as c from s p join s q on p.a = q.a and p.b < q.b left join e on e.src = p.b and e.dst = q.b where e.src is null) select cast(4 * ((select count(*) from ow) + (select count(*) from t)) as bigint) as base_visits, cast((select count(*) from q) as bigint) as emitted")
add("task_balance", on(MAIN, lambda e: measures.balance(e, 6)))
add("dup_expected", on(MAIN, lambda e: measures.expected_repeats(e, 16)), f"select gtype, n, pct, round(n * pct / 100, 2) as repeats from ({sp.induced_counts(MAIN)}) i join (with r as (select 16.0::double as r), f as (select (r - 1) * (r - 2) / 2 / pow(r, 3) + 7 * (r - 1) * (r - 2) / pow(r, 3) + 6 * (r - 1) * (r - 2) / pow(r, 3) + (r - 1) * (r - 2) * (r - 3) / pow(r, 3) as f, (r - 1) * (r - 2) * (r - 3) / pow(r, 3) as a, (r - 1) * (r - 2) * (r - 3) / 2 / pow(r, 3) as b from r) select g as gtype, round(100 * (f + x * a + y * b - 1), 6) as pct from f, (values ('path', 3, 1), ('star', 3, 1), ('square', 2, 1), ('tailed', 2, 0), ('diamond', 1, 0), ('k4', 0, 0)) v(g, x, y)) j using (gtype)")
add("predictor", lambda s, d: measures.predictor(measures.graph_stats(recipes.graph(s, d, MAIN)).withColumn("name", F.lit(MAIN))).select("name", "work"), sp.base(MAIN) + f" select '{MAIN}' as name, cast((select max(deg) from d) * ((select sum(deg * (deg - 1) // 2) from d) - 2 * (select count(*) from t)) as bigint) as work")

# features and operators around the methods
add("graphlet_degree_vector", on(MAIN, lambda e: extras.graphlet_degree_vector(en.graphlets(e, 4, emit="vertices"))), sp.sets(MAIN) + " select id, gtype, count(*) as n from (select gtype, unnest(v) as id from q) x group by id, gtype")
add("edge_support", on(MAIN, extras.edge_support), sp.base(MAIN) + ", u as (select x as src, y as dst from t union all select x, z from t union all select y, z from t) select e.src, e.dst, count(u.src) as support from e left join u on u.src = e.src and u.dst = e.dst group by e.src, e.dst")
add("clustering_coefficient", on(MAIN, extras.clustering_coefficient), sp.base(MAIN) + ", u as (select x as id from t union all select y from t union all select z from t) select d.id, d.deg, count(u.id) as triangles, if(d.deg > 1, round(2 * count(u.id) / (d.deg * (d.deg - 1)), 9), null) as cc from d left join u using (id) group by d.id, d.deg")
add("codegree", on(MAIN, extras.codegree), sp.base(MAIN) + " select p.b as x, q.b as y, count(*) as c from s p join s q on p.a = q.a and p.b < q.b group by p.b, q.b")
add("top_k4_vertices", on("doc_lines", lambda e: extras.top_vertices(en.graphlets(e, 4, ("k4",), "vertices"), "k4", 10)), sp.base("doc_lines") + ", k as (select x, y, z, e.dst as w from t join e on e.src = t.z join e f on f.src = t.x and f.dst = e.dst join e g on g.src = t.y and g.dst = e.dst), u as (select x as id from k union all select y from k union all select z from k union all select w from k) select id, 'k4' as gtype, count(*) as n from u group by id order by n desc, id limit 10")
add("top_edges", on(MAIN, lambda e: extras.top_edges(e, 10)), FOUND["edge_support"][1] + " order by support desc, e.src, e.dst limit 10")


def with_nations(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    rows = en.graphlets(recipes.graph(s, d, MAIN), 4, emit="vertices").select("gtype", F.col("vs")[0].alias("u"))
    nation = tables.table(s, d, "nation").join(F.broadcast(tables.table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows, tables.table(s, d, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("id"), "n_name", "r_name")


_SEG = sp.sets(MAIN) + ", g as (select r_name, n_name, gtype from q left join supplier on s_suppkey = v1 left join nation on n_nationkey = s_nationkey left join region on r_regionkey = n_regionkey)"
add("type_by_segment_rollup", lambda s, d: extras.type_by_segment(*with_nations(s, d), "r_name", "n_name"), _SEG + " select r_name, n_name, gtype, grouping(r_name, n_name, gtype) as level, count(*) as n from g group by rollup (r_name, n_name, gtype)")
add("type_by_segment_cube", lambda s, d: extras.type_by_segment(*with_nations(s, d), "r_name", "n_name", "cube"), _SEG + " select r_name, n_name, gtype, grouping(r_name, n_name, gtype) as level, count(*) as n from g group by cube (r_name, n_name, gtype)")
add("type_by_segment_sets", lambda s, d: extras.type_by_segment(*with_nations(s, d), "r_name", "n_name", "sets"), _SEG + " select r_name, n_name, gtype, grouping(r_name, gtype, n_name) as level, count(*) as n from g group by grouping sets ((r_name, gtype), (n_name, gtype))")
add("restrict_to_labelled", lambda s, d: text(extras.restrict_to(en.graphlets(recipes.graph(s, d, "doc_lines"), 4, ("star", "square"), "vertices"), tables.table(s, d, "labels").where("quality = 1"), "doc_id")), sp.sets("doc_lines") + ", l as (select distinct doc_id from labels where quality = 1) " + f"select gtype, {vs_sql()} as vs from q where gtype in ('star', 'square') and v1 in (from l) and v2 in (from l) and v3 in (from l) and v4 in (from l)")
add("open_only", on(MAIN, lambda e: extras.open_only(relational.wedges(e, open=False), e).select("center", "x", "y")), sp.base(MAIN) + WEDGE + " select center, x, y from ow")
add("close_triangles", on(MAIN, lambda e: extras.close_triangles(relational.wedges(e, open=False), e).agg(F.count("*").alias("n"))), sp.base(MAIN) + " select 3 * count(*) as n from t")
add("runs_except", on(MAIN, lambda e: text(extras.runs_union(en.graphlets(e, 3, emit="vertices"), en.graphlets(e, 5, emit="vertices", coloring="hash"), "except_all"))), sp.sets(MAIN) + f" select gtype, {vs_sql()} as vs from q where false")
add("runs_intersect", on(MAIN, lambda e: text(extras.runs_union(en.graphlets(e, 3, emit="vertices"), en.graphlets(e, 5, emit="vertices", coloring="hash"), "intersect_all"))), FOUND["quads_rows_co_supply48"][1])
add("vertices_touched", on(MAIN, lambda e: extras.vertices_touched(en.graphlets(e, 4, emit="vertices"))), sp.sets(MAIN) + " select gtype, count(distinct id) as vertices from (select gtype, unnest(v) as id from q) x group by gtype")
add("wide_counts", on(MAIN, lambda e: extras.wide_counts(en.graphlets(e, 4, emit="counts"), list(TYPES))), sp.induced_counts(MAIN).replace(" select 'path' as gtype", ", r as (select 'path' as gtype", 1) + ") select " + ", ".join(f"max(n) filter (gtype = '{t}') as {t}" for t in TYPES) + " from r")
add("rank_vertices", on(MAIN, lambda e: extras.rank_vertices(extras.graphlet_degree_vector(en.graphlets(e, 4, ("star", "k4"), "vertices")))), sp.sets(MAIN) + ", g as (select gtype, id, count(*) as n from (select gtype, unnest(v) as id from q where gtype in ('star', 'k4')) x group by gtype, id) select gtype, id, n, cast(row_number() over w as int) as row, cast(rank() over (partition by gtype order by n desc) as int) as rank, cast(dense_rank() over (partition by gtype order by n desc) as int) as dense_rank, cast(ntile(10) over w as int) as decile from g window w as (partition by gtype order by n desc, id)")
add("degree_deciles", on(MAIN, extras.degree_deciles), sp.base(MAIN) + ", c as (select deg, count(*) as c from d group by deg), u as (select deg, c, sum(c) over (order by deg) as upto, (select count(*) from d) as n from c) select cast(least(10, floor((upto - 1) * 10 / n) + 1) as int) as decile, cast(sum(c) as bigint) as vertices, min(deg) as least, max(deg) as largest from u group by 1")
add("cap_degree", on(MAIN, lambda e: extras.cap_degree(e, 9)[0]), sp.base(MAIN) + " select src, dst from e where src not in (select id from d where deg > 9) and dst not in (select id from d where deg > 9)")
add("asof_event", lambda s, d: extras.asof_event(tables.table(s, d, "events", ["event_id", "user_id", "ts", "event_type"]).where("event_type = 'purchase'").select("event_id", "user_id", "ts"), tables.table(s, d, "events", ["user_id", "ts", "event_type"]).where("event_type <> 'purchase'")).groupBy("last_value").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids")), "with l as (select event_id, user_id, ts from events where event_type = 'purchase'), r as (select user_id, ts, event_type from events where event_type <> 'purchase') select r.event_type as last_value, count(*) as n, cast(sum(event_id) as bigint) as ids from l asof left join r on l.user_id = r.user_id and l.ts >= r.ts group by 1")
add("interval_edges", lambda s, d: extras.interval_edges(tables.table(s, d, "events"), 60, "purchase"), "with e as (select user_id, epoch_us(ts) as t from events where event_type = 'purchase') select distinct least(a.user_id, b.user_id) as src, greatest(a.user_id, b.user_id) as dst from e a join e b on b.t between a.t and a.t + 60000000 and a.user_id <> b.user_id")
add("event_time_buckets", lambda s, d: extras.time_bucket(tables.table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), 60).select(F.unix_micros("start").alias("start_us"), "event_type", "users"), "select cast(floor(epoch_us(ts) / 3600000000) as bigint) * 3600000000 as start_us, event_type, count(distinct user_id) as users from events group by 1, 2")
add("session_graphs", lambda s, d: extras.gap_sessions(tables.table(s, d, "events"), 30), "with e as (select user_id, event_id, epoch_us(ts) as t from events), f as (select *, cast(coalesce(t - lag(t) over (partition by user_id order by t, event_id), 4611686018427387904) > 1800000000 as bigint) as new from e), g as (select *, sum(new) over (partition by user_id order by t, event_id) as s from f) select user_id, min(t) as start_us, count(*) as events from g group by user_id, s")
add("link_edges", lambda s, d: extras.extract_links(tables.table(s, d, "pages")), "select distinct page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as path from pages")
add("shared_line_edges", lambda s, d: recipes.doc_lines(s, d), sp.GRAPH_SQL["doc_lines"])
add("common_line_members", lambda s, d: extras.common_lines(tables.table(s, d, "documents", ["doc_id", "text"])), "with l as (select distinct doc_id, line from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) x where length(line) >= 20), g as (select line, min(doc_id) as first_doc, count(*) as docs from l group by line having count(*) > 50) select line, doc_id, first_doc, docs from l join g using (line)")
KNN = """with x as (select vec_id as id, cast(embedding as double[]) as e from embeddings),
    p as (select a.id, b.id as o, round(list_cosine_similarity(a.e, b.e), 9) as c from x a join x b on a.id <> b.id),
    r as (select id, o, row_number() over (partition by id order by c desc, o) as r from p)
    select distinct least(id, o) as src, greatest(id, o) as dst from r where r <= 3"""
add("knn_edges", lambda s, d: extras.knn_edges(tables.table(s, d, "embeddings"), 3, bits=0), KNN)
add("knn_edges_hashed", lambda s, d: extras.knn_edges(tables.table(s, d, "embeddings"), 3))


def udtf_tasks(s: SparkSession, d: str) -> DataFrame:
    fsql.register(s)
    fsql.as_views(s, arc_sets=graph.color(graph.arcs_of(recipes.graph(s, d, MAIN)), 8).groupBy("ca", "cb").agg(F.count("*").alias("n")))
    each = "select task_id, first(colors) as colors, first(n_tuples) as n_tuples, coalesce(sum(n), 0) as arcs from graphlet_tasks(8) left join arc_sets on array_contains(colors, ca) and array_contains(colors, cb) and (ca <> cb or size(colors) < 4) group by task_id"
    return s.sql(f"select cast(size(colors) as int) as k, count(*) as tasks, sum(n_tuples) as tuples, sum(arcs) as arcs from ({each}) group by 1")


def udtf_quads(s: SparkSession, d: str) -> DataFrame:
    fsql.register(s)
    fsql.as_views(s, tagged_arcs=en.replicate(en.tagged_arcs(recipes.graph(s, d, MAIN), 3), catalogue.catalogue(s, 3)))
    return s.sql("select gtype, sum(n) as n from quads(table(select * from tagged_arcs) partition by (task_id), 3) group by gtype")


add("udtf_tasks", udtf_tasks, sp.base(MAIN) + TUPLES.replace("with c as", ", c as", 1).format(r=8) + ", z as (select string_split(colors, ',') as l, count(*) as n from y group by 1), w as (select l, any_value(n) as n, count(s.a) as arcs from z left join s on list_contains(l, cast(s.a % 8 as varchar)) and list_contains(l, cast(s.b % 8 as varchar)) and (len(l) < 4 or s.a % 8 <> s.b % 8) group by l) select cast(len(l) as int) as k, count(*) as tasks, cast(sum(n) as bigint) as tuples, cast(sum(arcs) as bigint) as arcs from w group by 1")
add("udtf_quads", udtf_quads, sp.sets(MAIN) + " select gtype, count(*) as n from q group by gtype")


def queries() -> dict[str, Query]:
    return {n: q for n, (q, _) in FOUND.items()}


def oracle_sql() -> dict[str, str]:
    return {n: s for n, (_, s) in FOUND.items() if s}
