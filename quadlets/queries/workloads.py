"""Queries of the experiment workloads and of the measures around them: name -> (query, SQL).

Seconds differ from run to run, so these hold the deterministic columns of each workload; `bench.py` has the times.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.operators import baselines, extras, graph, prob, two_mode
from quadlets.operators import enumerate as en
from quadlets.plans import catalogue, counts, measures
from quadlets.queries import sql_parts as sp
from quadlets.queries.graphs import MAIN, NON, Query, how, on, pruned_sql, strict_sql
from quadlets.queries.graphs import oracle_sql as graph_sql
from quadlets.schemas import TYPES
from quadlets.sources import recipes, tables
from quadlets.sources.shared import shared_folder, written

FOUND: dict[str, tuple[Query, str | None]] = {}
#: Five graphs of different kinds: dense, sparse, two-mode, documents and web.
FIVE = (MAIN, "nation_trade", "supp_part48", "doc_lines", "web_links")


def add(name: str, query: Query, sql: str | None = None) -> None:
    FOUND[name] = (query, sql)


def stacked(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def all_of(parts: list[str]) -> str:
    return " union all ".join(f"select * from ({p}) x{i}" for i, p in enumerate(parts))


# colours: tasks, and counts that do not move with them
RHOS = (2, 3, 4, 6)


def rho_sweep(s: SparkSession, d: str) -> DataFrame:
    e = recipes.graph(s, d, MAIN)
    return stacked([en.graphlets(e, r, emit="counts").agg(F.lit(r).alias("rho"), F.lit(catalogue.n_tasks(r)).cast("long").alias("tasks"), F.sum("n").alias("graphlets")) for r in RHOS])


add("workload_rho_sweep", rho_sweep, f"select rho, cast(rho * (rho - 1) // 2 + rho * (rho - 1) * (rho - 2) // 6 + rho * (rho - 1) * (rho - 2) * (rho - 3) // 24 as bigint) as tasks, graphlets from (select unnest({list(RHOS)})::int as rho) r cross join (select cast(sum(n) as bigint) as graphlets from ({sp.induced_counts(MAIN)}) q) g")
SIZED = (MAIN, "co_supply45", "part_pairs45", "supp_part48")
CORES = (8, 64, 256, 1000)
TASK_BYTES = 1 << 20


def rho_choices(s: SparkSession, d: str) -> DataFrame:
    m = stacked([recipes.graph(s, d, g).agg(F.lit(g).alias("name"), F.count("*").alias("m")) for g in SIZED])
    each = m.withColumn("cores", F.explode(F.array(*map(F.lit, CORES))))
    return each.withColumn("rho", catalogue.rho_column("m", "cores", TASK_BYTES))


add(
    "choose_rho", rho_choices,
    f"select name, m, cores, cast(coalesce(min(rho), 40) as int) as rho from ({all_of([f"select '{g}' as name, count(*) as m from ({sp.GRAPH_SQL[g]}) e" for g in SIZED])}) v cross join (select unnest({list(CORES)})::int as cores) w left join (select unnest(range(2, 40)) as rho) r on rho * (rho - 1) // 2 + rho * (rho - 1) * (rho - 2) // 6 + rho * (rho - 1) * (rho - 2) * (rho - 3) // 24 >= 3 * cores and 960.0 * m / (rho * rho) <= {TASK_BYTES} group by name, m, cores",
)
add("group_reads_gap", on(MAIN, lambda e: measures.group_reads_gap(e, 8)), sp.base(MAIN) + ", x as (select sum(if(a % 8 = b % 8, 28, 22)) as o, 21 * count(*) as g from s) select cast(o as bigint) as ours, cast(g as bigint) as group_partition, cast(o - g as bigint) as gap from x")


def stored_task(s: SparkSession, d: str) -> DataFrame:
    arcs = graph.color(graph.arcs_of(recipes.graph(s, d, MAIN)), 5)
    path = f"{shared_folder(s)}/arcs-{uuid.uuid4().hex}"
    graph.partition_arcs(arcs, path)
    each = [en.read_task_files(s, path, c).groupBy("ca", "cb").agg(F.count("*").alias("n")).withColumn("task", F.lit("".join(map(str, c)))) for c in ((0, 1), (1, 2, 4), (0, 2, 3, 4))]
    return stacked(each)


add("task_files_r5", stored_task, sp.base(MAIN) + ", c as (select cast(a % 5 as int) as ca, cast(b % 5 as int) as cb, count(*) as n from s group by 1, 2) select ca, cb, n, task from c join (values ('01'), ('124'), ('0234')) t(task) on contains(task, ca::varchar) and contains(task, cb::varchar) and (length(task) < 4 or ca <> cb)")

# schemes: what the group baseline emits for the same graphlets
DUPLICATES = graph_sql()["group_raw_duplicates"]


def scheme_emissions(s: SparkSession, d: str) -> DataFrame:
    e = recipes.graph(s, d, MAIN)
    raw = measures.measured_duplicates(e, 8, coloring="mod").select("gtype", "emitted")
    return en.graphlets(e, 8, emit="counts").where("n > 0").join(raw, "gtype").select("gtype", "n", "emitted", (F.col("emitted") >= F.col("n")).alias("repeats"))


add("workload_schemes", scheme_emissions, f'select gtype, "unique" as n, emitted, emitted >= "unique" as repeats from ({DUPLICATES}) x')
add("workload_duplicates_k4_kernel", on(MAIN, lambda e: measures.measured_duplicates(e, 8, "k4", coloring="mod")), f"select * from ({DUPLICATES}) x where gtype = 'k4'")
add("median_duplicates", lambda s, d: measures.measured_duplicates(recipes.graph(s, d, MAIN), 8, coloring="mod").agg(F.round(F.median("duplicate_pct"), 4).alias("median_duplicate_pct")), f"select round(median(duplicate_pct), 4) as median_duplicate_pct from ({DUPLICATES}) x")


def clique_ways(s: SparkSession, d: str) -> DataFrame:
    e = recipes.graph(s, d, "nation_trade")
    n = F.count("*").alias("n")
    ways = {
        "kernel": en.cliques(e, 4, 4, "counts"),
        "matcher": baselines.match(e, baselines.Pattern.named("k4")).agg(n),
        "group_matcher": baselines.group_partition(e, 4, "matcher", pattern="k4").select(F.array_sort("vs").alias("vs")).distinct().agg(n),
        "group_kernel": baselines.group_partition(e, 4, "k4", "owned").agg(n),
    }
    return stacked([df.select(F.lit(w).alias("way"), "n") for w, df in ways.items()])


add("workload_cliques", clique_ways, sp.noninduced("nation_trade") + " select way, k4 as n from n cross join (values ('kernel'), ('matcher'), ('group_matcher'), ('group_kernel')) w(way)")


def house(e: DataFrame) -> DataFrame:
    """A square with a triangle on one side: a pattern of five vertices."""
    pattern = baselines.Pattern(5, ((0, 1), (1, 2), (2, 3), (0, 3), (0, 4), (1, 4)))
    return baselines.match(e, pattern).agg(F.count("*").alias("n"))


add("matcher_house", on(MAIN, house), sp.base(MAIN) + ", r as (select src as x, dst as y from e) select count(*) as n from r join s p on p.a = x join s q on q.a = y join s z on z.a = p.b and z.b = q.b join s t on t.a = x join s u on u.a = y and u.b = t.b where p.b <> y and q.b <> x and p.b <> q.b and t.b <> p.b and t.b <> q.b")
for _t in TYPES[1:]:
    add(f"noninduced_{_t}_copies", on(MAIN, lambda e, t=_t: counts.expand_noninduced(en.graphlets(e, 4, emit="vertices"), e, t).agg(F.count("*").alias("n"))), NON[_t])

# work against output over graphs
WORK = "select '{g}' as name, cast((select max(deg) from d) * ((select sum(deg * (deg - 1) // 2) from d) - 2 * (select count(*) from t)) as bigint) as work"


def work_and_output(s: SparkSession, d: str) -> DataFrame:
    parts = []
    for g in FIVE:
        e = written(recipes.graph(s, d, g), "edges")  # read by every term below
        found = counts.closed_form(e).agg(F.sum("n").alias("graphlets"))
        parts.append(measures.predictor(measures.graph_stats(e).withColumn("name", F.lit(g))).select("name", "work").join(F.broadcast(found), how="cross"))
    return stacked(parts)


WORK_SQL = all_of([f"select w.name, w.work, o.graphlets from ({sp.base(g)} {WORK.format(g=g)}) w cross join (select cast(sum(n) as bigint) as graphlets from ({sp.induced_counts(g)}) c) o" for g in FIVE])
add("workload_work", work_and_output, WORK_SQL)


def work_correlation(s: SparkSession, d: str) -> DataFrame:
    runs = work_and_output(s, d).where("work > 0 and graphlets > 0").withColumn("seconds", F.col("graphlets"))
    return measures.corr_time_work(runs).select(F.round("pearson", 6).alias("pearson"), F.round("log_log", 6).alias("log_log"))


add("work_output_correlation", work_correlation, f"select round(corr(work, graphlets), 6) as pearson, round(corr(ln(work), ln(graphlets)), 6) as log_log from ({WORK_SQL}) y where work > 0 and graphlets > 0")

# probabilistic graphs
add("prob_gamma_zero", on(MAIN, lambda e: prob.run(prob.assign(e), 0)), strict_sql(0))
GAMMAS = (200, 500, 800)


def swept(sql, g: str) -> str:
    return all_of([f"select gtype, {x}::int as gamma, n from ({sql(x, g)}) y" for x in GAMMAS])


def two_mode_gammas(s: SparkSession, d: str) -> DataFrame:
    return two_mode.digests(prob.assign(recipes.graph(s, d, "supp_part48")), GAMMAS).where("gamma is not null").select("gtype", "gamma", "n")


def two_mode_means(s: SparkSession, d: str) -> DataFrame:
    return two_mode.digests(prob.assign(recipes.graph(s, d, "supp_part48"))).select("gtype", F.round("total", 2).alias("mean"))


add("prob_sweep_pruned", on(MAIN, lambda e: prob.sweep(prob.assign(e), GAMMAS, semantics="pruned")), swept(pruned_sql, MAIN))
for _g in ("nation_trade", "supp_part48", "doc_lines", "cust_supp50"):  # web_links has hashed ids, so its probabilities aren't SQL's
    add(f"workload_gammas_{_g}", two_mode_gammas if _g == "supp_part48" else lambda s, d, g=_g: prob.sweep(prob.assign(recipes.graph(s, d, g)), GAMMAS, coloring=how(g)), swept(strict_sql, _g))
    add(f"workload_means_{_g}", two_mode_means if _g == "supp_part48" else lambda s, d, g=_g: prob.expected(prob.assign(recipes.graph(s, d, g)), coloring=how(g)).select("gtype", F.round("mean", 2).alias("mean")), sp.weighted_sets(_g) + f" select k.gtype, round(coalesce(sum(prod / pow(1000, m)), 0), 2) as mean from {sp.KINDS} left join z on z.gtype = k.gtype group by k.gtype")
add("prob_assign_column", on(MAIN, lambda e: prob.assign(e.withColumn("p", (F.col("src") + F.col("dst")) % 97 / F.lit(97.0)), "from_column", "p").select("src", "dst", "pk")), sp.base(MAIN) + " select src, dst, cast(greatest(1, least(1000, round((src + dst) % 97 / 97.0::double * 1000))) as int) as pk from e")
add("prob_assign_frequency", on(MAIN, lambda e: prob.assign(e.withColumn("times", (F.col("src") + F.col("dst")) % 7 + 1), "frequency", "times").select("src", "dst", "pk")), sp.base(MAIN) + ", c as (select src, dst, (src + dst) % 7 + 1 as times from e) select src, dst, cast(greatest(1, ceil(1000 * times / (select max(times) from c))) as int) as pk from c")
MEANS = sp.weighted_sets(MAIN) + ", c as (select gtype, prod / pow(1000, m) as p, least(9, cast(floor(prod / pow(1000, m) * 10 + 1e-12) as int)) as i from z), a as (select gtype, round(sum(p), 6) as exact, round(sum((100 * i + 50) / 1000), 6) as mean from c group by gtype) select gtype, round(abs(mean - exact) / exact, 4) as error from a where exact <> 0"
add("mean_count_error", on(MAIN, lambda e: measures.navg_error(prob.expected(prob.assign(e), "mid"), prob.expected(prob.assign(e))).where("error is not null").select("gtype", F.round("error", 4).alias("error"))), MEANS)

# digests of counts and columns
add("counts_map", on(MAIN, lambda e: extras.counts_map(en.graphlets(e, 4, emit="counts")).select(F.explode("counts").alias("gtype", "n"))), sp.induced_counts(MAIN))


def added_maps(s: SparkSession, d: str) -> DataFrame:
    m = extras.counts_map(en.graphlets(recipes.graph(s, d, MAIN), 4, emit="counts"))
    star = extras.counts_map(en.graphlets(recipes.graph(s, d, MAIN), 4, ("star",), "counts")).select(F.col("counts").alias("more"))
    return m.join(F.broadcast(star), how="cross").select(F.explode(extras.add_counts(F.col("counts"), F.col("more"))).alias("gtype", "n"))


add("add_counts", added_maps, f"select gtype, n * if(gtype = 'star', 2, 1) as n from ({sp.induced_counts(MAIN)}) x")
add("sample_whole_types", on(MAIN, lambda e: extras.type_counts(extras.sample_types(en.graphlets(e, 4, emit="vertices"), {"star": 1.0, "path": 0.0, "tailed": 1.0}))), sp.sets(MAIN) + " select gtype, count(*) as n from q where gtype in ('star', 'tailed') group by gtype")
add("props_key", lambda s, d: extras.props_key(tables.table(s, d, "events"), "k").groupBy(F.col("k").cast("int").alias("k")).agg(F.count("*").alias("n")), "select cast(json_extract_string(props, '$.k') as int) as k, count(*) as n from events group by 1")
add("vertex_hash", lambda s, d: tables.table(s, d, "pages").select("page_id", extras.vertex_hash(F.col("url")).alias("vertex")), "select page_id, cast('0x' || substr(md5(url), 1, 15) as bigint) as vertex from pages")
add("runs_union", on(MAIN, lambda e: extras.runs_union(en.graphlets(e, 3, ("star",), "vertices"), en.graphlets(e, 5, ("star", "k4"), "vertices")).groupBy("gtype").agg(F.count("*").alias("n"))), sp.sets(MAIN) + " select gtype, count(*) as n from q where gtype in ('star', 'k4') group by gtype")
add("cumulative_counts", on(MAIN, lambda e: extras.cumulative_ge(prob.differential(prob.sweep(prob.assign(e))))), graph_sql()["prob_sweep"])


def queries() -> dict[str, Query]:
    return {n: q for n, (q, _) in FOUND.items()}


def oracle_sql() -> dict[str, str]:
    return {n: s for n, (_, s) in FOUND.items() if s}
