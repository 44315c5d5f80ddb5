"""DuckDB SQL for the graphs and for the counts that check the queries."""

from __future__ import annotations

from quadlets.schemas import SPANNING, TYPES, inverse_spanning


def pairs_sql(rows: str) -> str:
    """Edges from rows(k, i): different items that share a key."""
    return f"select distinct least(a.i, b.i) as src, greatest(a.i, b.i) as dst from ({rows}) a join ({rows}) b on a.k = b.k and a.i < b.i"


def bipartite_sql(left: str, right: str, source: str) -> str:
    return f"select distinct least(2 * {left}, 2 * {right} + 1) as src, greatest(2 * {left}, 2 * {right} + 1) as dst from {source}"


GRAPH_SQL = {
    "co_supply48": pairs_sql("select l_orderkey as k, l_suppkey as i from lineitem where l_quantity >= 48"),
    "co_supply45": pairs_sql("select l_orderkey as k, l_suppkey as i from lineitem where l_quantity >= 45"),
    "part_pairs45": pairs_sql("select l_orderkey as k, l_partkey as i from lineitem where l_quantity >= 45"),
    "nation_trade": "select distinct cast(least(c_nationkey, s_nationkey) as bigint) as src, cast(greatest(c_nationkey, s_nationkey) as bigint) as dst from orders join lineitem on o_orderkey = l_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey where o_orderpriority = '1-URGENT' and l_quantity >= 47 and c_nationkey <> s_nationkey",
    "supp_part48": bipartite_sql("l_suppkey", "l_partkey", "lineitem where l_quantity >= 48"),
    "cust_supp50": bipartite_sql("o_custkey", "l_suppkey", "lineitem join orders on l_orderkey = o_orderkey where l_quantity >= 50"),
    "cust_nation": bipartite_sql("c_custkey", "cast(c_nationkey as bigint)", "customer"),
    "co_event10": pairs_sql("select distinct cast(floor(epoch_us(ts) / 600000000) as bigint) as k, user_id as i from events where event_type = 'purchase'"),
    "doc_lines": "with l as (select distinct doc_id, line from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) x where length(line) >= 20), g as (select line from l group by line having count(*) between 2 and 50), r as (select line as k, doc_id as i from l join g using (line)) select distinct a.i as src, b.i as dst from r a join r b on a.k = b.k and a.i < b.i",
    "web_links": "with l as (select distinct page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) as path from pages), p as (select path, row_number() over (order by path) as id from (select distinct path from l) x) select distinct least(2 * page_id, 2 * id + 1) as src, greatest(2 * page_id, 2 * id + 1) as dst from l join p using (path)",
}


def base(graph: str) -> str:
    """Common tables: e (edges), s (both ways), d (degrees), t (triangles x < y < z by id)."""
    return f"""with e as materialized ({GRAPH_SQL[graph]}),
    s as materialized (select src as a, dst as b from e union all select dst, src from e),
    d as materialized (select a as id, count(*) as deg from s group by a),
    t as materialized (select x.src as x, x.dst as y, y.dst as z from e x join e y on x.dst = y.src join e c on c.src = x.src and c.dst = y.dst)"""


def noninduced(graph: str) -> str:
    return base(graph) + """,
    te as (select src, dst, count(*) as t from (select x as src, y as dst from t union all select x, z from t union all select y, z from t) u group by src, dst),
    tv as (select id, count(*) as t from (select x as id from t union all select y from t union all select z from t) u group by id),
    cd as (select p.b as x, q.b as y, count(*) as c from s p join s q on p.a = q.a and p.b < q.b group by p.b, q.b),
    k as (select count(*) as n from t join e on e.src = t.z join e f on f.src = t.x and f.dst = e.dst join e g on g.src = t.y and g.dst = e.dst),
    n as (select
      cast(coalesce((select sum((p.deg - 1) * (q.deg - 1)) from e join d p on p.id = e.src join d q on q.id = e.dst), 0) - 3 * (select count(*) from t) as bigint) as path,
      cast(coalesce((select sum(deg * (deg - 1) * (deg - 2) // 6) from d), 0) as bigint) as star,
      cast(coalesce((select sum(c * (c - 1) // 2) from cd), 0) // 2 as bigint) as square,
      cast(coalesce((select sum(tv.t * (d.deg - 2)) from tv join d using (id)), 0) as bigint) as tailed,
      cast(coalesce((select sum(t * (t - 1) // 2) from te), 0) as bigint) as diamond,
      (select n from k) as k4)"""


def _rows(matrix: tuple[tuple[int, ...], ...]) -> str:
    return " union all ".join(
        f"select '{t}' as gtype, cast({' + '.join(f'({f}) * {u}' for f, u in zip(row, TYPES) if f)} as bigint) as n from n" for t, row in zip(TYPES, matrix)
    )


def induced_counts(graph: str) -> str:
    return noninduced(graph) + " " + _rows(inverse_spanning())


def noninduced_counts(graph: str) -> str:
    identity = tuple(tuple(int(i == j) for j in range(6)) for i in range(6))
    return noninduced(graph) + " " + _rows(identity)


def sets(graph: str) -> str:
    """Common tables down to q(gtype, v1..v4): connected 3-sets grown by a vertex, typed by their induced degrees."""
    return base(graph) + """,
    w as (select distinct list_sort([p.a, p.b, q.b]) as v from s p join s q on p.a = q.a and p.b < q.b),
    f as (select distinct list_sort(list_append(w.v, s.b)) as v from w join s on s.a in (w.v[1], w.v[2], w.v[3]) where not list_contains(w.v, s.b)),
    m as (select f.v, v[1] as v1, v[2] as v2, v[3] as v3, v[4] as v4 from f),
    b as (select m.*, (ab.src is not null)::int as e1, (ac.src is not null)::int as e2, (ad.src is not null)::int as e3, (bc.src is not null)::int as e4, (bd.src is not null)::int as e5, (cd.src is not null)::int as e6
      from m left join e ab on ab.src = v1 and ab.dst = v2 left join e ac on ac.src = v1 and ac.dst = v3 left join e ad on ad.src = v1 and ad.dst = v4
      left join e bc on bc.src = v2 and bc.dst = v3 left join e bd on bd.src = v2 and bd.dst = v4 left join e cd on cd.src = v3 and cd.dst = v4),
    q as (select v, v1, v2, v3, v4, e1, e2, e3, e4, e5, e6, case e1 + e2 + e3 + e4 + e5 + e6 when 6 then 'k4' when 5 then 'diamond'
      when 4 then if(greatest(e1 + e2 + e3, e1 + e4 + e5, e2 + e4 + e6, e3 + e5 + e6) = 3, 'tailed', 'square')
      else if(greatest(e1 + e2 + e3, e1 + e4 + e5, e2 + e4 + e6, e3 + e5 + e6) = 3, 'star', 'path') end as gtype from b)"""


PK = "(({a}) * 7919 + ({b}) * 104729) % 1000 + 1"


def weighted_sets(graph: str) -> str:
    """sets() and z(gtype, n_edges, prod): exact products of per-mille weights."""
    ends = (("v1", "v2"), ("v1", "v3"), ("v1", "v4"), ("v2", "v3"), ("v2", "v4"), ("v3", "v4"))
    prod = " * ".join(f"if(e{i} = 1, {PK.format(a=a, b=b)}, 1)" for i, (a, b) in enumerate(ends, 1))
    return sets(graph) + f", z as (select gtype, v, e1 + e2 + e3 + e4 + e5 + e6 as m, cast({prod} as bigint) as prod from q)"


KINDS = "(values " + ", ".join(f"('{t}')" for t in TYPES) + ") k(gtype)"
SPANNING_ROWS = SPANNING
