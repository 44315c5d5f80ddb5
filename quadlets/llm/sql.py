"""DuckDB SQL for the operators that SQL can express, by plain joins of windows or shingles."""

from __future__ import annotations

#: Words between the six white-space characters.
_SPACE = r"[^ \t\n\x0B\f\r]+"
_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

SUBSTRING_DEDUP = f"""with w as materialized (select doc_id, regexp_extract_all(coalesce(text, ''), '{_SPACE}') as w from documents),
    g as materialized (select doc_id, p, md5(array_to_string(w[p:p + 49], ' ')) as h from (select doc_id, w, unnest(range(1, len(w) - 48)) as p from w) x),
    f as (select h, min(doc_id) as first from g group by h),
    hit as (select distinct doc_id, unnest(range(p, p + 50)) as p from g join f using (h) where first < doc_id),
    word as (select doc_id, unnest(w) as word, unnest(range(1, len(w) + 1)) as p from w),
    kept as (select doc_id, string_agg(word, ' ' order by p) as kept from word anti join hit using (doc_id, p) group by doc_id),
    gone as (select doc_id, count(*) as n from hit group by doc_id)
    select w.doc_id, cast(len(w.w) as bigint) as n_words, cast(coalesce(gone.n, 0) as bigint) as n_removed, sha256(coalesce(kept.kept, '')) as kept_sha256
    from w left join gone using (doc_id) left join kept using (doc_id)"""

NEAR_DEDUP = f"""with recursive w as materialized (select doc_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_SPACE}') as w from documents),
    s as materialized (select distinct doc_id, if(len(w) = 1, w[1], w[p] || ' ' || w[p + 1]) as g from (select doc_id, w, unnest(range(1, greatest(len(w), least(len(w), 1) + 1))) as p from w where len(w) > 0) x),
    n as materialized (select doc_id, count(*) as n from s group by doc_id),
    i as (select a.doc_id as a, b.doc_id as b, count(*) as c from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by all),
    l as materialized (select i.a, i.b from i join n x on x.doc_id = i.a join n y on y.doc_id = i.b where 100 * c >= 80 * (x.n + y.n - c)),
    e as materialized (select a, b from l union all select b, a from l),
    r as (select a, b from e union select r.a, e.b from r join e on e.a = r.b)
    select w.doc_id, cast(coalesce(n.n, 0) as bigint) as n_shingles, least(w.doc_id, coalesce(m.least, w.doc_id)) as component_id, least(w.doc_id, coalesce(m.least, w.doc_id)) = w.doc_id as kept
    from w left join n using (doc_id) left join (select a as doc_id, min(b) as least from r group by a) m using (doc_id)"""

_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
DECONTAMINATION = f"""with d as materialized (select doc_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_WORD}') as w from documents),
    b as materialized (select item_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_WORD}') as w from benchmark),
    i as materialized (select distinct item_id, k, array_to_string(w[p:p + k - 1], ' ') as g from (select item_id, w, k, unnest(range(1, len(w) - k + 2)) as p from (select *, least(13, len(w)) as k from b where len(w) > 0) x) y),
    k as (select distinct k from i),
    g as (select doc_id, k, p, array_to_string(w[p:p + k - 1], ' ') as g from (select doc_id, w, k, unnest(range(1, len(w) - k + 2)) as p from d cross join k where len(w) >= k) x),
    f as materialized (select doc_id, item_id, p, g.k from g join i on i.g = g.g and i.k = g.k),
    h as (select doc_id, count(*) as n from (select distinct doc_id, unnest(range(p, p + k)) as p from f) x group by doc_id),
    t as (select doc_id, count(*) as n, string_agg(item, ',' order by item) as items from (select distinct doc_id, cast(item_id as varchar) as item from f) x group by doc_id)
    select d.doc_id, cast(len(d.w) as bigint) as n_words, cast(coalesce(h.n, 0) as bigint) as n_hit, cast(coalesce(t.n, 0) as bigint) as n_items, sha256(coalesce(t.items, '')) as items_sha256,
    coalesce(h.n, 0) > 0 and 20 * coalesce(h.n, 0) >= len(d.w) as contaminated from d left join h using (doc_id) left join t using (doc_id)"""

SUFFIX_DEDUP = """with x as materialized (select doc_id, hex(encode(coalesce(text, ''))) as x from documents),
    g as materialized (select doc_id, p, md5(substring(x, 2 * p + 1, 100)) as h from (select doc_id, x, unnest(range(0, length(x) // 2 - 49)) as p from x) y),
    f as (select h, min(doc_id) as first from g group by h),
    m as (select doc_id, p, lag(p) over (partition by doc_id order by p) as before from g join f using (h) where first < doc_id),
    r as (select doc_id, p, sum(if(before is null or p > before + 50, 1, 0)) over (partition by doc_id order by p) as run from m),
    s as materialized (select doc_id, run, min(p) as a, max(p) + 50 as b from r group by doc_id, run),
    k as (select doc_id, coalesce(lag(b) over (partition by doc_id order by a), 0) as lo, a as hi from s union all select x.doc_id, coalesce(e.b, 0), length(x.x) // 2 from x left join (select doc_id, max(b) as b from s group by doc_id) e using (doc_id)),
    kept as (select doc_id, string_agg(substring(x, 2 * lo + 1, 2 * (hi - lo)), '' order by lo) as kept from k join x using (doc_id) group by doc_id),
    gone as (select doc_id, sum(b - a) as n, count(*) as spans from s group by doc_id)
    select x.doc_id, cast(length(x.x) // 2 as bigint) as n_bytes, cast(coalesce(gone.n, 0) as bigint) as n_removed, cast(coalesce(gone.spans, 0) as bigint) as n_spans, sha256(unhex(coalesce(kept.kept, ''))) as kept_sha256
    from x left join gone using (doc_id) left join kept using (doc_id)"""
