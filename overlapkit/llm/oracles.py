"""SQL (DuckDB) that gives the same rows as the opN queries that SQL can express."""

from __future__ import annotations

WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP1 = """with recursive ok as (select vec_id, label, embedding::double[] as v from embeddings where vec_id is not null and label is not null and len(embedding) > 0
    and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
  links as (select a.vec_id as a, b.vec_id as b from ok a join ok b on a.label = b.label and len(a.v) = len(b.v) and a.vec_id <> b.vec_id where list_cosine_similarity(a.v, b.v) >= 0.93),
  reach(id, root) as (select a, a from links union select l.b, r.root from reach r join links l on l.a = r.id),
  part as (select id, min(root) as root from reach group by 1), n as (select a, count(*) as n from links group by 1)
select e.vec_id, coalesce(n.n, 0) as n_links, coalesce(p.root, e.vec_id) as component_id, coalesce(p.root, e.vec_id) = e.vec_id as kept
from embeddings e left join n on n.a = e.vec_id left join part p on p.id = e.vec_id"""

OP4 = """with b as (select doc_id, hex(encode(coalesce(text, ''))) as h from documents), d as (select doc_id, h, length(h) // 2 as n from b),
  strings as (select doc_id, i, md5_number(substr(h, 2 * i + 1, 200)) as k from d, unnest(range(0, n - 99)) as u(i)),
  hits as (select doc_id, i from (select doc_id, i, row_number() over (partition by k order by doc_id, i) as place from strings) where place > 1),
  runs as (select doc_id, min(i) as s, max(i) + 100 as e from (select doc_id, i, sum(case when gap is null or gap > 100 then 1 else 0 end) over (partition by doc_id order by i) as g
    from (select doc_id, i, i - lag(i) over (partition by doc_id order by i) as gap from hits)) group by doc_id, g),
  cut as (select r.doc_id, s, e, coalesce(lag(e) over (partition by r.doc_id order by s), 0) as since from runs r),
  kept as (select c.doc_id, count(*) as n_spans, sum(c.e - c.s) as n_removed, max(c.e) as last, string_agg(substr(d.h, 2 * since + 1, 2 * (s - since)), '' order by s) as h from cut c join d on d.doc_id = c.doc_id group by 1)
select d.doc_id, d.n as n_bytes, coalesce(k.n_removed, 0)::bigint as n_removed, coalesce(k.n_spans, 0) as n_spans, sha256(unhex(coalesce(k.h, '') || substr(d.h, 2 * coalesce(k.last, 0) + 1))) as kept_sha256
from d left join kept k on k.doc_id = d.doc_id"""

OP7 = f"""with docs as (select doc_id, coalesce({WORDS}, []) as w from documents), items as (select item_id, {WORDS} as w from benchmark where item_id is not null and text is not null),
  wins as (select item_id, j, least(10, len(w)) as n, array_to_string(w[j : j + least(10, len(w)) - 1], ' ') as k from items, unnest(range(1, greatest(len(w) - 9, 1) + 1)) as u(j) where len(w) > 0),
  places as (select doc_id, p, n, array_to_string(w[p : p + n - 1], ' ') as k from docs, (select distinct n from wins) l, unnest(range(1, len(w) - n + 2)) as u(p)),
  hits as (select d.doc_id, d.p, d.n, i.item_id, i.j from places d join wins i on i.n = d.n and i.k = d.k),
  hit as (select doc_id, count(distinct x) as n_hit from (select doc_id, unnest(range(p, p + n)) as x from hits) group by 1),
  found as (select doc_id, count(*) as n_items, string_agg(i, ',' order by i) as list from (select distinct doc_id, cast(item_id as varchar) as i from hits) group by 1),
  runs as (select doc_id, item_id, min(p) as p, min(j) as j, max(n) + count(*) - 1 as length from (select *, p - row_number() over (partition by doc_id, item_id, p - j order by p) as g from hits) group by doc_id, item_id, p - j, g),
  best as (select * from (select *, row_number() over (partition by doc_id order by length desc, p, item_id, j) as rank from runs) where rank = 1)
select d.doc_id, len(d.w)::bigint as n_words, coalesce(h.n_hit, 0) as n_hit, coalesce(f.n_items, 0) as n_items, sha256(coalesce(f.list, '')) as items_sha256, coalesce(h.n_hit, 0) > 0 as contaminated,
  coalesce(b.length, 0)::bigint as longest, coalesce(b.item_id, -1) as longest_item, coalesce(b.j - 1, -1)::bigint as longest_item_word, coalesce(b.p - 1, -1)::bigint as longest_word
from docs d left join hit h on h.doc_id = d.doc_id left join found f on f.doc_id = d.doc_id left join best b on b.doc_id = d.doc_id"""


def _spans(kind: str, pattern: str, group: int, least: int) -> str:
    """Spans of one pattern: a match starts behind the text between matches so far and the matches before it."""
    return f"""select doc_id, '{kind}' as kind, s, s + length(m[k]) as e from (select doc_id, m, v, k, (list_sum(list_transform(g[1 : k], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1 : k - 1], lambda x: length(x))), 0))::bigint as s
    from (select doc_id, regexp_extract_all(text, '{pattern}') as m, regexp_extract_all(text, '{pattern}', {group}) as v, string_split_regex(text, '{pattern}') as g from documents where text is not null), unnest(range(1, len(m) + 1)) as u(k)) where length(v[k]) >= {least}"""


ASSIGN = r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""

SECRET_BASE = f"""with spans as ({_spans('assign', ASSIGN, 2, 12)} union all {_spans('access', 'AKIA[A-Z0-9]+', 0, 18)} union all {_spans('hex', '[0-9a-f]{16,}', 0, 16)}),
  each as (select doc_id, count(*) filter (where kind = 'assign') as a, count(*) filter (where kind = 'access') as c, count(*) filter (where kind = 'hex') as h,
    string_agg(kind || ':' || s || ':' || e, ',' order by s, case kind when 'assign' then 0 when 'access' then 1 else 2 end) as list from spans group by 1)
select d.doc_id, coalesce(a, 0) as n_assign, coalesce(c, 0) as n_access, coalesce(h, 0) as n_hex, sha256(coalesce(list, '')) as base_sha256 from documents d left join each on each.doc_id = d.doc_id"""
