"""DuckDB texts of the contracts that SQL can express."""

from __future__ import annotations

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_SPACE = "'[^\\x20\\x09-\\x0D]+'"
_ALNUM = "'[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'"

JACCARD = f"""with recursive words as (select doc_id, regexp_extract_all({_LOWER}, {_SPACE}) as w from documents),
sets as (select doc_id, case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')] else list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' '))) end as s from words),
tok as (select doc_id, len(s) as n, unnest(s) as t from sets),
many as (select a.doc_id as a, b.doc_id as b, count(*) as i, max(a.n) as na, max(b.n) as nb from tok a join tok b on a.t = b.t and a.doc_id < b.doc_id group by 1, 2),
links as (select a, b from many where 100 * i >= 85 * (na + nb - i)),
near as (select a, b from links union all select b, a from links),
reach as (select doc_id, doc_id as to_id from sets union select r.doc_id, near.b from reach r join near on r.to_id = near.a)
select doc_id, max(len(s))::bigint as n_shingles, min(to_id) as component_id from sets join reach using (doc_id) group by doc_id"""

DECONTAMINATION = f"""with dw as (select doc_id, regexp_extract_all({_LOWER}, {_ALNUM}) as w from documents),
iw as (select item_id, regexp_extract_all({_LOWER}, {_ALNUM}) as w from benchmark),
win as (select distinct item_id, least(len(w), 10) as k, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') as g from iw, unnest(range(1, len(w) - least(len(w), 10) + 2)) as u(i) where len(w) > 0),
ks as (select distinct k from win),
dwin as (select doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') as g from dw, ks, unnest(range(1, len(w) - k + 2)) as u(i)),
hits as (select doc_id, i, k, item_id from dwin join win using (k, g)),
cov as (select doc_id, count(distinct p) as n from hits, unnest(range(i, i + k)) as u(p) group by doc_id),
its as (select doc_id, count(*) as n, string_agg(item, ',' order by item) as names from (select distinct doc_id, item_id::varchar as item from hits) group by doc_id)
select dw.doc_id, len(w)::bigint as n_words, coalesce(cov.n, 0)::bigint as n_hit, coalesce(its.n, 0)::bigint as n_items, sha256(coalesce(names, '')) as items_sha256, coalesce(cov.n, 0) > 0 as contaminated
from dw left join cov using (doc_id) left join its using (doc_id)"""

SUBSTRINGS = f"""with dw as (select doc_id, regexp_extract_all(coalesce(text, ''), {_SPACE}) as w from documents),
win as (select doc_id, i, array_to_string(w[i:i + 12], ' ') as g from dw, unnest(range(1, len(w) - 11)) as u(i)),
first as (select g, min(doc_id) as d from win group by g),
gone as (select distinct doc_id, p from (select win.doc_id, i from win join first using (g) where first.d < win.doc_id) x, unnest(range(i, i + 13)) as u(p)),
kept as (select dw.doc_id, string_agg(w[p], ' ' order by p) as t from dw, unnest(range(1, len(w) + 1)) as u(p) where not exists (select 1 from gone where gone.doc_id = dw.doc_id and gone.p = u.p) group by dw.doc_id)
select dw.doc_id, len(w)::bigint as n_words, (select count(*) from gone where gone.doc_id = dw.doc_id)::bigint as n_removed, sha256(coalesce(t, '')) as kept_sha256 from dw left join kept using (doc_id)"""
