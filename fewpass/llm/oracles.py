"""The same results in DuckDB SQL, from the contracts alone, for the operators that SQL can express on the test tables."""

from __future__ import annotations

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

JACCARD = f"""
with recursive w as (select doc_id, regexp_extract_all({_LOWER}, '[^\\x20\\x09-\\x0D]+') as ws from documents),
g as (select doc_id, case when len(ws) = 0 then [] when len(ws) < 4 then [array_to_string(ws, ' ')] else list_distinct(list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' '))) end as s from w),
u as (select doc_id, len(s) as n, unnest(s) as x from g),
p as (select a.doc_id as a, b.doc_id as b, any_value(a.n) as na, any_value(b.n) as nb, count(*) as c from u a join u b on a.x = b.x and a.doc_id <> b.doc_id group by a.doc_id, b.doc_id),
l as (select a, b from p where 100 * c >= 85 * (na + nb - c)),
r as (select doc_id, doc_id as other from documents union select r.doc_id, l.b from r join l on r.other = l.a)
select g.doc_id, any_value(len(g.s)) as n_shingles, min(r.other) as component_id from g join r on g.doc_id = r.doc_id group by g.doc_id
"""

_WORDS = "regexp_extract_all(" + _LOWER + ", '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
DECONTAMINATION = f"""
with d as (select doc_id, {_WORDS} as ws from documents),
i as (select cast(item_id as varchar) as item, {_WORDS} as ws from benchmark),
v as (select item, least(13, len(ws)) as k, ws from i where len(ws) > 0),
t as (select distinct item, k, unnest(list_transform(range(1, len(ws) - k + 2), lambda j: array_to_string(ws[j:j + k - 1], ' '))) as x from v),
k as (select distinct k from t),
o as (select doc_id, k.k, unnest(range(1, len(ws) - k.k + 2)) as q, ws from d, k where len(ws) >= k.k),
h as (select o.doc_id, o.q, o.k, t.item from o join t on t.k = o.k and t.x = array_to_string(o.ws[o.q:o.q + o.k - 1], ' ')),
n as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(q, q + k)) as p from (select distinct doc_id, q, k from h)) group by doc_id),
m as (select doc_id, count(*) as n_items, sha256(string_agg(item, ',' order by item)) as digest from (select distinct doc_id, item from h) group by doc_id)
select d.doc_id, len(d.ws) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, coalesce(digest, sha256('')) as items_sha256, coalesce(n_hit > 0 and 20 * n_hit >= len(d.ws), false) as contaminated
from d left join n using (doc_id) left join m using (doc_id)
"""

SUFFIXES = r"""
with t as (select doc_id, hex(encode(coalesce(text, ''))) as x from documents),
w as (select doc_id, i, md5_number(substr(x, 2 * i + 1, 800)) as h from (select doc_id, x, unnest(range(0, greatest(0, len(x) // 2 - 399))) as i from t)),
r as (select h from w group by h having count(*) > 1),
c as (select doc_id, i from w where h in (select h from r)),
e as (select doc_id, i, coalesce(i > lag(i) over (partition by doc_id order by i) + 400, true) as fresh from c),
g as (select doc_id, i, sum(fresh::int) over (partition by doc_id order by i) as run from e),
s as (select doc_id, run, min(i) as a, max(i) + 400 as b from g group by all),
k as (select doc_id, count(*) as n_spans, cast(sum(b - a) as bigint) as n_removed from s group by doc_id),
f as (select doc_id, a, b, coalesce(lag(b) over (partition by doc_id order by a), 0) as before from s),
pw as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as ws from documents),
pv as (select doc_id, i, md5_number(array_to_string(ws[i:i + 50], ' ')) as h from (select doc_id, ws, unnest(range(1, greatest(1, len(ws) - 49))) as i from pw)),
pr as (select h from pv group by h having count(*) > 1),
pn as (select doc_id, count(distinct j) as n_passage_words from (select doc_id, unnest(range(i, i + 51)) as j from pv where h in (select h from pr)) group by doc_id),
p as (select f.doc_id, string_agg(substr(t.x, 2 * before + 1, 2 * (a - before)), '' order by a) as head, max(b) as last from f join t using (doc_id) group by f.doc_id)
select t.doc_id, len(t.x) // 2 as n_bytes, coalesce(n_removed, 0) as n_removed, coalesce(n_spans, 0) as n_spans, sha256(unhex(case when p.doc_id is null then t.x else p.head || substr(t.x, 2 * p.last + 1) end)) as kept_sha256, coalesce(n_passage_words, 0) as n_passage_words
from t left join k using (doc_id) left join p using (doc_id) left join pn using (doc_id)
"""
