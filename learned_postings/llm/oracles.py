"""DuckDB SQL for the queries of this subpackage that SQL can express."""

OP9 = r"""
with recursive w as (
  select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as ws
  from documents
), sh as (
  select distinct doc_id, unnest(case when len(ws) = 0 then [] when len(ws) < 4 then [array_to_string(ws, ' ')]
    else list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' ')) end) as s
  from w
), n as (
  select w.doc_id, count(sh.s) as n from w left join sh using (doc_id) group by 1
), e as (
  select a.doc_id as u, b.doc_id as v
  from sh a join sh b on a.s = b.s and a.doc_id <> b.doc_id
  join n na on na.doc_id = a.doc_id join n nb on nb.doc_id = b.doc_id
  group by 1, 2, na.n, nb.n having 100 * count(*) >= 80 * (na.n + nb.n - count(*))
), reach(doc_id, c) as (
  select doc_id, doc_id from w
  union
  select e.v, r.c from reach r join e on e.u = r.doc_id
), m as (
  select doc_id, min(c) as component_id from reach group by 1
)
select m.doc_id, n.n as n_shingles, m.component_id, m.doc_id = m.component_id as kept from m join n using (doc_id)
"""

OP7 = """
with p as (
  select page_id, octet_length(encode(coalesce(html, ''))) as n, sha256(coalesce(html, '')) as d from pages
), f as (
  select d, min(page_id) as r from p group by d
)
select p.page_id, p.n as payload_bytes, p.d as payload_digest,
  case when p.n < 100 or p.page_id = f.r then 'response' else 'revisit' end as record_type,
  case when p.n >= 100 and p.page_id <> f.r then f.r end as refers_to
from p join f using (d)
"""

OP2 = """
with recursive v as (
  select vec_id, label, embedding::double[] as x from embeddings
), ok as (
  select * from v where label is not null and len(x) > 0 and len(list_filter(x, lambda y: y is null or not isfinite(y))) = 0
    and len(list_filter(x, lambda y: y <> 0)) > 0
), e as (
  select a.vec_id as u, b.vec_id as v from ok a join ok b on a.label = b.label and len(a.x) = len(b.x) and a.vec_id <> b.vec_id
  where list_cosine_similarity(a.x, b.x) >= 0.93
), reach(vec_id, c) as (
  select vec_id, vec_id from v
  union
  select e.v, r.c from reach r join e on e.u = r.vec_id
)
select v.vec_id, (select count(*) from e where e.u = v.vec_id) as n_links, min(c) as component_id, v.vec_id = min(c) as kept
from v join reach using (vec_id) group by v.vec_id
"""

OP3 = r"""
with d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from documents
), i as (
  select item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as ws from benchmark
), w as (
  select distinct item_id, least(len(ws), 10) as k, unnest(list_transform(range(1, greatest(len(ws) - 9, 1) + 1), lambda s: array_to_string(ws[s:s + 9], ' '))) as g from i where len(ws) > 0
), g as (
  select doc_id, k, unnest(range(1, len(ws) - k + 2)) as s, ws from d, (select distinct k from w)
), m as (
  select g.doc_id, g.s, g.k, w.item_id from g join w on w.k = g.k and array_to_string(g.ws[g.s:g.s + g.k - 1], ' ') = w.g
), p as (
  select doc_id, count(distinct pos) as n_hit from (select doc_id, unnest(range(s, s + k)) as pos from m) group by 1
), t as (
  select doc_id, count(*) as n_items, string_agg(item, ',' order by item) as items from (select distinct doc_id, item_id::varchar as item from m) group by 1
)
select d.doc_id, len(d.ws) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join p using (doc_id) left join t using (doc_id)
"""

ORACLES = {"op3_positional_index": OP3, "op2_rotation_codes": OP2, "op7_warc_normaliser": OP7, "op9_minhash_near_dedup": OP9}
