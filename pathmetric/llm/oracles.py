"""DuckDB SQL for the queries that SQL can express over whole tables."""

SQL = {}

SQL["op2_chat_formatting"] = r"""
with c as (
  select conv_id, count(*) as n_turns,
         list(struct_pack(r := role, t := text) order by turn) as turns,
         string_agg('<|' || coalesce(role, 'unknown') || '|>' || chr(10) || coalesce(text, '') || chr(10) || '<|end|>' || chr(10), '' order by turn) as rendered
  from conversations where conv_id is not null group by conv_id)
select conv_id, n_turns, rendered from c
where not exists (select 1 from c d where d.n_turns > c.n_turns and d.turns[1:c.n_turns] = c.turns)
  and not exists (select 1 from c d where d.turns = c.turns and d.conv_id < c.conv_id)
"""

SQL["op4_mixing_sources"] = r"""
with recursive s as (select source, count(*) as n from documents group by source),
r as (select source, (select count(*) from documents)::double * 1.0 / ((select count(*) from s)::double * n) as rate from s),
p as (
  select source, rate, 0 as k, exp(-rate) as mass, exp(-rate) as cdf from r
  union all
  select source, rate, k + 1, mass * rate / (k + 1), cdf + mass * rate / (k + 1) from p where k < ceil(rate + 10 * sqrt(rate) + 25)),
u as (
  select d.*, concat('0x', substr(md5('mix|' || coalesce(doc_id::varchar, '')), 1, 13))::bigint / 4503599627370496.0::double as u from documents d),
n as (select u.doc_id, u.source, u.text, u.lang, u.n_chars,
             (select count(*) from p where p.source is not distinct from u.source and p.cdf <= u.u) as n from u)
select doc_id, text, lang, source, n_chars, cast(unnest(range(1, n + 1)) as integer) as copy_no from n
"""

SQL["op6_exact_dedup"] = r"""
with d as (
  select doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') as t from documents)
select doc_id, min(doc_id) over (partition by t) as keep_id, count(*) over (partition by t) as group_size,
       doc_id = min(doc_id) over (partition by t) as kept, sha256(t) as text_sha256
from d
"""

SQL["op7_minhash_near_dedup"] = r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws
  from documents),
s as (
  select distinct doc_id, array_to_string(ws[i : i + 4], ' ') as sh
  from (select doc_id, ws, unnest(range(1, greatest(len(ws) - 4, 1) + 1)) as i from w where len(ws) > 0)),
n as (select doc_id, count(*) as n from s group by doc_id),
link as (
  select a.doc_id as x, b.doc_id as y from s a join s b on a.sh = b.sh and a.doc_id <> b.doc_id
  join n na on na.doc_id = a.doc_id join n nb on nb.doc_id = b.doc_id
  group by a.doc_id, b.doc_id, na.n, nb.n having 100 * count(*) >= 75 * (na.n + nb.n - count(*))),
r as (select doc_id as id, doc_id as c from documents union select l.y, r.c from r join link l on l.x = r.id)
select w.doc_id, coalesce(n.n, 0) as n_shingles, m.c as component_id, m.c = w.doc_id as kept
from w left join n using (doc_id) join (select id, min(c) as c from r group by id) m on m.id = w.doc_id
"""

SQL["op9_line_dedup"] = r"""
with l as (
  select doc_id, i, line, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
  from (select doc_id, unnest(string_split(coalesce(text, ''), chr(10))) as line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) as i from documents)),
c as (select k from l where k <> '' group by k having count(distinct doc_id) >= 10)
select doc_id, count(*) as n_lines, count(*) filter (where c.k is not null) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by i) filter (where c.k is null), '')) as kept_sha256
from l left join c on l.k = c.k group by doc_id
"""

SQL["op1_embedding_near_dedup"] = r"""
with recursive v as (
  select vec_id, label, embedding::double[] as e from embeddings),
ok as (
  select * from v where label is not null and e is not null and len(e) > 0
    and len(list_filter(e, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(e, lambda x: x <> 0)) > 0),
link as (
  select a.vec_id as x, b.vec_id as y from ok a join ok b on a.label = b.label and a.vec_id <> b.vec_id and len(a.e) = len(b.e)
  where list_cosine_similarity(a.e, b.e) >= 0.93),
r as (select vec_id as id, vec_id as c from v union select l.y, r.c from r join link l on l.x = r.id)
select v.vec_id, (select count(*) from link where x = v.vec_id) as n_links, m.c as component_id, m.c = v.vec_id as kept
from v join (select id, min(c) as c from r group by id) m on m.id = v.vec_id
"""
