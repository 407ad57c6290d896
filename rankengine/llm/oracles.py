"""DuckDB SQL for the operators that SQL can express; the others are tested against brute force."""

from __future__ import annotations

_TOP_K = """
with v as (select vec_id, list_transform(embedding, lambda x: floor(256 * cast(x as double))) as w from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id as query_id, c.vec_id, cast(list_sum(list_transform(range(1, len(q.w) + 1), lambda i: q.w[i] * c.w[i])) as bigint) as score
  from v q join v c on c.vec_id <> q.vec_id where q.vec_id % 50 = 0)
select query_id, cast(rank as int) as rank, vec_id, score
from (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s) where rank <= 5
"""

_NEAR = r"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as (select doc_id, case when len(w) >= 5 then list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) when len(w) > 0 then [array_to_string(w, ' ')] else [] end as sets from w),
u as (select doc_id, unnest(sets) as x from s),
p as (select a.doc_id as a, b.doc_id as b, count(*) as o from u a join u b on a.x = b.x and a.doc_id < b.doc_id group by all),
l as (select a, b from p join s x on x.doc_id = a join s y on y.doc_id = b where 100 * o >= 75 * (len(x.sets) + len(y.sets) - o)),
e as (select a, b from l union all select b, a from l),
reach(doc_id, r) as (select doc_id, doc_id from s union select reach.doc_id, e.b from reach join e on reach.r = e.a)
select doc_id, cast(len(any_value(sets)) as bigint) as n_shingles, min(r) as component_id from reach join s using (doc_id) group by doc_id
"""

_COPIES = r"""
with n as (select doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') as t from documents)
select doc_id, min(doc_id) over g as keep_id, count(*) over g as group_size, doc_id = min(doc_id) over g as kept, sha256(t) as text_sha256
from n window g as (partition by t)
"""

SQL: dict[str, str] = {"op6_term_at_a_time_top_k": _TOP_K, "op7_heavy_light_join": _NEAR, "op10_grace_dedup": _COPIES}
