"""The subpackage's queries and their SQL."""

from __future__ import annotations

from depviews.llm import crf, decontaminate, html, jaccard, licenses, linechunks, maxscore, mixing, pii, warc
from depviews.llm.common import alnum_words


def queries() -> dict:
    return {
        "op1_personal_data": pii.op1,
        "op2_warc": warc.op2,
        "op3_jaccard_join": jaccard.op3,
        "op4_licenses": licenses.op4,
        "op5_mixing": mixing.op5,
        "op6_line_crf": crf.op6,
        "op7_line_chunks": linechunks.op7,
        "op8_maxscore": maxscore.op8,
        "op9_decontamination": decontaminate.op9,
        "op10_html": html.op10,
    }


ARCHIVE_SQL = """
with p as (select page_id, coalesce(html, '') as html from pages),
q as (select page_id, octet_length(encode(html)) as payload_bytes, sha256(html) as payload_digest from p),
f as (select payload_digest, min(page_id) as first_id from q where payload_bytes >= 100 group by 1)
select q.page_id, q.payload_bytes, q.payload_digest,
       case when f.first_id is null or f.first_id = q.page_id then 'response' else 'revisit' end as record_type,
       case when f.first_id <> q.page_id then f.first_id end as refers_to
from q left join f using (payload_digest)
"""

TOP_SQL = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(64 * x::double)) as e from embeddings
  where embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (
  select q.vec_id as query_id, c.vec_id, list_dot_product(q.e, c.e)::bigint as score
  from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 20 = 0),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s)
select query_id, rank::integer as rank, vec_id, score from r where rank <= 20
"""

LINKED_SQL = """
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') as w from documents),
s as (
  select doc_id, case when len(w) = 0 then [] when len(w) < 5 then [array_to_string(w, ' ')]
    else list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' '))) end as grams from w),
g as (select doc_id, unnest(grams) as gram from s),
p as (select a.doc_id as x, b.doc_id as y, count(*) as both from g a join g b on a.gram = b.gram and a.doc_id < b.doc_id group by 1, 2),
l as (
  select x, y from p join s sx on sx.doc_id = x join s sy on sy.doc_id = y
  where 100 * p.both >= 75 * (len(sx.grams) + len(sy.grams) - p.both)),
e as (select x, y from l union all select y, x from l),
r(doc_id, c) as (select doc_id, doc_id from s union select r.doc_id, e.y from r join e on e.x = r.c)
select s.doc_id, len(s.grams)::bigint as n_shingles, m.component_id
from s join (select doc_id, min(c) as component_id from r group by 1) m using (doc_id)
"""

HITS_SQL = """
with d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') as w from documents),
b as (
  select cast(item_id as varchar) as item, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') as w
  from benchmark where text is not null),
bn as (select item, w, least(10, len(w)) as n from b where len(w) > 0),
bp as (select distinct item, n, array_to_string(w[i : i + n - 1], ' ') as pat from (select item, w, n, unnest(range(1, len(w) - n + 2)) as i from bn)),
ns as (select distinct n from bp),
dw as (select doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') as pat from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) as i from d, ns where len(w) >= n)),
h as (select dw.doc_id, dw.n, dw.i, bp.item from dw join bp on dw.n = bp.n and dw.pat = bp.pat),
c as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(i, i + n)) as p from h) group by 1),
t as (select doc_id, count(distinct item) as n_items, string_agg(distinct item, ',' order by item) as items from h group by 1)
select d.doc_id, len(d.w) as n_words, coalesce(c.n_hit, 0) as n_hit, coalesce(t.n_items, 0) as n_items,
       sha256(coalesce(t.items, '')) as items_sha256, coalesce(c.n_hit, 0) > 0 as contaminated
from d left join c using (doc_id) left join t using (doc_id)
"""


def license_sql(share: float = 0.75, stretch: float = 1.5, drift: int = 4) -> str:
    """The license scan by joins on the words themselves."""
    quoted = lambda words: "[" + ", ".join("'" + w.replace("'", "''") + "'" for w in words) + "]"
    templates = ", ".join(f"('{name}', {quoted([w.decode() for w in alnum_words(text.encode())])})" for name, text in licenses.TEMPLATES.items())
    phrases = ", ".join(f"({quoted(p.split())}, '{label}')" for p, label in licenses.PHRASES.items())
    k = licenses.K
    return f"""
with d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') as w from documents),
t(template, tw) as (values {templates}),
p(pw, label) as (values {phrases}),
g as (select doc_id, i - 1 as pos, array_to_string(w[i : i + {k - 1}], ' ') as gram from (select doc_id, w, unnest(range(1, len(w) - {k - 2})) as i from d where len(w) >= {k})),
tg as (select template, i - 1 as t_pos, array_to_string(tw[i : i + {k - 1}], ' ') as gram from (select template, tw, unnest(range(1, len(tw) - {k - 2})) as i from t)),
l as (select doc_id, template, pos - t_pos as diagonal, min(pos) as a, max(pos) as b from g join tg using (gram) group by all),
f as (select *, case when diagonal - lag(diagonal) over (partition by doc_id, template order by diagonal) <= {drift} then 0 else 1 end as far from l),
n as (select *, sum(far) over (partition by doc_id, template order by diagonal) as run from f),
r as (select doc_id, template, list(diagonal) as diagonals, min(a) as a, max(b) + {k - 1} as b from n group by doc_id, template, run),
c as (
  select r.doc_id, r.template,
         len(list_filter(range(0, len(tw)), lambda i: len(list_filter(diagonals, lambda x: i + x >= a and w[i + x + 1] = tw[i + 1])) > 0)) / len(tw) as share
  from r join t using (template) join d using (doc_id) where b - a + 1 <= len(tw) * {stretch}),
m as (select doc_id, max(share) as best, list(template) as found from c where share >= {share} group by doc_id),
s as (
  select doc_id, i - 1 as pos, label from (select doc_id, w, pw, label, unnest(range(1, len(w) - len(pw) + 2)) as i from d, p where list_has_all(w, pw))
  where w[i : i + len(pw) - 1] = pw),
b as (select doc_id, count(*) as n_base, min(pos) as first_word, max(pos) as last_word, list_distinct(list(label)) as base from s group by doc_id)
select d.doc_id, len(d.w)::bigint as n_words, coalesce(n_base, 0) as n_base, first_word::bigint as first_word, last_word::bigint as last_word,
       array_to_string(list_sort(coalesce(base, [])), ',') as base_labels,
       array_to_string(list_sort(list_distinct(list_concat(coalesce(base, []), coalesce(found, [])))), ',') as labels,
       case when n_base > 0 then 1.0::double else coalesce(best, 0.0)::double end as score
from d left join b using (doc_id) left join m using (doc_id)
"""


def oracle_sql() -> dict:
    return {"op4_licenses": license_sql(), "op2_warc": ARCHIVE_SQL, "op3_jaccard_join": LINKED_SQL, "op8_maxscore": TOP_SQL, "op9_decontamination": HITS_SQL}
