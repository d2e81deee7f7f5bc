"""DuckDB SQL of the operators that SQL can express."""

_WS = r"[ \t\n\x0B\f\r]"

_MEASURES = ("other_rate", "word_length", "end_rate", "line_repeat", "word_repeat", "capital_rate")

OP2 = rf"""
with t as (select row_number() over () r, doc_id, lang, source, coalesce(text, '') x from documents),
w as (select r, list_filter(string_split_regex(x, '{_WS}+'), lambda z: z <> '') ws, list_filter(string_split(x, chr(10)), lambda z: regexp_replace(z, '{_WS}', '', 'g') <> '') ls from t),
g as (select r, unnest(list_transform(range(1, len(ws) - 1), lambda i: struct_pack(i := i, k := ws[i] || ' ' || ws[i+1] || ' ' || ws[i+2]))) s from w where len(ws) > 2),
h as (select r, s.i i, count(*) over (partition by r, s.k) c from g),
c as (select r, count(distinct p) n from (select r, unnest([i, i+1, i+2]) p from h where c > 1) group by r),
b as (select t.r, doc_id, lang, source, len(ws)::bigint n_words, length(regexp_replace(x, '{_WS}', '', 'g'))::bigint word_chars,
 length(regexp_replace(x, '[^#*$%&|<>]', '', 'g'))::bigint n_symbols, (len(ls) - len(list_distinct(ls)))::bigint n_dup_lines,
 coalesce(c.n, 0)::bigint n_repeat_words, len(ls)::bigint n_lines, ws,
 length(regexp_replace(x, '[A-Za-z \t\n\x0B\f\r]|[^\x00-\x7F]', '', 'g'))::bigint n_other, length(regexp_replace(x, '[^.!?]', '', 'g'))::bigint n_ends from t join w using (r) left join c using (r)),
d as (select *, len(list_filter(ws, lambda z: regexp_matches(z, '[A-Z]') and not regexp_matches(z, '[a-z]')))::bigint n_capital_words, n_words < 50 or 100 * n_repeat_words > 50 * n_words base_failed from b),
m as (select r, lang, source, base_failed, unnest([
 struct_pack(m := 'other_rate', v := 1000 * n_other // greatest(word_chars, 1)),
 struct_pack(m := 'word_length', v := 100 * word_chars // greatest(n_words, 1)),
 struct_pack(m := 'end_rate', v := 1000 * n_ends // greatest(n_words, 1)),
 struct_pack(m := 'line_repeat', v := 1000 * n_dup_lines // greatest(n_lines, 1)),
 struct_pack(m := 'word_repeat', v := 1000 * n_repeat_words // greatest(n_words, 1)),
 struct_pack(m := 'capital_rate', v := 1000 * n_capital_words // greatest(n_words, 1))]) q from d),
v as (select r, lang, source, base_failed, q.m m, q.v v, (q.v >> greatest(length(bin(q.v)) - 7, 0)) << greatest(length(bin(q.v)) - 7, 0) bin from m),
o as (select m, lang, source, bin, count(*) n, grouping(lang) gl, grouping(source) gs from v where not base_failed and v > 0
 group by grouping sets ((m, lang, source, bin), (m, lang, bin), (m, bin))),
u as (select *, sum(n) over (partition by m, gl, gs, lang, source order by bin) upto, sum(n) over (partition by m, gl, gs, lang, source) total from o),
f as (select m, gl, gs, lang, source, max(total) total, min(case when 4 * upto >= total then bin end) q1, min(case when 4 * upto >= 3 * total then bin end) q3 from u group by m, gl, gs, lang, source),
k as (select m, gl, gs, lang, source, total, q3 + 6 * (q3 - q1) fence from f),
p as (select a.m, a.lang, a.source, coalesce(case when a.total >= 50 then a.fence end, case when l.total >= 50 then l.fence end, z.fence) fence
 from k a join k l on l.gl = 0 and l.gs = 1 and a.m = l.m and a.lang is not distinct from l.lang join k z on z.gl = 1 and z.m = a.m where a.gs = 0 and a.gl = 0),
j as (select v.r, bool_or(coalesce(v.v > p.fence, false)) odd, {', '.join(f"max(case when v.m = '{m}' then p.fence end)::bigint {m}_fence" for m in _MEASURES)}
 from v left join p on v.m = p.m and v.lang is not distinct from p.lang and v.source is not distinct from p.source group by v.r)
select d.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and not odd kept, {', '.join(f'{m}_fence' for m in _MEASURES)}
from d join j using (r)
"""

OP3 = """
with p as (select page_id, octet_length(encode(coalesce(html, '')))::bigint n, sha256(coalesce(html, '')) d from pages),
q as (select *, min(page_id) over (partition by d) f from p)
select page_id, n payload_bytes, d payload_digest, case when n >= 100 and page_id <> f then 'revisit' else 'response' end record_type,
 case when n >= 100 and page_id <> f then f end refers_to from q
"""

OP4 = rf"""
with recursive w as (select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{_WS}+'), lambda z: z <> '') ws from documents),
s as (select doc_id, list_distinct(case when len(ws) = 0 then [] when len(ws) < 5 then [array_to_string(ws, ' ')]
 else list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' ')) end) sh from w),
e as (select doc_id, len(sh) n, unnest(sh) g from s),
l as (select a.doc_id x, b.doc_id y from e a join e b on a.g = b.g and a.doc_id <> b.doc_id group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= 85 * (a.n + b.n - count(*))),
r as (select doc_id x, doc_id y from s union select r.x, l.y from r join l on r.y = l.x)
select doc_id, len(sh)::bigint n_shingles, (select min(y) from r where r.x = s.doc_id) component_id, doc_id = (select min(y) from r where r.x = s.doc_id) kept from s
"""


def _op5() -> str:
    from .secret_scan import RULES

    parts, kinds = [], []
    for k, r in enumerate(RULES):
        pattern = (("(?i)" if r.any_case else "") + r.pattern).replace("'", "''")
        tested = f"list_transform(regexp_extract_all(x, '{pattern}', {r.group}), lambda z: length(z))"
        parts.append(f"""select r, '{r.kind}' kind, {k} o, string_split_regex(x, '{pattern}') g, list_transform(regexp_extract_all(x, '{pattern}'), lambda z: length(z)) m, {tested} t, {r.least} least from d""")
        kinds.append(r.kind)
    base = sum(r.base for r in RULES)
    counts = ", ".join(f"count(*) filter (where kind = '{k}')::bigint n_{k}" for k in kinds[:base])
    return f"""
with d as (select row_number() over () r, doc_id, coalesce(text, '') x from documents), a as ({' union all '.join(parts)}),
b as (select r, kind, o, least, unnest(range(1, len(m) + 1)) i, g, m, t from a where len(m) > 0),
c as (select r, kind, o, (list_sum(list_transform(g[1:i], lambda z: length(z))) + coalesce(list_sum(m[1:i-1]), 0))::bigint s, m[i]::bigint n from b where t[i] >= least),
f as (select r, {counts}, coalesce(string_agg(kind || ':' || s || ':' || (s + n), ',' order by s, o) filter (where o < {base}), '') base, string_agg(kind || ':' || s || ':' || (s + n), ',' order by s, o) spans from c group by r)
select doc_id, coalesce(n_assign, 0)::bigint n_assign, coalesce(n_access, 0)::bigint n_access, coalesce(n_hex, 0)::bigint n_hex, sha256(coalesce(base, '')) base_sha256, coalesce(spans, '') spans from d left join f using (r)
"""


OP9 = """
with recursive v as (select vec_id, label, embedding::double[] e from embeddings
 where label is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is not null and isfinite(x))) = len(embedding) and len(list_filter(embedding, lambda x: x <> 0)) > 0),
l as (select a.vec_id x, b.vec_id y from v a join v b on a.label = b.label and a.vec_id <> b.vec_id and len(a.e) = len(b.e) and list_cosine_similarity(a.e, b.e) >= 0.98),
r as (select vec_id x, vec_id y from embeddings union select r.x, l.y from r join l on r.y = l.x)
select vec_id, (select count(*) from l where x = vec_id)::bigint n_links, (select min(y) from r where x = vec_id) component_id, vec_id = (select min(y) from r where x = vec_id) kept from embeddings
"""

OP10 = r"""
with d as (select row_number() over () r, doc_id, source, text from documents),
l as (select r, doc_id, source, i, x, regexp_replace(x, '^[ \t\n\x0B\f\r]+|[ \t\n\x0B\f\r]+$', '', 'g') k
 from (select r, doc_id, source, unnest(range(1, len(string_split(text, chr(10))) + 1)) i, unnest(string_split(text, chr(10))) x from d where text is not null)),
f as (select k, min(doc_id) f from l where k <> '' group by 1 having count(distinct source) >= 10),
g as (select l.*, f.f is not null and doc_id is distinct from f.f gone from l left join f on l.k = f.k),
t as (select r, string_agg(x, chr(10) order by i) filter (where not gone) text, count(*) filter (where gone)::bigint n from g group by r)
select d.doc_id, case when d.text is null then null else coalesce(t.text, '') end text, coalesce(t.n, 0)::bigint n_removed from d left join t using (r)
"""

SQL = {"op2_quality_rules": OP2, "op3_warc": OP3, "op4_near_dedup": OP4, "op5_secret_scan": _op5(), "op9_embedding_dedup": OP9, "op10_line_dedup": OP10}
