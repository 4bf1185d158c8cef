"""DuckDB statements for the queries that SQL can express, written apart from the Spark code."""

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

QUALITY_RULES = rf"""
with d as (select row_number() over () as r, doc_id, coalesce(lang, '') as lang, coalesce(source, '') as source, coalesce(text, '') as text, {_WORDS} as words from documents),
lines as (select r, l from (select r, unnest(string_split(text, chr(10))) as l from d) where regexp_matches(l, '[^\x20\x09-\x0D]')),
line_counts as (select r, count(*) as n_lines, count(*) - count(distinct l) as n_dup_lines from lines group by r),
pos as (select r, unnest(words) as w, generate_subscripts(words, 1) as i from d),
win as (select r, i, concat_ws(chr(0), w, lead(w, 1) over p, lead(w, 2) over p) as g, lead(w, 2) over p as last from pos window p as (partition by r order by i)),
twice as (select r, i from (select r, i, count(*) over (partition by r, g) as c from win where last is not null) where c > 1),
rep as (select r, count(distinct i + k) as n_repeat_words from twice, (values (0), (1), (2)) as t(k) group by r),
s as (
  select d.r, doc_id, lang, source, len(words)::bigint as n_words, coalesce(list_sum(list_transform(words, lambda x: length(x))), 0)::bigint as word_chars,
    len(regexp_extract_all(text, '[#*$%&|<>]'))::bigint as n_symbols, coalesce(n_dup_lines, 0)::bigint as n_dup_lines, coalesce(n_repeat_words, 0)::bigint as n_repeat_words, coalesce(n_lines, 0)::bigint as n_lines
  from d left join line_counts using (r) left join rep using (r)),
m as (
  select r, lang, source, measure, v, length(bin(v)) - 1 as o from (
    select r, lang, source, unnest(['symbols', 'dup_lines', 'repeats', 'word_length']) as measure,
      unnest([(2 * n_symbols + 1) * 1000000000 // (2 * word_chars + 2), (2 * n_dup_lines + 1) * 1000000000 // (2 * n_lines + 2), (2 * n_repeat_words + 1) * 1000000000 // (2 * n_words + 2), 1000 * word_chars // n_words]) as v
    from s where n_words >= 50 and 100 * n_repeat_words <= 50 * n_words)),
b as (select *, o * 512 + case when o >= 9 then v >> greatest(o - 9, 0) else v << greatest(9 - o, 0) end as bin from m),
ranked as (
  select 0 as level, lang, source, measure, bin, count(*) over (partition by lang, source, measure order by bin) as up_to, count(*) over (partition by lang, source, measure) as total from b
  union all select 1, lang, null, measure, bin, count(*) over (partition by lang, measure order by bin), count(*) over (partition by lang, measure) from b
  union all select 3, null, null, measure, bin, count(*) over (partition by measure order by bin), count(*) over (partition by measure) from b),
q as (select level, lang, source, measure, max(total) as total, min(bin) filter (where 4 * up_to >= total) as q1, min(bin) filter (where 4 * up_to >= 3 * total) as q3 from ranked group by all),
f as (
  select level, lang, source, measure, total, greatest(2 * q1 - w * (q3 - q1), 0) as low, 2 * q3 + w * (q3 - q1) as high
  from q join (values ('symbols', 3), ('dup_lines', 3), ('repeats', 6), ('word_length', 8)) as t(measure, w) using (measure)),
fl as (
  select l.lang, l.measure, (l.total * l.low + 100 * g.low) // (l.total + 100) as low, (l.total * l.high + 100 * g.high) // (l.total + 100) as high
  from f l join f g on g.level = 3 and g.measure = l.measure where l.level = 1),
pick as (
  select o.lang, o.source, o.measure, (o.total * o.low + 100 * fl.low) // (o.total + 100) as low, (o.total * o.high + 100 * fl.high) // (o.total + 100) as high
  from f o join fl on fl.lang = o.lang and fl.measure = o.measure where o.level = 0),
outside as (select distinct r from b join pick using (lang, source, measure) where 2 * bin > high or (measure = 'word_length' and 2 * bin < low))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 50 or 100 * n_repeat_words > 50 * n_words) as base_failed,
  not (n_words < 50 or 100 * n_repeat_words > 50 * n_words) and outside.r is null as kept
from s left join outside using (r)
"""

JACCARD_JOIN = r"""
with recursive d as materialized (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
s as materialized (
  select doc_id, list_distinct(case when len(w) = 0 then [] when len(w) < 3 then [array_to_string(w, ' ')]
    else list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) end) as g from d),
g as materialized (select doc_id, len(g) as n, unnest(g) as x from s),
rare as materialized (select x from g group by x having count(*) between 2 and 400),
often as materialized (select x from g group by x having count(*) > 400),
few as (select doc_id from g left join often using (x) group by doc_id having count(*) filter (where often.x is not null) * 100 >= 80 * count(*)),
cand as materialized (
  select distinct a.doc_id as a, b.doc_id as b from g a join rare using (x) join g b on a.x = b.x and a.doc_id < b.doc_id and a.n * 100 >= b.n * 90 and b.n * 100 >= a.n * 90
  union select a.doc_id, b.doc_id from few a join few b on a.doc_id < b.doc_id),
links as materialized (
  select a, b from (select c.a, c.b, len(list_intersect(p.g, q.g)) as i, len(p.g) + len(q.g) as t from cand c join s p on p.doc_id = c.a join s q on q.doc_id = c.b)
  where i > 0 and 100 * i >= 90 * (t - i)),
ways as (select a, b from links union all select b, a from links),
reach(a, b) as (select doc_id, doc_id from s union select reach.a, ways.b from reach join ways on reach.b = ways.a)
select s.doc_id, len(s.g)::bigint as n_shingles, min(reach.b) as component_id from s join reach on reach.a = s.doc_id group by s.doc_id, len(s.g)
"""

CHAT_FORMAT = r"""
with c as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '</s>[INST] ok [/INST]' union all select -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
e as (
  select *, regexp_replace(text, '([\[<])(\\*)(/?INST\]|/?s>)', '\1\2\\\3', 'g') as safe,
    regexp_replace(replace(replace(role, '%', '%25'), chr(10), '%0A'), '([\[<])(\\*)(/?INST\]|/?s>)', '\1\2\\\3', 'g') as safe_role from c)
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  coalesce(sum(length(text)) filter (where role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (where role = 'assistant'), '')) as loss_sha256,
  sum(case when role = 'assistant' then 9 + length(safe) else 16 + length(safe_role) + length(safe) end)::bigint as formatted_chars
from e group by conv_id
"""

TOPK_SEARCH = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(256 * x::double)::bigint) as w from embeddings
  where embedding is not null and len(embedding) > 0 and vec_id is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
p as (
  select q.vec_id as query_id, c.vec_id, list_sum(list_transform(range(1, len(q.w) + 1), lambda i: q.w[i] * c.w[i]))::bigint as score
  from v q join v c on q.vec_id % 50 = 0 and c.vec_id <> q.vec_id and len(c.w) = len(q.w)),
r as (select query_id, row_number() over (partition by query_id order by score desc, vec_id)::integer as rank, vec_id, score from p)
select query_id, rank, vec_id, score from r where rank <= 5
"""

ORACLES = {
    "op3_quality_rules": QUALITY_RULES,
    "op5_jaccard_join": JACCARD_JOIN,
    "op6_chat_format": CHAT_FORMAT,
    "op10_topk_search": TOPK_SEARCH,
}
