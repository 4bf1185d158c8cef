"""DuckDB statements for the workloads, with the ontologies derived in SQL on their own."""

from __future__ import annotations

_CATALOGUE = """
cat_base as (select 'part:' || p_partkey as k, 'name:' || p_name as n, 'type:' || p_type as t, 'brand:' || p_brand as b,
    'look:' || split_part(p_name, ' ', 1) as l, 'kind:' || split_part(p_name, ' ', 2) as d,
    'family:' || (regexp_extract(p_brand, '#([0-9]+)', 1)::int % 5) as f, p_partkey, p_name, p_retailprice from part),
top_part as (select k, n, d, p_name, p_retailprice from cat_base qualify row_number() over (partition by n order by p_retailprice desc, p_partkey desc) = 1),
cat as (
  select k as c, 'IS_A' as r, n as a from cat_base union select k, 'IS_A', t from cat_base union select k, 'IS_A', b from cat_base
  union select n, 'IS_A', l from cat_base union select n, 'IS_A', d from cat_base union select l, 'IS_A', 'look' from cat_base union select d, 'IS_A', 'kind' from cat_base
  union select t, 'IS_A', 'product' from cat_base union select b, 'IS_A', f from cat_base union select f, 'IS_A', 'product' from cat_base
  union select 'look', 'IS_A', 'product' union select 'kind', 'IS_A', 'product' union select 'family:0', 'EQV', 'family:3'
  union select k, 'PRICIEST', n from top_part
  union select n, 'PRICIEST', d from (select n, d from top_part qualify row_number() over (partition by d order by p_retailprice desc, p_name) = 1))"""
_GEO = """
geo as (
  select 'customer:' || c_custkey as c, 'PART_OF' as r, 'nation:' || n_name as a from customer join nation on c_nationkey = n_nationkey
  union select 'supplier:' || s_suppkey, 'PART_OF', 'nation:' || n_name from supplier join nation on s_nationkey = n_nationkey
  union select 'nation:' || n_name, 'PART_OF', 'region:' || r_name from nation join region on n_regionkey = r_regionkey
  union select 'region:' || r_name, 'PART_OF', 'WORLD' from region
  union select 'region:' || x, 'NEAR', 'region:MIDDLE EAST' from (values ('AFRICA'), ('EUROPE'), ('ASIA')) t(x))"""
_HEAP = "heap as (select 'node:' || p_partkey as c, 'IS_A' as r, 'node:' || ((p_partkey - 1) // 4) as a from part where p_partkey > 0)"
_HEAP2 = _HEAP + ", heap2 as (select * from heap union select 'node:' || p_partkey, 'IS_A', 'node:' || ((p_partkey - 1) // 9) from part where p_partkey > 0 and p_partkey % 7 = 0)"
_ACTIVITY = """
act as (
  select a as c, 'IS_A' as r, b as a from (values ('click', 'engage'), ('view', 'engage'), ('purchase', 'convert'), ('signup', 'convert'), ('engage', 'interaction'), ('convert', 'interaction'),
    ('error', 'incident'), ('interaction', 'event'), ('incident', 'event')) t(a, b)
  union select event_type, 'FOLLOWED_BY', nx from (select event_type, lead(event_type) over (partition by user_id order by ts, event_id) as nx from events) where nx is not null)"""
_EQV = "ways as (select c, a from cat where r in ('IS_A', 'EQV') union select a, c from cat where r = 'EQV')"


def below(edges: str, root: str, name: str = "x") -> str:
    """Terms below a root over an edge query with columns c, a: (t, d) with the least distance."""
    return f"{name}_all(t, d) as (select c, 1 from ({edges}) where a = '{root}' union select e.c, x.d + 1 from {name}_all x join ({edges}) e on e.a = x.t where x.d < 12), {name} as (select t, min(d) as d from {name}_all group by t)"


def every(edges: str, name: str = "z") -> str:
    """All pairs (root, term, d) of an edge query without long cycles."""
    return f"{name}_all(root, term, d) as (select a, c, 1 from ({edges}) union select x.root, e.c, x.d + 1 from {name}_all x join ({edges}) e on e.a = x.term where x.d < 12), {name} as (select root, term, min(d)::int as distance from {name}_all group by root, term)"


def rec(*parts: str) -> str:
    return "with recursive " + ", ".join(parts) + " "


def isa(source: str) -> str:
    return f"select c, a from {source} where r = 'IS_A'"


_PART = "select p_partkey from part"
_IN = "where 'part:' || p_partkey in (select t from x)"
_RED_GEAR = rec(_CATALOGUE, below(isa("cat"), "look:red", "x"), below(isa("cat"), "kind:gear", "y"))
_PARTOF = "select c, a from geo where r = 'PART_OF'"
_NEAR = "(select c, a from geo where r = 'NEAR' union select a, c from geo where r = 'NEAR')"
_GEO_ALL = rec(_GEO, every(_PARTOF)) + ", g as (select term as child, 'PART_OF' as relation, root as ancestor, distance from z union all select c, 'NEAR', a, 1 from " + _NEAR + ") "
_SUPPLY = rec(_CATALOGUE, _EQV, below("select c, a from ways", "family:0"))
_PATHS = rec(
    _CATALOGUE,
    "p(t, d, path) as (select c, 1, 'product/' || c from cat where r = 'IS_A' and a = 'product' union all select e.c, p.d + 1, p.path || '/' || e.c from p join cat e on e.a = p.t where e.r = 'IS_A')",
)
_CASES = rec(
    _HEAP, below(isa("heap"), "node:5"),
    "nodes as (select 'node:' || p_partkey as node, p_partkey, ('node:' || p_partkey) in (select t from x) as hit from part where p_partkey <> 5)",
    "ranked as (select *, row_number() over (partition by hit order by p_partkey) as rank, count(*) over (partition by hit) as n from nodes)",
    "sizes as (select hit, max(n) as n from ranked group by hit)",
    "cases as (select l_orderkey, node as diagnosis from (select l_orderkey, l_partkey, l_orderkey % 10 = 3 as hit from lineitem) i join sizes using (hit) join ranked r on r.hit = i.hit and r.rank = 1 + l_partkey % sizes.n)",
)
_EXP = _CASES + "select s::int as share, count(*) filter (where l_orderkey % 100 < s and diagnosis in (select t from x)) as n from cases, (values (10), (50), (100)) v(s) group by s"
_COUNTS = "select root, count(*) as n, sum(distance)::bigint as total from z group by root"
_HEAP2_COUNTS = rec(_HEAP2, every(isa("heap2"))) + _COUNTS
_INDEX = rec(_CATALOGUE, below(isa("cat"), "kind:gear"))
_TERMS = "select 'part:' || l_partkey as term, count(*) as n from lineitem group by 1"
_SWEEP = rec(_HEAP, every(isa("heap"))) + "select root, count(*) as n from z where root in ('node:0', 'node:1', 'node:5', 'node:21', 'node:22', 'node:85') group by 1"
_MORE = "more as (select c, a from heap union select 'node:' || p_partkey, 'node:' || (p_partkey // 16) from part where p_partkey > 30 and p_partkey % 97 = 0)"
_GEAR_NAME = "split_part(p_name, ' ', 2) = 'gear'"
_DIGESTS = "twins as (select 'doc:' || doc_id as m, 'profile:' || doc_id as p, md5(text) as h, doc_id from documents)"

ORACLES = {
    "w01_equality_gap": "select count(*) as n from part where p_name = 'gear'",
    "w02_match_simple": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + f"{_PART} {_IN}",
    "w03_match_join_or": _SUPPLY + "select l_suppkey, count(*) as n from lineitem where 'part:' || l_partkey in (select t from x) group by 1",
    "w04_match_extra_filter": _SUPPLY + "select l_suppkey, count(*) as n from lineitem join part on p_partkey = l_partkey where p_size <= 10 and 'part:' || l_partkey in (select t from x) group by 1",
    "w05_order_by_distance": _PATHS + "select p_partkey, d::int as distance, path from (select *, row_number() over (partition by t order by d, path) as rn from p) join part on t = 'part:' || p_partkey where rn = 1 order by d, p_partkey limit 50",
    "w05b_distance_by_index": _PATHS + "select p_partkey, d::int as distance, path from (select *, row_number() over (partition by t order by d, path) as rn from p) join part on t = 'part:' || p_partkey where rn = 1 order by d, p_partkey limit 50",
    "w06_paths": _PATHS + "select p_partkey, min(d)::int as distance, arg_min(path, lpad(d::varchar, 4, '0') || path) as path, string_agg(d::varchar, ',' order by d) as distances, string_agg(path, ' | ' order by path) as paths from p join part on t = 'part:' || p_partkey group by 1",
    "w07_and": rec(_CATALOGUE, below(isa("cat"), "kind:gear"), below("select c, a from cat where r = 'PRICIEST'", "kind:gear", "y")) + "select x.t as child, greatest(x.d, y.d)::int as distance from x join y using (t)",
    "w08_not": rec(_CATALOGUE, below("select c, a from cat where r <> 'EQV'", "family:0")) + f"{_PART} {_IN}",
    "w09_cnf": rec(_CATALOGUE, _EQV, below("select c, a from ways", "family:0"), below("select c, a from cat where r in ('IS_A', 'PRICIEST')", "family:0", "y")) + "select x.t as child, greatest(x.d, y.d)::int as distance from x join y using (t)",
    "w10_zero": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + f"{_PART} where 'part:' || p_partkey not in (select t from x)",
    "w11_intersect_terms": _RED_GEAR + f"{_PART} {_IN} intersect {_PART} where 'part:' || p_partkey in (select t from y)",
    "w12_union_terms": _RED_GEAR + f"{_PART} {_IN} union {_PART} where 'part:' || p_partkey in (select t from y)",
    "w13_minus_terms": _RED_GEAR + f"{_PART} {_IN} except {_PART} where 'part:' || p_partkey in (select t from y)",
    "w14_in_subquery": _SUPPLY + "select l_suppkey, count(*) as n from lineitem where 'part:' || l_partkey in (select t from x) group by 1",
    "w15_expand_descend": _GEO_ALL + "select * from g where relation = 'PART_OF' and ancestor = 'region:ASIA'",
    "w16_expand_ascend": _GEO_ALL + "select * from g where relation = 'PART_OF' and child = 'supplier:1'",
    "w17_expand_meet": _GEO_ALL + ", n as (select a as nation from geo where c = 'supplier:1') select child, relation, ancestor, distance, 'WORLD/' || (select a from geo where c = (select nation from n) and r = 'PART_OF') || '/' || (select nation from n) || '/supplier:1' as path from g where child = 'supplier:1' and ancestor = 'WORLD'",
    "w18_expand_relation": _GEO_ALL + "select * from g where relation = 'PART_OF'",
    "w19_expand_any_below": _GEO_ALL + "select * from g where ancestor = 'region:ASIA'",
    "w20_expand_any_above": _GEO_ALL + "select * from g where child = 'region:ASIA'",
    "w21_expand_any_between": _GEO_ALL + "select * from g where child = 'region:ASIA' and ancestor = 'region:MIDDLE EAST'",
    "w22_expand_everything": _GEO_ALL + "select relation, count(*) as n, sum(distance)::bigint as total from g group by 1",
    "w23_closure_table": rec(_CATALOGUE, every(isa("cat"))) + "select root, term, distance from z",
    "w23a_closure_seminaive": _HEAP2_COUNTS,
    "w23b_closure_naive": _HEAP2_COUNTS,
    "w23c_closure_doubling": _HEAP2_COUNTS,
    "w23d_closure_recursive": _HEAP2_COUNTS,
    "w24_term_index": _TERMS,
    "w25_index_match": _INDEX + "select l_suppkey, count(*) as n, min(d)::int as nearest from lineitem join x on t = 'part:' || l_partkey group by 1",
    "w26_index_append": _TERMS,
    "w27_index_delete": _INDEX + "select l_suppkey, count(*) as n, min(d)::int as nearest from lineitem join x on t = 'part:' || l_partkey where l_orderkey % 10 <> 0 group by 1",
    "w28_closure_insert": rec(_HEAP, "more as (select c, a from heap union select 'node:' || p_partkey, 'node:' || (p_partkey // 16) from part where p_partkey > 30 and p_partkey % 97 = 0)", every("select c, a from more")) + _COUNTS,
    "w29_closure_delete": rec(_HEAP, "less as (select c, a from heap where split_part(c, ':', 2)::int % 29 <> 0)", every("select c, a from less")) + _COUNTS,
    "w30_partial_closure": rec(
        _CATALOGUE, every(isa("cat")), "sizes as (select root, count(*) as n_rows from z group by root)",
        "asked as (select 'kind:' || split_part(p_name, ' ', 2) as root, count(*) as q from lineitem join part on p_partkey = l_partkey group by 1)",
        "ranked as (select root, n_rows, sum(n_rows) over (order by q / n_rows desc, root rows unbounded preceding) as running from asked join sizes using (root))",
    ) + "select root, n_rows as n from ranked where running <= 1200",
    "w31_cycle": rec(_ACTIVITY, every("select c, a from act where r = 'FOLLOWED_BY'")) + "select term as child, 'FOLLOWED_BY' as relation, root as ancestor, distance from z",
    "w32_nontransitive": "select 'p' || ((p_partkey - 1) // 4) as child, 'FATHER_OF' as relation, 'p' || p_partkey as ancestor, 1 as distance from part where p_partkey > 0 and ((p_partkey - 1) // 4) % 2 = 0",
    "w32b_composite_transitive": rec(_HEAP, below("select c, a from heap", "node:1")) + "select 'p1' as child, 'FATHER_OF|MOTHER_OF' as relation, 'p' || split_part(t, ':', 2) as ancestor, d::int as distance from x",
    "w33_subproperty_inverse": "select distinct 'supplier:' || l_suppkey as supplier, 'part:' || l_partkey as part from lineitem",
    "w34_inverse_rules": rec("rule(f, g, p) as (values ('f', 'g', 0), ('h', 'k', 0), ('g', 'h', 1), ('k', 'm', 1))", "c(f, g, p) as (select f, g, p from rule union select c.f, rule.g, xor(c.p, rule.p) from c join rule on c.g = rule.f)")
    + "select f as sub, g as super, p::int as parity from c union select x, x, 0 from (values ('f'), ('g'), ('h'), ('k'), ('m')) t(x)",
    "w35_same_as_inverse_functional": f"with {_DIGESTS} select m as member, min(m) over (partition by h) as canonical from twins qualify count(*) over (partition by h) > 1",
    "w36_same_as_functional": f"with {_DIGESTS} select p as member, min(p) over (partition by h) as canonical from twins qualify count(*) over (partition by h) > 1",
    "w37_same_as_match": f"with {_DIGESTS} select doc_id from twins where h in (select h from twins where doc_id % 3 = 0)",
    "w38_exp_expand_sweep": _SWEEP,
    "w38b_exp_expand_traverse": _SWEEP,
    "w39a_exp_match_traverse": _EXP, "w39b_exp_match_probe": _EXP, "w39c_exp_match_index": _EXP, "w39d_exp_match_per_term": _EXP,
    "w40_activity_pair": rec(_CATALOGUE, _GEO, below(isa("cat"), "kind:gear"), below(_PARTOF, "region:ASIA", "y"))
    + """, rows as (select o_custkey, l_returnflag, 'part:' || l_partkey as item, 'supplier:' || l_suppkey as sup from orders join lineitem on o_orderkey = l_orderkey)
    select p.o_custkey, count(*) as n_pairs from rows p join rows q on p.o_custkey = q.o_custkey where p.l_returnflag = 'R' and q.l_returnflag = 'A' and p.item in (select t from x) and q.sup in (select t from y) group by 1""",
    "w41_supply_mapping": """with m(s, t) as (values ('BUILDING', 'LARGE'), ('AUTOMOBILE', 'STANDARD'), ('MACHINERY', 'MEDIUM'), ('HOUSEHOLD', 'SMALL'), ('FURNITURE', 'ECONOMY'))
    select s as c_mktsegment, t as p_type, (select count(*) from customer where c_mktsegment = s) as n_customers, (select count(*) from part where p_type = t) as n_parts from m
    where exists (select 1 from customer where c_mktsegment = s) and exists (select 1 from part where p_type = t)""",
    "w41b_merged_ontologies": "select 'part:' || p_partkey as child from part where p_type = 'LARGE' union select 'type:LARGE' union select 'seg:BUILDING'",
    "w42_path_table": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + "select t as term from x",
    "w43_graph_term_lookup": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + "select t as term from x",
    "w44_request_match": rec(_ACTIVITY, below(isa("act"), "interaction")) + "select event_type, d::int as distance, count(*) as n from events join x on t = event_type group by 1, 2",
    "w45_geo_rollup": rec(_GEO, every(_PARTOF)) + ", s as (select o_custkey, sum(round(o_totalprice * 100)::bigint)::bigint as cents from orders group by 1) select root as ancestor, sum(cents)::bigint as cents, count(*) as n from s join z on term = 'customer:' || o_custkey group by 1",
    "w46_host_tree": """with h as (select string_split(lower(regexp_extract(url, '^[a-z]+://([^/?#:]*)', 1)), '.') as p from pages)
    select array_to_string(p[i:], '.') as ancestor, count(*) as n from (select p, unnest(range(2, len(p) + 1)) as i from h) group by 1""",
    "w47_property_values": "select 'part:' || p_partkey as term, p_size::bigint as size from part where split_part(p_name, ' ', 2) = 'gear'",
    "w48_owl_roundtrip": f"with {_GEO} select c as child, r as relation, a as ancestor from geo",
    "w49_catalog": f"with {_CATALOGUE}, {_GEO}, {_HEAP}, e as (select 'catalogue' as name, * from cat union all select 'geo', * from geo union all select 'heap', * from heap), t as (select name, c as x from e union select name, a from e) select name, (select count(*) from t where t.name = e.name) as n_terms, count(*) as n_edges from e group by name",
    "w50_stream_match": rec(_ACTIVITY, below(isa("act"), "interaction")) + "select event_id, event_type, d::int as distance from events join x on t = event_type",
    "w51_restriction_classes": "select distinct 'HAS_NATION' as property, count(*)::int as min_card, 'Nation' as some_from from nation group by n_regionkey",
    "w52_measures": rec(_CATALOGUE, every(isa("cat"))) + ", v as (select c as x from cat where r = 'IS_A' union select a from cat where r = 'IS_A'), n as (select (select count(*) from v) as n_terms, (select count(*) from cat where r = 'IS_A') as n_edges, (select count(*) from z) as n_pairs) select *, round(n_pairs / n_terms, 4) as pairs_per_term, round(n_pairs / n_edges, 4) as pairs_per_edge from n",
    "w53_flag": "select (split_part(p_name, ' ', 1) = 'red')::int as is_red, count(*) as n from part group by 1",
    "w54_rank_by_distance": rec(_ACTIVITY, below(isa("act"), "event")) + "select event_id, d::int as distance from events join x on t = event_type order by d, event_id limit 20",
    "w55_class_members": _RED_GEAR + "select t as term from x where t in (select t from y)",
    "w28b_onehop_insert": """with e as (select 'p' || ((p_partkey - 1) // 4) as c, 'p' || p_partkey as a, ((p_partkey - 1) // 4) % 2 = 0 as father from part where p_partkey > 0
      union select 'p' || (p_partkey // 16), 'p' || p_partkey, true from part where p_partkey > 30 and p_partkey % 97 = 0)
      select 'FATHER_OF' as relation, a as root, c as term, 1 as distance from e where father union select 'PARENT_OF', a, c, 1 from e""",
    "w28c_partial_insert": rec(_HEAP, _MORE, every("select c, a from more")) + "select root, term, distance from z where root in ('node:0', 'node:5', 'node:21')",
    "w29b_symmetric_delete": """select 'NEAR' as relation, 'region:' || x as root, 'region:MIDDLE EAST' as term, 1 as distance from (values ('AFRICA'), ('EUROPE')) t(x)
      union all select 'NEAR', 'region:MIDDLE EAST', 'region:' || x, 1 from (values ('AFRICA'), ('EUROPE')) t(x)
      union all select 'both', 'region:MIDDLE EAST', 'region:' || x, d from (values ('AFRICA', 1), ('EUROPE', 1), ('MIDDLE EAST', 2)) t(x, d)""",
    "w29c_closure_update": rec(_HEAP, "moved as (select c, a from heap where split_part(c, ':', 2)::int <= 30 or split_part(c, ':', 2)::int % 89 <> 0 union select 'node:' || p_partkey, 'node:' || (p_partkey // 16) from part where p_partkey > 30 and p_partkey % 89 = 0)", every("select c, a from moved"))
    + "select root, count(*) as n, sum(distance)::bigint as total, sum(distance)::bigint as edges_of_paths from z group by root",
    "w56_stored_ontology": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + f"{_PART} {_IN}",
    "w57_system_tables": f"with {_CATALOGUE}, {_GEO} select 'catalogue' as ontology, r as relation, count(*) as n from cat group by 2 union all select 'geo', r, count(*) from geo group by 2 union all select 'bootstrap', 'SUBCLASS_OF', 1",
    "w58_layouts": f"with {_GEO} select layout, r as relation, count(*) as n from geo, (values ('shared'), ('per_ontology')) t(layout) group by 1, 2",
    "w59_sql_flag_and_path": f"select p_partkey, (split_part(p_name, ' ', 1) = 'red')::int as is_red, case when {_GEAR_NAME} then 2 else -1 end::int as distance, case when {_GEAR_NAME} then 'kind:gear/name:' || p_name || '/part:' || p_partkey else '' end as path from part where {_GEAR_NAME} or p_size > 48",
    "w60_disjoint": "select 'name:red gear' as child, 'kind:gear' as c1, 'look:red' as c2 from part where p_name = 'red gear' union select 'part:' || p_partkey, 'kind:gear', 'look:red' from part where p_name = 'red gear'",
    "w61_stream_windows": "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as hour, count(*) as n from events where event_type in ('click', 'view', 'purchase', 'signup') group by 1",
    "w62_stream_duplicates": "select event_type, count(*) as n from events group by 1",
    "w63_stream_nearest": rec(_ACTIVITY, below(isa("act"), "event")) + "select user_id, min(d)::int as distance from events join x on t = event_type group by 1",
    "w64_stream_pairs": "select a.user_id, count(*) as n from events a join events b on a.user_id = b.user_id and a.event_type in ('purchase', 'signup') and b.event_type = 'error' and b.ts between a.ts and a.ts + interval 1 hour group by 1",
    "w65_stream_index": "select event_type as term, count(*) as n from events group by 1",
    "w66_stream_closure": rec(_HEAP, "more as (select c, a from heap where split_part(c, ':', 2)::int <= 30 or split_part(c, ':', 2)::int % 29 <> 0 union select 'node:' || p_partkey, 'node:' || (p_partkey // 16) from part where p_partkey > 30 and p_partkey % 97 = 0)", every("select c, a from more")) + _COUNTS,
    "w67_client_walk": rec(_CATALOGUE, below(isa("cat"), "kind:gear")) + "select t as term from x",
    "w68_mapping_join": "select c_mktsegment, count(*) as n, 'type:' || t as kind from customer join (values ('BUILDING', 'LARGE'), ('AUTOMOBILE', 'STANDARD'), ('MACHINERY', 'MEDIUM'), ('HOUSEHOLD', 'SMALL'), ('FURNITURE', 'ECONOMY')) m(s, t) on s = c_mktsegment group by 1, 3",
    "w69_alias": _SUPPLY + "select t as child, d::int as distance from x",
    "w70_table_function": rec(_GEO, below(_PARTOF, "region:ASIA")) + "select t as child, d::int as distance from x",
    "w71_rel_clauses": "select * from (values (1, '!(A)', 'A', true), (2, 'A|B', 'A', false), (2, 'A|B', 'B', false)) t(clause, key, relation, negated)",
    "w72_equality_recall": f"select 0::bigint as n_found, count(*) filter (where {_GEAR_NAME}) as n_wanted, case when count(*) filter (where {_GEAR_NAME}) > 0 then 0.0::double else 1.0::double end as recall from part",
}
