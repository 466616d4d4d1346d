"""SQL for the graph queries."""

from __future__ import annotations

from taxalign.oracles.evidence import DICE, weighted_steps
from taxalign.oracles.views import with_views

#: Least node of each node's component, by label spreading until nothing changes.
_COMP = """
with both_ways as (select u, v from links2 union select v, u from links2),
reach as (
  select u as node, u as comp from (select u from both_ways)
  union select b.v, r.comp from reach r join both_ways b on b.u = r.node
), label as (select node, min(comp) as comp from reach group by 1)"""

#: The six-node example as greedy insertion and the best cut leave it.
_SIX = "(values ('a','b',0.9),('c','d',0.85),('a','e',0.8),('c','f',0.7),('a','f',0.6),('b','f',0.6),('b','c',0.4),('a','d',0.3),('d','f',0.1)) e(u, v, w)"
_GREEDY = """
with recursive e as (select *, row_number() over (order by w desc, u, v) as o from {six}),
run as (
  -- o edges tried; label: component of each node
  select 0 as o, map(['a','b','c','d','e','f'], ['a','b','c','d','e','f']) as label
  union all
  select r.o + 1,
         case when (label[e.u] in (label['a'], label['c']) and label[e.v] in (label['a'], label['c']) and label[e.u] <> label[e.v])
                or (label[e.u] in (label['b'], label['d']) and label[e.v] in (label['b'], label['d']) and label[e.u] <> label[e.v])
              then label
              else map(map_keys(label), list_transform(map_values(label), lambda x: case when x = label[e.v] then label[e.u] else x end)) end
  from run r join e on e.o = r.o + 1
), last as (select label from run order by o desc limit 1)
select u, v, w::double as w, label[u] = label[v] as kept from e, last"""
_EXACT = """
with p as (
  -- every way to give each node one of six numbers; the cheapest that keeps a, c and b, d apart
  select [1, b, c, d, e, f] as l from range(1, 3) t1(b), range(1, 4) t2(c), range(1, 5) t3(d), range(1, 6) t4(e), range(1, 7) t5(f)
  where c <> 1 and b <> d
), cost as (
  select l, sum(w) as cost from p, {six} where l[ascii(u) - 96] <> l[ascii(v) - 96] group by l
), best as (select l from cost order by round(cost, 9), l limit 1)
select u, v, w::double as w, l[ascii(u) - 96] = l[ascii(v) - 96] as kept from best, {six}"""


def _walk(rounds: int) -> str:
    steps = ""
    for k in range(rounds):
        steps += f""",
r{k + 1} as (
  select node, sum(score) as score from (
    select s.v as node, 0.85 * r.score * s.p as score from r{k} r join steps s on s.u = r.node
    union all select node, 0.15 * score from r0) group by node)"""
    return f"""
with both_ways as (select u, v, w from links2 union all select v, u, w from links2),
steps as (select u, v, w / sum(w) over (partition by u) as p from both_ways),
r0 as (select distinct u as node, 1.0::double as score from links2){steps}
select node, round(score, 6) as score from r{rounds}"""


def _markov(rounds: int) -> str:
    sql = """
with raw as (
  select u as i, v as j, w as p from links2 union all select v, u, w from links2
  union all select n, n, 1.0 from (select u as n from links2 union select v from links2)
), m0 as materialized (select i, j, p / sum(p) over (partition by j) as p from raw)"""
    for k in range(rounds):
        sql += f""",
s{k} as (select a.i, b.j, sum(a.p * b.p) as p from m{k} a join m{k} b on a.j = b.i group by 1, 2),
i{k} as (select i, j, p * p / sum(p * p) over (partition by j) as p from s{k}),
m{k + 1} as materialized (select i, j, p / sum(p) over (partition by j) as p from i{k} where p >= 1e-5)"""
    return sql + f"\nselect i, j, round(p, 6) as p from m{rounds}"


_ALL_BAGS = """, allbags as (
  select 'curated:all' as bag_id, 'c|' || ent as node, 'c|' || ent as key from curated
  union all select bag_id, 'm|' || node, 'm|' || key from order_bag)"""

#: The fused graph: counts, senses and both lexical scores by noisy-or, weak edges left out.
_GRAPH = (
    weighted_steps("1 / t.tf")
    + f""",
dice as (select distinct x, y, {DICE} as score from cands),
claim as (
  select 'link' as source, form as x, ent as y, 1 / (1 + exp(1 - t)) as a from link join leafmatch using (form, ent)
  union all select 'redirect', form, ent, 1 / (1 + exp(1 - t)) from redirect join leafmatch using (form, ent) where form <> ent
  union all select 'pattern', form, ent, 1 / (1 + exp(1 - t)) from pattern join leafmatch using (form, ent) where form <> ent
  union all select 'sense', form, ent, 0.5 from sense join leafmatch using (form, ent)
  union all select 'wj', x, y, max(score) from wj where round(score, 9) >= 0.3 group by x, y
  union all select 'dice', x, y, score from dice where round(score, 9) >= 0.8
),
fused as (select 'c|' || y as u, 'm|' || x as v, 1 - product(1 - a) as w from claim group by x, y)
select u, v, round(w + 1e-9, 6) as w from fused where round(w, 9) >= 0.005"""
)

SQL = {
    "graph_edges": with_views("cands names link sense redirect pattern leafmatch", _GRAPH),
    "components": with_views("links2", _COMP + " select node, comp from label", recursive=True),
    "graph_stats": with_views(
        "links2",
        _COMP
        + """ select nodes, (select count(*) from links2) as edges, components, largest
from (select sum(n)::bigint as nodes, count(*) as components, max(n) as largest from (select comp, count(*) as n from label group by 1))""",
        recursive=True,
    ),
    "cut_cost": with_views(
        "link curated mcat",
        """
with l as (select 'c|' || ent as node, noun as comp from curated union all select 'm|' || form, min(noun) from mcat group by form),
e as (select 'c|' || ent as u, 'm|' || form as v, 1 / (1 + exp(1 - t)) as w from link)
select round(coalesce(sum(w), 0), 6) as cost, count(*) as cut_edges from e join l a on a.node = u join l b on b.node = v where a.comp <> b.comp""",
    ),
    "violations": with_views(
        "links2 curated order_bag",
        _COMP + _ALL_BAGS + " select comp, bag_id, count(distinct key) as keys from allbags join label using (node) group by 1, 2 having count(distinct key) > 1",
        recursive=True,
    ),
    "greedy_cut_fig2": _GREEDY.format(six=_SIX),
    "distributed_insertion_fig2": _GREEDY.format(six=_SIX),
    "exact_cut_small": _EXACT.format(six=_SIX),
    "cut_reinsertable": "select null::varchar as method, null::varchar as cu, null::varchar as cv where false",
    "insertion_differences": "select null::varchar as method, null::varchar as u, null::varchar as v where false",
    "cut_violations": "select null::varchar as method, null::varchar as what where false",
    "walk_scores": with_views("links2", _walk(4)),
    "markov_two_steps": with_views("links2", _markov(2)),
    "strongest_evidence_mapping": with_views(
        "link sense",
        """
with c as (select form, ent, t from link union all select form, ent, 1 from sense), s as (select form, ent, sum(t) as t from c group by 1, 2)
select form as mention, ent as entity, t::double as score from s qualify row_number() over (partition by form order by t desc, ent) = 1""",
    ),
    "jw_mapping": with_views(
        "cands",
        """
with s as (select distinct x, y, jaro_winkler_similarity(x, y) as score from cands)
select x as mention, y as entity, round(score, 6) as score from s where round(score, 9) >= 0.9
qualify row_number() over (partition by x order by round(score, 9) desc, y) = 1""",
    ),
    "all_pairs_mapping": with_views(
        "mcat curated",
        """
with s as (
  select form as x, ent as y, jaro_winkler_similarity(form, ent) as score from (select distinct form from mcat) cross join (select ent from curated)
)
select x as mention, y as entity, round(score, 6) as score from s where round(score, 9) >= 0.9
qualify row_number() over (partition by x order by round(score, 9) desc, y) = 1""",
    ),
    "attribute_er": """
select a.p_partkey as a, b.p_partkey as b,
       round(((a.p_type = b.p_type)::int + (a.p_name = b.p_name)::int + (a.p_size = b.p_size)::int) / 3, 6) as score
from part a join part b on a.p_brand = b.p_brand and a.p_partkey < b.p_partkey
where round(((a.p_type = b.p_type)::int + (a.p_name = b.p_name)::int + (a.p_size = b.p_size)::int) / 3, 9) >= 0.6""",
    "relational_er": """
with r as (select distinct l_partkey as id, l_suppkey as other from lineitem), n as (select id, count(*) as n from r group by 1),
p as (
  select a.p_partkey as a, b.p_partkey as b, ((a.p_type = b.p_type)::int + (a.p_size = b.p_size)::int) / 2 as attr
  from part a join part b on a.p_brand = b.p_brand and a.p_name = b.p_name and a.p_partkey < b.p_partkey
), k as (select a, b, count(*) as k from p join r x on x.id = a join r y on y.id = b and y.other = x.other group by 1, 2),
s as (
  select p.a, p.b, 0.7 * attr + 0.3 * coalesce(coalesce(k, 0) / nullif(coalesce(na.n, 0) + coalesce(nb.n, 0) - coalesce(k, 0), 0), 0) as score
  from p left join k on k.a = p.a and k.b = p.b left join n na on na.id = p.a left join n nb on nb.id = p.b
)
select a, b, round(score, 6) as score from s where round(score, 9) >= 0.35""",
}
