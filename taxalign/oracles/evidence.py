"""SQL for the evidence queries."""

from __future__ import annotations

from taxalign.oracles.views import with_views

_NORM = "trim(regexp_replace(regexp_replace(lower({0}), '[^\\p{{L}}\\p{{N}}# ]', ' ', 'g'), ' +', ' ', 'g'))"
_TOK = "list_distinct(list_filter(string_split(" + _NORM + ", ' '), lambda t: t <> ''))"
_BIG = "list_distinct(list_transform(range(1, length(" + _NORM + ")), lambda i: substr(" + _NORM + ", i, 2)))"
_LINK = r"""<a href="/([^"]*)">([^<]*)</a>"""


def weighted_steps(weight: str) -> str:
    """Steps that end in ``wj(cat, x, y, score)``, behind the views cands and names."""
    return f"""
with tok as (select cat, name, unnest({_TOK.format("name")}) as tok from names),
tf as (select cat, tok, count(*) as tf from tok group by all),
top as (select cat, max(tf) as n from tf group by 1),
w as (select t.cat, t.tok, ({weight})::double as w from tf t join top using (cat)),
bag as (select tok.cat, tok.name, tok.tok, w.w from tok join w on tok.cat = w.cat and tok.tok = w.tok),
total as (select cat, name, sum(w) as s from bag group by all),
shared as (
  select c.cat, c.x, c.y, sum(a.w) as s
  from cands c join bag a on a.cat = c.cat and a.name = c.x join bag b on b.cat = c.cat and b.name = c.y and b.tok = a.tok
  group by all
),
wj as (
  select c.cat, c.x, c.y, least(coalesce(s.s, 0) / (tx.s + ty.s - coalesce(s.s, 0)), 1.0) as score
  from cands c join total tx on tx.cat = c.cat and tx.name = c.x join total ty on ty.cat = c.cat and ty.name = c.y
  left join shared s on s.cat = c.cat and s.x = c.x and s.y = c.y
)"""


def _weighted(weight: str) -> str:
    return with_views("cands names", weighted_steps(weight) + " select cat, x, y, round(score + 1e-9, 6) as score from wj")


DICE = f"2 * len(list_intersect({_BIG.format('x')}, {_BIG.format('y')})) / (len({_BIG.format('x')}) + len({_BIG.format('y')}))"


_BAG = """
select '{0}:' || bag_id as bag_id, '{0}' as source, false as clean, node, node as key
from rows where bag_id in (select bag_id from rows group by 1 having count(*) > 1)
"""

SQL = {
    "taxonomy_stats": with_views(
        "member isa",
        """
select m.side, categories, entities, memberships, parents from (
  select side, count(distinct cat_id) as categories, count(distinct ent_id) as entities, count(*) as memberships from member group by 1) m
left join (select side, max(k) as parents from (select side, child_cat, count(distinct parent_cat) as k from isa group by 1, 2) group by 1) p
using (side)""",
    ),
    "evidence_counts": with_views(
        "link sense curated_bag order_bag redirect pattern catalog",
        f"""
with raw as (
  select unnest(regexp_extract_all(html, '{_LINK}', 2)) as x, unnest(regexp_extract_all(html, '{_LINK}', 1)) as y from pages
), page as (select x, y, count(*) as t from raw where x <> '' and y <> '' and x <> y group by all)
select 'claim' as kind, 'link' as source, count(*) as n, sum(t)::bigint as total from link
union all select 'claim', 'disambiguation', count(*), count(*) from sense
union all select 'claim', 'redirect', count(*), sum(t)::bigint from redirect where form <> ent having count(*) > 0
union all select 'claim', 'pattern', count(*), sum(t)::bigint from pattern where form <> ent having count(*) > 0
union all select 'bag', 'enumeration', count(distinct id), count(*) from catalog where id in (select id from catalog group by 1 having count(*) > 1)
union all select 'bag', 'table', count(distinct id), count(*) from catalog where id in (select id from catalog group by 1 having count(*) > 1)
union all select 'bag', 'list', count(distinct noun), count(*) from curated where noun in (select noun from curated group by 1 having count(*) > 1)
union all select 'claim', 'page_link', count(*), sum(t)::bigint from page having count(*) > 0
union all select 'bag', 'curated', count(distinct bag_id), count(*) from curated_bag
union all select 'bag', 'order', count(distinct bag_id), count(*) from order_bag""",
    ),
    "link_claims": with_views("link", "select 'link' as source, form as x, ent as y, t from link"),
    "page_link_claims": f"""
with raw as (
  select unnest(regexp_extract_all(html, '{_LINK}', 2)) as surface, unnest(regexp_extract_all(html, '{_LINK}', 1)) as target from pages
)
select surface, target, count(*) as t, round(1 / (1 + exp(1 - count(*))), 6) as w from raw group by all""",
    "redirect_claims": with_views("redirect", "select 'redirect' as source, form as x, ent as y, t from redirect where form <> ent"),
    "pattern_claims": with_views("pattern", "select 'pattern' as source, form as x, ent as y, t from pattern where form <> ent"),
    "disambiguation_claims": with_views("sense", "select 'disambiguation' as source, form as x, ent as y, count(*) as t from sense where form <> ent group by all"),
    "pattern_claims_cue": """
with raw as (
  select unnest(regexp_extract_all(text, '([A-Za-z]+) is ([A-Za-z]+)', 1)) as x, unnest(regexp_extract_all(text, '([A-Za-z]+) is ([A-Za-z]+)', 2)) as y
  from documents
)
select 'pattern' as source, x, y, count(*) as t from raw where x <> y group by all""",
    "name_tokens": with_views("curated", f"select ent, {_NORM.format('ent')} as norm, unnest({_TOK.format('ent')}) as tok from curated"),
    "token_jaccard_pairs": with_views(
        "cands",
        f"""
select x, y, round(len(list_intersect({_TOK.format('x')}, {_TOK.format('y')}))
  / len(list_distinct(list_concat({_TOK.format('x')}, {_TOK.format('y')}))), 6) as score from cands""",
    ),
    "bigram_dice_pairs": with_views(
        "cands",
        f"select x, y, round({DICE}, 6) as score from cands",
    ),
    "weighted_jaccard_pairs": _weighted("1 / t.tf"),
    "weighted_jaccard_idf": _weighted("ln(1 + top.n / t.tf)"),
    "weighted_jaccard_join": _weighted("1 / t.tf") + " where round(score, 9) >= 0.3",
    "bigram_dice_join": with_views("cands", f"with s as (select distinct x, y, {DICE} as score from cands) select x, y, round(score, 6) as score from s where round(score, 9) >= 0.8"),
    "lexical_block_candidates": with_views(
        "mcat curated",
        f"""
with l as (select cat, x, unnest({_TOK.format('x')}) as tok from (select distinct noun as cat, form as x from mcat)),
r as (select noun as cat, ent as y, unnest({_TOK.format('ent')}) as tok from curated),
rare as (select cat, tok from (select cat, tok from l union all select cat, tok from r) group by all having count(*) <= 40)
select distinct l.cat, l.x, r.y from l join rare using (cat, tok) join r using (cat, tok)""",
    ),
    "jaro_winkler_pairs": with_views("cands", "select x, y, round(jaro_winkler_similarity(x, y), 6) as score from cands"),
    "count_weights": with_views("link", "select t, count(*) as n, round(1 / (1 + exp(1 - t)), 6) as w from link group by t"),
    "noisy_or_edges": with_views(
        "scored",
        "select least('m|' || x, 'c|' || y) as u, greatest('m|' || x, 'c|' || y) as v, round(1 - product(1 - a), 6) as w from scored group by all",
    ),
    "weak_edge_filter": with_views(
        "link", "select 'c|' || ent as u, 'm|' || form as v, round(1 / (1 + exp(1 - t)), 6) as w from link where round(1 / (1 + exp(1 - t)), 9) >= 0.6"
    ),
    "enumeration_bags": with_views("catalog", "with rows as (select id || '/0' as bag_id, ent as node from catalog)" + _BAG.format("enumeration")),
    "sentence_isa": with_views("catalog", "select ent as child, 'items' as parent, count(*) as t from catalog group by 1"),
    "titled_list_bags": with_views("curated", "with rows as (select noun as bag_id, ent as node from curated)" + _BAG.format("list")),
    "catalog_table_bags": with_views("catalog", "with rows as (select id as bag_id, ent as node from catalog)" + _BAG.format("table")),
    "run_bags": r"""
with runs as (
  select doc_id, generate_subscripts(r, 1) - 1 as nth, unnest(r) as run
  from (select doc_id, regexp_extract_all(text, '\w+(?:, \w+)+,? and \w+') as r from documents)
), rows as (
  select distinct doc_id || '/' || nth as bag_id, lower(unnest(string_split_regex(run, ',? and |, '))) as node from runs
)""" + _BAG.format("run"),
    "list_bags": r"""
with rows as (
  select distinct page_id as bag_id, lower(trim(regexp_replace(unnest(regexp_extract_all(html, '(?s)<li>(.*?)</li>', 1)), '<[^>]*>', '', 'g'))) as node from pages
)""" + _BAG.format("list"),
    "table_bags": r"""
with lines as (
  select doc_id, generate_subscripts(l, 1) - 1 as row, unnest(l) as line
  from (select doc_id, string_split(text, chr(10)) as l from documents where contains(text, ' | '))
), raw as (
  select doc_id, row, generate_subscripts(c, 1) - 1 as col, lower(trim(unnest(c))) as cell
  from (select doc_id, row, string_split(line, ' | ') as c from lines where contains(line, ' | '))
), cells as (select * from raw where cell <> ''),
share as (
  select doc_id, col, count(distinct cell) / count(*) as s, count(*) as n, avg(case when regexp_matches(cell, '[a-z]') then 1.0 else 0.0 end) as texty
  from cells group by all
), best as (
  select doc_id, col, row_number() over (partition by doc_id order by round(s, 9) desc, n desc, col) as r from share where texty >= 0.5
), rows as (select distinct doc_id as bag_id, cell as node from cells join best using (doc_id, col) where r = 1)""" + _BAG.format("table"),
    "order_bags": with_views("order_bag", "select * from order_bag"),
    "curated_bags": with_views("curated_bag", "select * from curated_bag"),
    "conflict_bags": """
with r as (select p_partkey::varchar as id, p_brand || '/' || p_name as k, p_size from part),
p as (select distinct a.id as a, b.id as b from r a join r b on a.k = b.k and a.id < b.id and a.p_size <> b.p_size)
select 'conflict:' || a || '~' || b as bag_id, 'conflict' as source, false as clean, unnest([a, b]) as node, unnest([a, b]) as key from p""",
    "bag_quality": with_views(
        "link order_bag",
        """
with l as (select form, ent from link where t >= 2),
e as (select distinct a.form as u, b.form as v from l a join l b on a.ent = b.ent and a.form < b.form),
p as (select sum(n * (n - 1) // 2)::bigint as pairs from (select bag_id, count(distinct key) as n from order_bag group by 1)),
c as (select count(*) as contradicted from e join order_bag a on a.node = e.u join order_bag b on b.node = e.v and a.bag_id = b.bag_id where a.key <> b.key)
select 'order' as source, pairs, contradicted, round(1 - contradicted / pairs, 6) as quality from p, c""",
    ),
    "clean_terminals": with_views(
        "curated_bag order_bag",
        """
select 'terminals' as kind, count(distinct node) as nodes, count(distinct (node, key)) as n from curated_bag
union all select 'dirty', count(distinct node), count(*) from order_bag""",
    ),
    "clean_test_witnesses": with_views(
        "link order_bag",
        """
with l as (select form, ent from link where t >= 2),
e as (select distinct a.form as u, b.form as v from l a join l b on a.ent = b.ent and a.form < b.form),
n as (select distinct node, key from order_bag)
select a.key as key1, b.key as key2, 0.75::double as w from e join n a on a.node = e.u join n b on b.node = e.v where a.key <> b.key""",
    ),
    "category_reject": with_views(
        "link leaf",
        """
select 'link' as source, form as x, ent as y, t from link
where exists (select 1 from leaf a join leaf b on a.cat_id = b.cat_id where a.ent_id = form and b.ent_id = ent)""",
    ),
    "category_reject_all": with_views(
        "link leaf",
        """
with e as (select form, ent, t, (select list(cat_id) from leaf where ent_id = form) as a, (select list(cat_id) from leaf where ent_id = ent) as b from link)
select 'link' as source, form as x, ent as y, t from e where len(a) > 0 and len(b) > 0 and list_sort(a) = list_sort(b)""",
    ),
}
