"""SQL for the category queries."""

from __future__ import annotations

from taxalign.oracles.views import with_views

#: Scores of two sets from overlap o and sizes n1, n2.
_SCORE = {
    "jaccard": "o / (n1 + n2 - o)",
    "overlap": "o / least(n1, n2)",
    "containment": "o / n1",
    "dice": "2.0 * o / (n1 + n2)",
    "cosine": "o / sqrt(n1 * n2)",
}


def _overlaps(a: str, b: str) -> str:
    return f"""
with n1 as (select cat_id as c1, count(*)::double as n1 from {a} group by 1), n2 as (select cat_id as c2, count(*)::double as n2 from {b} group by 1),
ov as (select a.cat_id as c1, b.cat_id as c2, count(*) as o from {a} a join {b} b using (ent_id) group by 1, 2),
p as (select * from ov join n1 using (c1) join n2 using (c2))"""


def _joined(a: str, b: str, kind: str, t: float, where: str) -> str:
    score = "o::double" if kind == "overlap_count" else _SCORE[kind]
    return _overlaps(a, b) + f"\nselect c1, c2, o as ovl, round({score}, 6) as score from p where round({score}, 9) >= {t} and {where}"


_COSINE = """
with na as (select cat_id, sqrt(sum(f * f)) as n from va group by 1), nb as (select cat_id, sqrt(sum(f * f)) as n from vb group by 1),
dots as (select va.cat_id as c1, vb.cat_id as c2, sum(va.f * vb.f) as dot from va join vb using (attr) group by 1, 2),
cos as (select c1, c2, dot / (na.n * nb.n) as fa from dots join na on na.cat_id = c1 join nb on nb.cat_id = c2)"""

_MOMENTS = """
with dots as (select va.cat_id as c1, vb.cat_id as c2, sum(va.f * vb.f) as dot from va join vb using (attr) group by 1, 2),
n as (select count(distinct cat_id) as n from vb),
m as (
  select c.c1, coalesce(sum(dot), 0) / any_value(n) as mean,
         coalesce(sum(dot * dot), 0) / any_value(n) - (coalesce(sum(dot), 0) / any_value(n)) ** 2 as var
  from (select distinct cat_id as c1 from va) c cross join n left join dots using (c1) group by 1)"""

_SIM = (
    _COSINE
    + """,
lang as (select distinct split_part(cat_id, '/', 1) as cat_id, ent_id from docmem),
n1 as (select cat_id as c1, count(*)::double as n1 from lang group by 1), n2 as (select cat_id as c2, count(*)::double as n2 from docmem group by 1),
ov as (select a.cat_id as c1, b.cat_id as c2, count(*) as o from lang a join docmem b using (ent_id) group by 1, 2),
fe as (select c1, c2, o, o / (n1 + n2 - o) as fe from ov join n1 using (c1) join n2 using (c2)),
sim as (
  select c1, c2, coalesce(o, 0) as ovl, coalesce(fe, 0) as fe, coalesce(fa, 0) as fa, 0.2 * coalesce(fe, 0) + 0.8 * coalesce(fa, 0) as sim
  from fe full join cos using (c1, c2))"""
)

SQL = {
    "element_jaccard": with_views("docmem", _overlaps("docmem", "docmem") + " select c1, c2, o as ovl, round(o / (n1 + n2 - o), 6) as fe from p where c1 < c2"),
    "element_overlap_coeff": with_views("sold bought", _overlaps("sold", "bought") + " select c1, c2, o as ovl, round(o / least(n1, n2), 6) as fe from p"),
    "element_kinds": with_views(
        "docmem",
        _overlaps("docmem", "docmem")
        + " union all ".join(f" select '{k}' as kind, c1, c2, o as ovl, round({_SCORE[k]}, 6) as fe from p where c1 < c2" for k in ("containment", "dice", "cosine")),
    ),
    "attribute_vectors": with_views("vb", "select cat_id, attr, round(f, 6) as f from vb"),
    "attribute_cosine": with_views("va vb", _COSINE + " select c1, c2, round(fa, 6) as fa from cos"),
    "attribute_kl": with_views(
        "vs vb",
        """
with p as (select cat_id as c1, attr, f / sum(f) over (partition by cat_id) as p from vs),
q as (select cat_id as c2, attr, f / sum(f) over (partition by cat_id) as q from vb),
pairs as (select c1, c2 from p join q using (attr) group by 1, 2),
u as (
  select c1, c2, attr, sum(p) as p, sum(q) as q from (
    select c1, c2, attr, p, 0.0 as q from pairs join p using (c1)
    union all select c1, c2, attr, 0.0, q from pairs join q using (c2)) group by all
), z as (select c1, c2, 1 + 0.001 * count(*) as z from u group by 1, 2),
k as (select c1, c2, sum((p + 0.001) / z * ln((p + 0.001) / (q + 0.001))) as kl from u join z using (c1, c2) group by 1, 2)
select c1, c2, round(kl, 5) as kl, round(exp(-kl), 5) as fa from k""",
    ),
    "dot_products": with_views("va vb", "select va.cat_id as c1, vb.cat_id as c2, round(sum(va.f * vb.f), 6) as dot from va join vb using (attr) group by 1, 2"),
    "dot_moments": with_views("va vb", _MOMENTS + " select c1, round(mean, 4) as mean, round(var, 3) as var from m"),
    "ig_fit": with_views(
        "va vb",
        _MOMENTS
        + """, f as (select c1, mean, case when mean > 0 and var > 1e-15 then mean ** 3 / var end as shape from m)
select c1, round(mean, 4) as mean, round(shape, 3) as shape,
       round(mean * (sqrt(1 + (1.5 * mean / shape) ** 2) - 1.5 * mean / shape), 4) as mode from f""",
    ),
    "inverted_index": with_views(
        "vb",
        """
with nb as (select cat_id, sqrt(sum(f * f)) as n from vb group by 1)
select attr, count(*) as n, round(max(f / nb.n), 6) as top, round(sum(f / nb.n), 6) as total from vb join nb using (cat_id) group by attr""",
    ),
    "index_lookup": with_views("va vb", _COSINE + " select c1, c2, round(fa, 6) as fa from cos where round(fa, 9) >= 0.3"),
    "index_lookup_top": with_views(
        "va vb",
        _COSINE + " select c1, c2, round(fa, 6) as fa from cos where round(fa, 9) >= 0.1 qualify row_number() over (partition by c1 order by round(fa, 9) desc, c2) <= 3",
    ),
    "naive_all_pairs": with_views(
        "va vb",
        _COSINE
        + """ select a.c1, b.c2, round(coalesce(fa, 0), 6) as fa from (select distinct cat_id as c1 from va) a
cross join (select distinct cat_id as c2 from vb) b left join cos using (c1, c2)""",
    ),
    "prefix_join_jaccard": with_views("sold bought", _joined("sold", "bought", "jaccard", 0.05, "true")),
    "prefix_join_overlap": with_views("sold bought", _joined("sold", "bought", "overlap_count", 25, "true")),
    "prefix_join_cosine": with_views("docmem", _joined("docmem", "docmem", "cosine", 0.05, "c1 <> c2")),
    "prefix_join_dice": with_views("docmem", _joined("docmem", "docmem", "dice", 0.05, "c1 <> c2")),
    "self_set_join": with_views("docmem", _joined("docmem", "docmem", "jaccard", 0.02, "c1 < c2")),
    "category_sim": with_views("docmem va vb", _SIM + " select c1, c2, ovl, round(fe, 6) as fe, round(fa, 6) as fa, round(sim, 6) as sim from sim"),
    "similarity_separation": with_views(
        "docmem va vb",
        _SIM
        + """, pairs as (select *, c1 = string_split(c2, '/')[1] as ok from sim),
long as (
  select 'fe' as half, ok, fe as x from pairs union all select 'fa', ok, fa from pairs union all select 'sim', ok, sim from pairs
), top as (select half, max(round(x, 9)) as t from long where not ok group by 1)
select half, round(avg(x) filter (ok), 6) as right_avg, round(avg(x) filter (not ok), 6) as wrong_avg,
       count(*) filter (ok) as right_pairs, count(*) filter (ok and round(x, 9) > t) as right_above_all_wrong
from long join top using (half) group by half""",
    ),
    "best_match_topk": with_views(
        "docmem va vb",
        _SIM + """ select c1, c2, round(sim, 6) as sim, row_number() over (partition by c1 order by round(sim, 9) desc, c2)::int as rank from sim
qualify row_number() over (partition by c1 order by round(sim, 9) desc, c2) <= 3""",
    ),
    "candidate_pairs": with_views(
        "docmem va vb", _SIM + " select c1, c2, ovl, round(fe, 6) as fe, round(fa, 6) as fa, round(sim, 6) as sim from sim where round(sim, 9) > 0.2"
    ),
    "hierarchy_closure": with_views(
        "isa",
        """
with up as (
  select side, child_cat as descendant, parent_cat as ancestor, 1 as depth from isa
  union all select up.side, descendant, parent_cat, depth + 1 from up join isa on isa.side = up.side and isa.child_cat = up.ancestor where depth < 10
)
select side, descendant, ancestor, min(depth)::int as depth from up group by 1, 2, 3""",
        recursive=True,
    ),
    "rule_filter": with_views(
        "curated",
        """
with p as (
  select distinct 'noun/' || a.noun as c1, 'name/' || b.name as c2, a.noun as n1, b.noun as n2 from curated a, curated b where a.noun <> b.noun
)
select c1, c2 from p where not ((n1 = 'ring' and n2 = 'rod') or (n1 = 'rod' and n2 = 'ring'))""",
    ),
    "refine_round": with_views(
        "member link sense",
        """
with c as (select cat_id as c1, ent_id from member where side = 'curated' and cat_id like 'noun/%'),
h as (select cat_id as c2, ent_id from member where side = 'harvested' and cat_id like 'noun/%'),
told as (select form, ent, sum(t) as t from (select form, ent, t from link union all select form, ent, 1 from sense) group by 1, 2),
best as (select form as mention, ent as entity from told qualify row_number() over (partition by form order by t desc, ent) = 1),
r as (select distinct c2, coalesce(entity, ent_id) as ent_id from h left join best on mention = ent_id),
nc as (select c1, count(*) as n from c group by 1), nh as (select c2, count(*) as n from h group by 1), nr as (select c2, count(*) as n from r group by 1),
b as (select c1, c2, count(*) as o from c join h using (ent_id) group by 1, 2), a as (select c1, c2, count(*) as o from c join r using (ent_id) group by 1, 2)
select c1, c2, b.o as ovl_before, a.o as ovl_after, round(b.o / (nc.n + nh.n - b.o), 6) as fe_before, round(a.o / (nc.n + nr.n - a.o), 6) as fe_after
from b join a using (c1, c2) join nc using (c1) join nh using (c2) join nr using (c2)""",
    ),
    "matched_categories": with_views(
        "mention_row curated mcat",
        """
with a as (
  select distinct noun || '/' || brand as c, unnest(['type ' || type, 'name ' || name, 'noun ' || noun, 'brand ' || brand]) as attr from curated
), rows as (
  select noun || '/' || brand as c, l_orderkey || '/' || v || '/' || l_suppkey || '/' || l_partkey as i, type, name, noun, brand from mention_row
), n as (select c, count(distinct i) as n from rows group by 1),
b as (
  select c, attr, count(distinct i) / any_value(n) as f
  from (select c, i, unnest(['type ' || type, 'name ' || name, 'noun ' || noun, 'brand ' || brand]) as attr from rows) join n using (c) group by all
), na as (select c, sqrt(count(*)) as n from a group by 1), nb as (select c, sqrt(sum(f * f)) as n from b group by 1),
d as (select c, sum(f) as dot from a join b using (c, attr) group by 1),
x as (select distinct noun || '/' || brand as c, ent as e from curated), y as (select distinct noun || '/' || brand as c, form as e from mcat),
nx as (select c, count(*) as n from x group by 1), ny as (select c, count(*) as n from y group by 1),
o as (select c, count(*) as o from x join y using (c, e) group by 1),
s as (
  select c, coalesce(o, 0) as o, coalesce(o / (nx.n + ny.n - o), 0) as fe, dot / (na.n * nb.n) as fa, dot
  from d join na using (c) join nb using (c) join nx using (c) join ny using (c) left join o using (c)
)
select c as c1, c as c2, o as ovl, round(fe, 6) as fe, round(fa, 6) as fa, round(0.2 * fe + 0.8 * fa, 6) as sim, round(dot, 6) as dot from s""",
    ),
}
