"""Common table expressions of the fixture views, for the other SQL."""

from __future__ import annotations

VIEWS = {
    "parts": """
  select p_partkey, lower(p_brand || ' ' || p_type || ' ' || p_name) as ent, lower(p_brand) as brand,
         lower(p_type) as type, lower(p_name) as name, lower(string_split(p_name, ' ')[-1]) as noun
  from part""",
    "curated": "select distinct ent, brand, type, name, noun from parts",
    "mention_row": """
  select l_orderkey, l_suppkey, l_partkey, ent, l_linenumber as v, l_discount, brand, type, name, noun,
         case l_linenumber
           when 1 then ent
           when 2 then type || ' ' || name || ' ' || brand
           when 3 then name || ' by ' || brand || ' ' || type
           when 4 then brand || ' ' || name
           when 5 then left(ent, length(ent) - 2) || right(ent, 1)
           when 6 then 'sku ' || left(md5(ent), 6)
           else 'the ' || ent || ' line' end as form
  from lineitem join parts on l_partkey = p_partkey""",
    "gold": "select distinct form as mention, ent as entity from mention_row",
    "link": """
  select m.form, case when m.l_discount >= 0.095 then coalesce(n.ent, m.ent) else m.ent end as ent, count(*) as t
  from mention_row m left join parts n on n.p_partkey = m.l_partkey + 1
  where m.v in (2, 3, 6) group by 1, 2""",
    "sense": """
  select f.form, c.ent from (select distinct form, brand, name from mention_row where v = 4) f
  join curated c on f.brand = c.brand and f.name = c.name""",
    "redirect": "select form, ent, count(*) as t from mention_row where v = 5 and l_discount >= 0.05 group by all",
    "pattern": """
  select form, ent, count(*) as t from mention_row m join lineitem l on l.l_orderkey = m.l_orderkey and l.l_linenumber = m.v
  where v in (3, 6) and l_quantity >= 25 group by all""",
    "leaf": """
  select noun || '/' || brand as cat_id, form as ent_id from mcat union select noun || '/' || brand, ent from curated""",
    "leafmatch": """
  -- claims whose ends lie in one finest category
  select distinct m.form, c.ent from mcat m join curated c on m.noun = c.noun and m.brand = c.brand""",
    "catalog": "select distinct l_suppkey as id, ent from lineitem join parts on l_partkey = p_partkey",
    "mcat": "select distinct form, noun, brand from mention_row",
    "member": """
  select 'curated' as side, 'type/' || type as cat_id, ent as ent_id from curated
  union select 'curated', 'noun/' || noun, ent from curated
  union select 'curated', 'brand/' || brand, ent from curated
  union select 'harvested', 'noun/' || noun, form from mention_row
  union select 'harvested', 'name/' || name, form from mention_row
  union select 'harvested', 'brand/' || brand, form from mention_row
  union select 'harvested', 'supplier/' || l_suppkey, form from mention_row""",
    "isa": """
  select 'curated' as side, 'nation/' || n_name as child_cat, 'region/' || r_name as parent_cat
  from nation join region on n_regionkey = r_regionkey
  union select 'curated', 'region/' || r_name, 'root' from region
  union select 'harvested', 'name/' || name, 'noun/' || noun from curated
  union select 'harvested', 'noun/' || noun, 'root' from curated""",
    "cands": """
  select m.noun || '/' || m.brand as cat, m.form as x, c.ent as y
  from mcat m join curated c on m.noun = c.noun and m.brand = c.brand""",
    "names": """
  select distinct noun || '/' || brand as cat, form as name from mcat
  union select noun || '/' || brand, ent from curated""",
    "order_bag": """
  select 'order:' || l_orderkey as bag_id, 'order' as source, false as clean, form as node, form as key
  from (select distinct l_orderkey, form from mention_row)
  where l_orderkey in (select l_orderkey from mention_row group by 1 having count(distinct form) > 1)""",
    "curated_bag": """
  select 'curated:' || cat_id as bag_id, 'curated' as source, true as clean, ent_id as node, ent_id as key
  from member where side = 'curated'
    and cat_id in (select cat_id from member where side = 'curated' group by 1 having count(*) > 1)""",
    "scored": """
  select 'link' as source, form as x, ent as y, 1 / (1 + exp(1 - t)) as a from link
  union all select 'disambiguation', form, ent, 0.5 from sense""",
    "links2": """
  select 'c|' || ent as u, 'm|' || form as v, 1 - (1 - 1 / (1 + exp(1 - t))) as w from link where t >= 2""",
    "docmem": """
  select distinct lang || '/' || source as cat_id, l as ent_id
  from (select lang, source, unnest(string_split(text, chr(10))) as l from documents) where length(l) >= 20""",
    "doctab": """
  select distinct lang || '/' || source as cat_id, doc_id as instance,
         unnest(list_distinct(regexp_extract_all(lower(text), '[a-z]{4,}'))) as attr from documents""",
    "curtab": """
  select distinct lang as cat_id, doc_id as instance,
         unnest(list_distinct(regexp_extract_all(lower(text), '[a-z]{4,}'))) as attr
  from documents where doc_id in (select doc_id from labels where quality = 1)""",
    "vb": """
  select cat_id, attr, count(*) / any_value(n) as f
  from doctab join (select cat_id, count(distinct instance) as n from doctab group by 1) using (cat_id) group by 1, 2""",
    "va": "select cat_id, attr, 1.0::double as f from curtab group by 1, 2",
    "vs": """
  select cat_id, attr, count(*) / any_value(n) as f
  from curtab join (select cat_id, count(distinct instance) as n from curtab group by 1) using (cat_id) group by 1, 2""",
    "sold": "select distinct l_suppkey as cat_id, l_partkey as ent_id from lineitem",
    "bought": "select distinct o_custkey as cat_id, l_partkey as ent_id from lineitem join orders on l_orderkey = o_orderkey",
    "claims": """
  select event_id, ts, event_type as source, 'u' || user_id as x, 'k' || (props ->> '$.k') as y from events""",
}
_NEEDS = {
    "leaf": ["mcat", "curated"], "redirect": ["mention_row"], "pattern": ["mention_row"], "leafmatch": ["mcat", "curated"], "catalog": ["parts"],
    "curated": ["parts"], "mention_row": ["parts"], "gold": ["mention_row"], "link": ["mention_row"], "sense": ["mention_row", "curated"],
    "mcat": ["mention_row"], "member": ["curated", "mention_row"], "isa": ["curated"], "cands": ["mcat", "curated"], "names": ["mcat", "curated"],
    "order_bag": ["mention_row"], "curated_bag": ["member"], "scored": ["link", "sense"], "links2": ["link"], "vb": ["doctab"], "va": ["curtab"], "vs": ["curtab"],
}


def with_views(names: str, body: str, recursive: bool = False) -> str:
    """``body`` behind the views it names and all that these need."""
    found: list[str] = []

    def add(name: str) -> None:
        for other in _NEEDS.get(name, []):
            add(other)
        if name not in found:
            found.append(name)

    for name in names.split():
        add(name)
    # a view used in several places is computed once
    heads = [f"{n} as materialized ({VIEWS[n]}\n)" for n in found]
    body = body.strip()
    if body.lower().startswith("with "):
        heads.append(body[5:])
        return ("with recursive " if recursive else "with ") + ",\n".join(heads)
    return ("with recursive " if recursive else "with ") + ",\n".join(heads) + "\n" + body
