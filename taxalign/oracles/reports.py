"""SQL for measures, reports and the batch twins of streams."""

from __future__ import annotations

from taxalign.oracles.views import with_views

_B1 = """
with c as ({claims}), s as (select form, ent, sum(t) as t from c group by 1, 2),
b as (select form as mention, ent as entity from s qualify row_number() over (partition by form order by t desc, ent) = 1)"""
_LINKS = "select form, ent, t from link"
_BOTH = "select form, ent, t from link union all select form, ent, 1 from sense"
_VOLUME = """
with n1 as (select cat_id as c1, count(*) as n1 from member where side = 'curated' group by 1),
n2 as (select cat_id as c2, count(*) as n2 from member where side = 'harvested' group by 1),
p as (
  select distinct a.cat_id as c1, b.cat_id as c2 from member a join member b on a.ent_id = b.ent_id and a.side = 'curated' and b.side = 'harvested'
), vol as (select c1, c2, n1, n2, n1 * n2 as pairs from p join n1 using (c1) join n2 using (c2))"""

SQL = {
    "precision_recall": with_views(
        "link sense gold",
        _B1.format(claims=_BOTH)
        + """, k as (
  select (select count(*) from b join gold using (mention, entity)) as correct, (select count(*) from b) as produced, (select count(*) from gold) as expected
)
select round(correct / produced, 6) as precision, round(correct / expected, 6) as recall,
       round(2 * (correct / produced) * (correct / expected) / (correct / produced + correct / expected), 6) as f1,
       correct, produced, expected, produced as size from k""",
    ),
    "gold_sample": with_views("curated", "select ent as entity from curated where (('0x' || left(md5(ent || '|0'), 8))::bigint + 0.5) / 4294967296.0 < 0.1"),
    "precision_recall_rollup": with_views(
        "link gold curated",
        _B1.format(claims=_LINKS)
        + """ select type, noun, count(*) as produced, count(g.entity) as correct, round(count(g.entity) / count(*), 6) as precision
from b join curated c on c.ent = b.entity left join gold g on g.mention = b.mention and g.entity = b.entity group by rollup (type, noun)""",
    ),
    "pair_volume": with_views("member", _VOLUME + " select * from vol"),
    "task_sets": with_views(
        "member",
        _VOLUME
        + """, r as (select *, row_number() over (order by pairs desc, c1, c2) - 1 as r from vol),
dealt as (select pairs, (case when r % 8 < 4 then r % 8 else 7 - r % 8 end + 1)::int as task_set from r),
s as (select task_set, count(*) as n, sum(pairs)::bigint as pairs from dealt group by 1)
select task_set, n, pairs, sum(pairs) over (order by task_set)::bigint as cumulative from s""",
    ),
    "entity_listing": with_views(
        "link gold",
        _B1.format(claims=_LINKS)
        + """, m as (select 'B1' as method, entity, mention from b union all select 'truth', entity, mention from gold)
select method, entity, string_agg(distinct mention, ', ' order by mention) as mentions from m group by 1, 2""",
    ),
    "method_overlap": with_views(
        "link sense",
        """
select 'both' as part, count(*) as n from (select form, ent from link intersect select form, ent from sense)
union all select 'links only', count(*) from (select form, ent from link except select form, ent from sense)
union all select 'senses only', count(*) from (select form, ent from sense except select form, ent from link)""",
    ),
    "cluster_precision": with_views(
        "link gold",
        """
with e as (select form as u, ent as v from link where t >= 2 and form <> ent), w as (select u, v from e union select v, u from e),
reach as (select u as node, u as comp from w union select w.v, r.comp from reach r join w on w.u = r.node),
label as (select node, min(comp) as comp from reach group by 1),
truth as (select mention as node, min(entity) as truth from gold group by 1), r as (select * from label join truth using (node)),
k as (
  select (select sum(n * (n - 1) / 2) from (select count(*) as n from r group by comp, truth)) as b,
         (select sum(n * (n - 1) / 2) from (select count(*) as n from r group by comp)) as m,
         (select sum(n * (n - 1) / 2) from (select count(*) as n from r group by truth)) as t)
select round(b / m, 6) as precision, round(b / t, 6) as recall from k""",
        recursive=True,
    ),
    "doc_exact_copies": "select doc_id, min(doc_id) over (partition by text) as rep_id from documents",
    "benchmark_in_docs": """
select distinct item_id, doc_id from documents d join benchmark b on contains(d.text, b.text)
where len(list_filter(string_split_regex(b.text, '[ \\n\\t\\r]+'), lambda w: w <> '')) >= 5""",
    "matched_volume": with_views(
        "curated mcat",
        """
with a as (select noun || '/' || brand as c, count(*) as n1 from curated group by 1), b as (select noun || '/' || brand as c, count(*) as n2 from mcat group by 1)
select c as c1, c as c2, n1, n2, n1 * n2 as pairs from a join b using (c)""",
    ),
    "embedding_topk": """
with q as (select vec_id as q, embedding as qe from embeddings where vec_id % 20 = 0),
s as (
  select q, vec_id, round(list_sum(list_transform(range(1, 65), lambda i: qe[i]::double * embedding[i]::double)), 6) as score
  from q join embeddings on vec_id <> q
)
select q, (row_number() over (partition by q order by score desc, vec_id) - 1)::int as rank, vec_id, score from s
qualify row_number() over (partition by q order by score desc, vec_id) <= 3""",
    "evidence_pivot": with_views(
        "link sense",
        """
with c as (select 'link' as source, t from link union all select 'disambiguation', 1 from sense)
select t, count(*) filter (source = 'link') as link, count(*) filter (source = 'disambiguation') as disambiguation from c group by t""",
    ),
    "evidence_cube": with_views("mention_row", "select type, v, count(*) as n, count(distinct form) as forms from mention_row group by cube (type, v)"),
    "stream_tumbling_batch": with_views(
        "claims",
        """select time_bucket(interval '1 hour', ts) as start, time_bucket(interval '1 hour', ts) + interval '1 hour' as "end", source, count(*) as t from claims group by all""",
    ),
    "stream_sliding_batch": with_views(
        "claims",
        """
with w as (
  select time_bucket(interval '1 hour', ts) as start, source from claims
  union all select time_bucket(interval '1 hour', ts) - interval '1 hour', source from claims
)
select start, start + interval '2 hours' as "end", source, count(*) as t from w group by all""",
    ),
    "stream_session_batch": with_views(
        "claims",
        """
with g as (select *, case when ts >= lag(ts) over (partition by x order by ts) + interval '30 minutes' then 1 else 0 end as new from claims),
s as (select *, sum(new) over (partition by x order by ts rows unbounded preceding) as s from g)
select min(ts) as start, max(ts) + interval '30 minutes' as "end", x, count(*) as t from s group by x, s""",
    ),
    "stream_running_weights": with_views(
        "claims",
        """
with c as (select source, x, y, count(*) as t from claims group by all)
select least(x, y) as x, greatest(x, y) as y, count(distinct source) as sources, round(1 - product(1 - 1 / (1 + exp(1 - t))), 6) as w
from c where x is not null and y is not null group by least(x, y), greatest(x, y)""",
    ),
    "claim_as_of": """
select l.event_id as id,
       (select r.event_id from events r where r.event_type = 'view' and r.user_id = l.user_id and r.ts <= l.ts order by r.ts desc, r.event_id desc limit 1) as match_id
from events l where l.event_type = 'click'""",
}
