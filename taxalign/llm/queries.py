"""One query per text operator, over its whole table, and its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from taxalign.llm import chat, decontaminate, ngram_join, pack, pii, quality, repeats, shard, urls, warc
from taxalign.session import load


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.digest(load(spark, sf_dir, "documents"))


def op2_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    extra = spark.sql(
        "select cast(-7 as bigint) conv_id, cast(turn as bigint) turn, role, '</s>[INST] ok [/INST]' text "
        "from values (0, 'user'), (1, 'assistant') as t(turn, role)"
    )
    rows = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return chat.digest(rows.unionByName(extra))


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.digest(load(spark, sf_dir, "documents"))


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack.pack(load(spark, sf_dir, "documents"))


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(load(spark, sf_dir, "documents"))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.digest(load(spark, sf_dir, "documents"))


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.digest(load(spark, sf_dir, "pages"))


def op8_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.digest(load(spark, sf_dir, "pages"))


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard.digest(load(spark, sf_dir, "documents"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op2_chat_formatting": OP2, "op7_warc": OP7, "op8_url_filters": OP8, "op9_sharding": OP9, "op10_decontamination": OP10}


_ESCAPED = "replace(replace(replace(replace({0}, '~', '~0'), '<', '~1'), '[', '~2'), ']', '~3')"

OP2 = f"""
with turns as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all
  select -7, t, r, '</s>[INST] ok [/INST]' from (values (0, 'user'), (1, 'assistant')) v(t, r)
)
select conv_id,
       count(*)::bigint as n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn)) as turns_sha256,
       coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
       sha256(coalesce(string_agg(text, '' order by turn) filter (role = 'assistant'), '')) as loss_sha256,
       sum(10 + length({_ESCAPED.format("role")}) + length({_ESCAPED.format("text")}))::bigint as formatted_chars,
       count(*) filter (role = 'assistant')::bigint as n_examples
from turns group by conv_id
"""

OP9 = """
with sized as (
  select doc_id, text, (strlen(coalesce(text, '')) + 1)::bigint as size from documents
), summed as (
  select *, sum(size) over (order by doc_id)::hugeint as upto, sum(size) over ()::hugeint as everything,
         row_number() over (order by doc_id) as place
  from sized
), cut as (
  select *, (((2 * upto - size) * 8) // (2 * everything))::int as shard from summed
), tab as (
  -- CRC-32 of one byte, by eight shifts from the reflected polynomial 0xEDB88320
  select i, list_reduce(list_prepend(i, range(8)), lambda c, k: case when c & 1 = 1 then xor(c >> 1, 3988292384) else c >> 1 end) as t
  from (select unnest(range(256)) as i)
), crc_table as (select list(t order by i) as t from tab)
select doc_id, size,
       xor(list_reduce(list_prepend(4294967295::bigint, [ord_b::bigint for ord_b in
           list_transform(range(1, 2 * strlen(coalesce(text, '')), 2),
                          lambda p: ('0x' || substr(hex(encode(coalesce(text, ''))), p, 2))::bigint)]),
           lambda c, b: xor(c >> 8, t[(xor(c, b) & 255) + 1])), 4294967295)::bigint as text_crc32,
       'bytes' as law, shard,
       (place - min(place) over (partition by shard))::bigint as slot,
       null::int as grown_shard
from cut, crc_table
"""

_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP10 = f"""
with items as (
  select distinct item_id, {_WORDS} as w from benchmark where item_id is not null
), spots as (
  select item_id, w, i as j, least(10, len(w)) as k, list_slice(w, i, i + least(10, len(w)) - 1) as g
  from items, lateral (select unnest(range(1, len(w) - least(10, len(w)) + 2)) as i) where len(w) > 0
), wins as (select distinct item_id, k, g from spots), docs as (
  select row_number() over () as r, doc_id, {_WORDS} as w from documents
), widths as (select distinct k from wins), places as (
  select r, i, k, list_slice(w, i, i + k - 1) as g
  from docs, widths, lateral (select unnest(range(1, len(w) - k + 2)) as i) where len(w) >= k
), found as (
  select p.r, p.i, p.k, s.item_id from places p join wins s on p.k = s.k and p.g = s.g
), hits as (
  select r, count(distinct i + j)::bigint as n_hit
  from (select distinct r, i, k from found), lateral (select unnest(range(k)) as j) group by r
), runs as (
  -- occurring windows that follow one another in the document and in the item are one match
  select r, k, i - row_number() over (partition by r, item_id, w, i - j order by i) as run, item_id, w, i - j as diagonal
  from places p join spots s using (k, g)
), longest as (
  select r, max(n)::bigint as longest from (select r, count(*) + k - 1 as n from runs group by r, k, run, item_id, w, diagonal) group by r
), named as (
  select r, count(distinct item_id)::bigint as n_items,
         sha256(string_agg(distinct item_id::varchar, ',' order by item_id::varchar)) as items_sha256
  from found group by r
)
select doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items,
       coalesce(items_sha256, sha256('')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated,
       coalesce(longest, 0) as longest_match
from docs left join hits using (r) left join named using (r) left join longest using (r)
"""

OP7 = """
with p as (select page_id, coalesce(html, '') as html, sha1(coalesce(html, '')) as h from pages),
b as (
  -- base 32 of the 160 bits, five bits a letter
  select page_id, html, h, min(page_id) over (partition by html) as first,
         list_aggregate(list_transform(range(160 // 5), lambda i:
           substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
             (((('0x' || substr(h || '00', 1 + (5 * i) // 4, 3))::bigint >> (12 - 5 - (5 * i) % 4)) & 31) + 1)::bigint, 1)), 'string_agg', '') as digest
  from p
)
select page_id, strlen(html)::bigint as payload_bytes, digest as payload_digest,
       case when page_id = first then 'response' else 'revisit' end as record_type,
       case when page_id = first then null else first end as refers_to
from b
"""


def _url_sql() -> str:
    host = "translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    path = "coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '')"
    fits = lambda h, p: f"(host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}')"
    ordered = sorted(urls.RULES, key=lambda r: (-len(r[0] + r[1]), r))
    rule = " ".join(f"when {fits(h, p)} then '{h}{p}'" for h, p, _ in ordered)
    bad = " ".join(f"when {fits(h, p)} then {int(v == 'block')}" for h, p, v in ordered)
    words = "(^|[.-])(" + "|".join(urls.SPAM_WORDS) + ")([.-]|$)"
    levels = ""
    for k in range(urls.DEPTH):
        levels += f"""
, s{k} as (
  select *, case when regexp_matches(seg[{k + 1}], '[0-9]') then '*' else seg[{k + 1}] end as s from t{k}
), c{k} as (
  select host, template, s, count(bad)::double as cl, sum(coalesce(bad, 0))::double as cb
  from s{k} where s is not null group by all
), g{k} as (
  select host, template, s, cl, cb, count(*) over w as kinds, sum(cl) over w - cl as rl, sum(cb) over w - cb as rb
  from c{k} window w as (partition by host, template)
), d{k} as (
  select *, (cb + 1) / (cl + 2) as p, (rb + 1) / (rl + 2) as q, cl >= {urls.ENOUGH} and rl >= {urls.ENOUGH} and s <> '*' as told from g{k}
), n{k} as (
  select host, template, s,
         case when kinds > {urls.SIBLINGS} then case when told and z > {urls.APART} then s else '*' end
              else case when told and z <= {urls.APART} then '+' else s end end as step
  from (select *, abs(p - q) / sqrt(p * (1 - p) / (cl + 2) + q * (1 - q) / (rl + 2)) as z from d{k})
), t{k + 1} as (
  select t.page_id, t.host, t.path, t.rule, t.b, t.bad, t.seg, case when t.s is null then t.template else t.template || '/' || n.step end as template
  from s{k} t left join n{k} n on t.host = n.host and t.template = n.template and t.s = n.s
)"""
    return f"""
with u as (select page_id, {host} as host, {path} as path from pages),
r as (select *, case {rule} end as rule, case {bad} end as b from u),
t0 as (
  select *, coalesce(b, case when regexp_matches(host, '{words}') then 1 end) as bad,
         list_filter(string_split(path, '/'), lambda x: x <> '') as seg, '' as template
  from r
){levels}
, sums as (
  select host, template, count(bad)::double as labelled, sum(coalesce(bad, 0))::double as bads from t{urls.DEPTH} group by all
), prior as (select coalesce(sum(bads), 0) / greatest(sum(labelled), 1) as prior from sums),
scored as (
  select host, template, labelled, (bads + {urls.WEIGHT} * prior) / (labelled + {urls.WEIGHT}) as purity from sums, prior
)
select page_id, t.host, t.path, rule,
       case when b = 1 then 'block' when b = 0 then 'allow'
            when labelled >= {urls.ENOUGH} and purity >= {urls.REJECT} then 'block' else 'allow' end as verdict,
       t.template as template, round(purity, 6) as purity
from t{urls.DEPTH} t join scored s on t.host = s.host and t.template = s.template
"""


OP8 = _url_sql()
