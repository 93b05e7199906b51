"""Queries of the corpus operators, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..session import ship_code
from . import decontaminate, html_templates, ngram_jaccard, pii, quality_fm, quotation, repetition, sentencepiece_sa, sharding, token_output
from .common import table


def _pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    def on(run: Callable[..., DataFrame], *tables: str) -> Callable[[SparkSession, str], DataFrame]:
        return lambda spark, sf_dir: run(ship_code(spark), *(table(spark, sf_dir, t) for t in tables))

    return {
        "op1_ngram_jaccard": on(ngram_jaccard.run_query, "documents"),
        "op1_ngram_jaccard_links": on(ngram_jaccard.run_links_query, "documents"),
        "op2_token_output": on(token_output.run_query, "documents"),
        "op3_decontamination": on(decontaminate.run_query, "documents", "benchmark"),
        "op4_sharding": on(sharding.run_query, "documents"),
        "op5_quality": on(quality_fm.run_query, "documents", "labels"),
        "op6_quotation_linking": on(quotation.run_query, "conversations"),
        "op7_html_extraction": on(html_templates.run_query, "pages"),
        "op8_sentencepiece": on(sentencepiece_sa.run_query, "documents"),
        "op9_personal_data": on(pii.run_query, "documents"),
        "op10_quality_rules": on(repetition.run_query, "documents"),
        "pipeline": _pipeline,
    }


#: Words of a lower-cased text under ``[^\x20\x09-\x0D]+``; ``translate`` lowers A-Z alone.
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def oracle_sql() -> dict[str, str]:
    return {
        "op1_ngram_jaccard": rf"""
with recursive w as (select doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') as v from documents),
s as (select doc_id, case when len(v) = 0 then [] when len(v) < 4 then [array_to_string(v, ' ')]
      else list_distinct([array_to_string(v[i:i+3], ' ') for i in range(1, len(v) - 2)]) end as g from w),
u as (select doc_id, len(g) as n, unnest(g) as t from s),
c as (select a.doc_id as x, b.doc_id as y, count(*) as k, any_value(a.n) as n, any_value(b.n) as m
      from u a join u b on a.t = b.t and a.doc_id < b.doc_id group by 1, 2),
l as (select x, y from c where 100 * k >= 85 * (n + m - k)),
e as (select x, y from l union select y, x from l),
r as (select doc_id as d, doc_id as root from s union select e.y, r.root from r join e on e.x = r.d)
select s.doc_id, cast(len(g) as bigint) as n_shingles, min(r.root) as component_id
from s join r on r.d = s.doc_id group by s.doc_id, len(g)""",
        "op6_quotation_linking": r"""
with recursive m as (select conv_id, turn, role, coalesce(text, '') as text from conversations),
k as (select distinct conv_id, turn from m where conv_id is not null and turn is not null),
pl as (select *, hash(ls) as mh from (select conv_id, turn, unnest(ps) as z, ls from (select conv_id, turn, ls, list_transform(range(1, len(ls) + 1), lambda i: {'pos': i, 'line': ls[i]}) as ps
       from (select distinct conv_id, turn, string_split(text, chr(10)) as ls from m where conv_id is not null and turn is not null)))),
pv as (select conv_id, turn, mh, z.pos as pos, length(regexp_replace(regexp_extract(z.line, '^(?: {0,3}>)+ ?'), '[^>]', '', 'g')) as level,
       trim(regexp_replace(lower(regexp_replace(z.line, '^(?: {0,3}>)+ ?', '')), '[\s\x0B[:punct:]]+', ' ', 'g')) as body from pl),
st as (select *, case when lag(body) over w is null or lag(body) over w = '' or lag(level) over w <> level then 1 else 0 end as fresh from pv window w as (partition by conv_id, turn, mh order by pos)),
rn as (select *, sum(fresh) over (partition by conv_id, turn, mh order by pos) as run, len(string_split(body, ' ')) as words from st where body <> ''),
un as (select conv_id, turn, mh, run, level, string_agg(body, chr(10) order by pos) as body, sum(words) as words, true as whole from rn group by 1, 2, 3, 4, 5 having count(*) > 1
       union all select conv_id, turn, mh, run, level, body, words, false from rn),
hl as (select distinct conv_id, body, whole, turn as source from un where level = 0),
uq as materialized (select *, row_number() over () as u from un where level > 0),
sr as materialized (select uq.conv_id, uq.turn, uq.mh, uq.run, uq.level, uq.whole, uq.words, uq.u, max(hl.source) as source
       from uq join hl on uq.conv_id = hl.conv_id and uq.body = hl.body and uq.whole = hl.whole and hl.source < uq.turn group by all),
vt as (select conv_id, turn, level, source, sum(words) as n from sr
       where whole or not exists (select 1 from sr as s2 where s2.whole and s2.conv_id = sr.conv_id and s2.turn = sr.turn and s2.mh = sr.mh and s2.run = sr.run) group by all),
qt as (select conv_id, turn, source from (select *, row_number() over (partition by conv_id, turn order by level, n desc, source desc) as r from vt) where r = 1),
pa as (select k.conv_id, k.turn, coalesce(qt.source, b.turn) as reply_to, case when qt.source is not null then 'quote' when b.turn is not null then 'turn' else 'root' end as link
       from k left join qt using (conv_id, turn) left join k b on b.conv_id = k.conv_id and b.turn + 1 = k.turn),
th as (select conv_id, turn, turn as root_turn, cast(0 as bigint) as depth, [turn] as way from pa where reply_to is null
       union all select pa.conv_id, pa.turn, th.root_turn, th.depth + 1, list_append(th.way, pa.turn) from th join pa on pa.conv_id = th.conv_id and pa.reply_to = th.turn),
po as (select conv_id, turn, row_number() over (partition by conv_id order by way) - 1 as position from th),
tx as (select *, string_split(text, chr(10)) as ls from m)
select tx.conv_id, tx.turn, role, pa.reply_to, coalesce(pa.link, 'root') as link, coalesce(th.root_turn, tx.turn) as root_turn, coalesce(th.depth, 0) as depth, coalesce(po.position, 0) as position,
  cast(len(list_filter(ls, lambda x: regexp_matches(x, '^(?: {0,3}>)+'))) as bigint) as n_quoted,
  case when regexp_matches(text, '(?m)^ {0,3}>') then trim(regexp_replace(array_to_string(list_filter(ls, lambda x, i: not regexp_matches(x, '^(?: {0,3}>)+')
    and not (regexp_matches(x, '(?i)^\s*(on .{1,200} wrote|am .{1,200} schrieb.{0,80}|le .{1,200} a écrit|el .{1,200} escribió) ?:\s*$') and regexp_matches(coalesce(ls[i + 1], ''), '^(?: {0,3}>)+'))),
    chr(10)), '\n{3,}', chr(10) || chr(10), 'g')) else text end as own_text
from tx left join pa on pa.conv_id = tx.conv_id and pa.turn = tx.turn left join th on th.conv_id = tx.conv_id and th.turn = tx.turn left join po on po.conv_id = tx.conv_id and po.turn = tx.turn""",
        "op3_decontamination": rf"""
with it as (select distinct cast(item_id as varchar) as item, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as v
            from benchmark where item_id is not null),
p as (select item, len(v) as m, unnest(case when len(v) = 0 then [] when len(v) < 10 then [array_to_string(v, ' ')]
      else [array_to_string(v[i:i+9], ' ') for i in range(1, len(v) - 8)] end) as win, least(len(v), 10) as width from it),
w as (select doc_id, regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as v from documents),
lens as (select distinct width from p),
d as (select doc_id, width, unnest([{{'pos': i, 'win': array_to_string(v[i:i+width-1], ' ')}} for i in range(1, len(v) - width + 2)]) as z
      from w, lens where len(v) >= width),
h as (select d.doc_id, d.z.pos as pos, d.width, p.item from d join p on p.width = d.width and p.win = d.z.win),
hit as (select doc_id, count(distinct k) as n from (select doc_id, unnest(range(pos, pos + width)) as k from h) group by 1),
its as (select doc_id, count(*) as n, string_agg(item, ',' order by item) as names from (select distinct doc_id, item from h) group by 1)
select w.doc_id, cast(len(v) as bigint) as n_words, cast(coalesce(hit.n, 0) as bigint) as n_hit, cast(coalesce(its.n, 0) as bigint) as n_items,
       sha256(coalesce(its.names, '')) as items_sha256, coalesce(hit.n, 0) > 0 as contaminated
from w left join hit using (doc_id) left join its using (doc_id)""",
    }
