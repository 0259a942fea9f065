"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exact_dup, language, licenses, merkle, mixing, near_dup, packing, pii, toxicity, url_rules
from ._common import table


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op2_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.report(table(spark, sf_dir, "documents"))


def op2_personal_data_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The words of whole texts are judged, for identifiers that stand once too."""
    return pii.report(table(spark, sf_dir, "documents"), "text")


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.groups(table(spark, sf_dir, "documents"), percent=85)


def op4_url_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge(table(spark, sf_dir, "pages"))


def op5_exact_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dup.classes(table(spark, sf_dir, "documents"))


def op6_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed(table(spark, sf_dir, "documents"))


def op7_languages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.predict(table(spark, sf_dir, "documents"))


def op8_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return merkle.edited_pairs(table(spark, sf_dir, "documents"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages have real paths: directories are hosts and the steps of their paths."""
    return licenses.scan_pages(table(spark, sf_dir, "pages"))


def op10_licences_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents have no path, so a document has its own licence or none."""
    docs = table(spark, sf_dir, "documents").select("doc_id", F.lit(None).cast("string").alias("path"), "text")
    return licenses.scan(docs).select("doc_id", "licence", "score")


QUERIES = {f.__name__: f for f in (
        op1_mix_sources,
        op2_personal_data,
        op2_personal_data_whole,
        op3_near_duplicates,
        op4_url_verdicts,
        op5_exact_duplicates,
        op6_pack_sequences,
        op7_languages,
        op8_fingerprints,
        op9_toxicity,
        op10_licences,
        op10_licences_documents,
    )}

ORACLES = {
    "op1_mix_sources": r"""
with sized as (
  select doc_id, source, length(regexp_replace(regexp_replace(coalesce(text, ''), '[^\x20\x09-\x0D]+', 'x', 'g'), '[\x20\x09-\x0D]+', '', 'g'))::bigint as size,
         ('0x' || substr(md5(coalesce(doc_id::varchar, '')), 1, 9))::bigint as h
  from documents),
totals as (select source, sum(size)::bigint as source_size from sized group by source),
ranked as (
  select *, [5.0, 2.0, 1.0][((row_number() over (order by source nulls last)) - 1) % 3 + 1]::double as w, 2.0::double * source_size as cap from totals),
levels as (
  select *, (1.5::double * sum(source_size) over () - coalesce(sum(cap) over (order by cap / w, source nulls last rows between unbounded preceding and 1 preceding), 0))
            / sum(w) over (order by cap / w, source nulls last rows between current row and unbounded following) as lam from ranked),
filled as (
  select source, source_size, least(cap, coalesce((select arg_min(lam, cap / w) from levels where lam * w <= cap) * w, cap)) as target from levels),
budget as (
  select *, case when source_size > 0 then floor(target / source_size)::bigint else 0 end as copies from filled),
running as (
  select s.source, s.h, sum(s.size) as here, sum(sum(s.size)) over (partition by s.source order by s.h) as cum from sized s group by s.source, s.h),
edges as (
  select r.source, r.h, r.here, r.cum, b.target - b.copies * b.source_size as left_over
  from running r join budget b on r.source is not distinct from b.source
  where b.target - b.copies * b.source_size > 0 and r.cum > b.target - b.copies * b.source_size
  qualify row_number() over (partition by r.source order by r.h) = 1),
cutoff as (
  select source, h + case when cum - left_over < left_over - (cum - here) then 1 else 0 end as threshold from edges)
select s.doc_id, s.size, b.source_size, b.target,
       (b.copies + case when s.h < coalesce(c.threshold, 0) then 1 else 0 end) * s.size as taken,
       b.copies + case when s.h < coalesce(c.threshold, 0) then 1 else 0 end as copies
from sized s join budget b on s.source is not distinct from b.source left join cutoff c on s.source is not distinct from c.source
""",
    "op2_personal_data": r"""
with docs as (select row_number() over () as r, doc_id, coalesce(text, '') as text from documents),
kinds(kind, rank, pattern) as (values ('email', 0, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+'), ('ip', 1, '[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)'), ('card', 2, '[0-9]([\x20-]?[0-9])+'), ('phone', 3, '\+[0-9][\x20().0-9-]+[0-9]')),
found as (select r, text, kind, rank, regexp_extract_all(text, pattern) as hits, string_split_regex(text, pattern) as gaps from docs, kinds),
each as (select r, text, kind, rank, unnest(hits) as hit, unnest(gaps[1:len(hits)]) as gap, generate_subscripts(hits, 1) as i from found where len(hits) > 0),
placed as (select *, (sum(length(gap) + length(hit)) over (partition by r, kind order by i))::int as e, regexp_replace(hit, '[^0-9]', '', 'g') as dg from each),
base as (select r, text, kind, rank, e - length(hit) as s, e, hit, dg from placed where kind = 'email'
  or (kind = 'ip' and len(list_filter(string_split(hit, '.'), lambda p: not regexp_full_match(p, '0*(25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})'))) = 0)
  or (kind = 'card' and length(dg) between 14 and 19 and list_sum(list_transform(range(1, length(dg) + 1), lambda i: case when i % 2 = 1 then substr(reverse(dg), i, 1)::int else (substr(reverse(dg), i, 1)::int * 2) // 10 + (substr(reverse(dg), i, 1)::int * 2) % 10 end)) % 10 = 0)
  or (kind = 'phone' and length(dg) between 10 and 15)),
windows as (select r, kind, case kind when 'email' then lower(hit) when 'ip' then hit else dg end as entity, greatest(s - 96, 0) as b, substring(text, greatest(s - 96, 0) + 1, e - greatest(s - 96, 0) + 96) as around from base),
cut as (select *, regexp_extract_all(around, '[\p{L}\p{N}]+') as ws, string_split_regex(around, '[\p{L}\p{N}]+') as gs from windows),
words as (select r, kind, entity, b, around, unnest(ws) as w, unnest(gs[1:len(ws)]) as g, generate_subscripts(ws, 1) as i, row_number() over () as id from (select *, row_number() over () as wid from cut) where len(ws) > 0),
spaced as (select *, (sum(length(g) + length(w)) over (partition by r, kind, b, around order by i))::int as e from (select distinct r, kind, entity, b, around, w, g, i from words)),
near as (select r, kind, entity, around, lower(w) as term, b + e - length(w) as s, b + e as e from spaced x where length(w) >= 3 and (e - length(w) > 0 or b = 0) and e < length(around)
  and not exists (select 1 from base y where y.r = x.r and y.s < x.b + x.e and x.b + x.e - length(x.w) < y.e)),
views as (select kind, entity, term, around, count(*) as k from near group by all),
pairs as (select kind, entity, term, sum(k)::double as k, count(*) as views from views group by 1, 2, 3),
whole as (select kind, entity, count(*)::double as n from near group by 1, 2),
terms as (select term, count(*)::double as c from (select unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) as term from docs) group by 1),
total as (select sum(c) as n from terms),
told as (select kind, entity, term from pairs join terms using (term) join whole w using (kind, entity) cross join total t where views >= 2 and ln(t.n / w.n) > 0 and ln(k * t.n / (c * w.n)) / ln(t.n / w.n) >= 0.8),
marked as (select distinct r, 'term' as kind, 4 as rank, s, e from near join told using (kind, entity, term)),
every as (select r, kind, rank, s, e from base union all select r, kind, rank, s, e from marked),
written as (select r, string_agg(kind || ':' || s || ':' || e, ',' order by s, rank, e) as spans from every group by 1),
written_base as (select r, string_agg(kind || ':' || s || ':' || e, ',' order by s, rank) as spans, count(*) filter (where kind = 'email') as n_email, count(*) filter (where kind = 'ip') as n_ip, count(*) filter (where kind = 'card') as n_card, count(*) filter (where kind = 'phone') as n_phone from base group by 1)
select doc_id, coalesce(n_email, 0) as n_email, coalesce(n_ip, 0) as n_ip, coalesce(n_card, 0) as n_card, coalesce(n_phone, 0) as n_phone, sha256(coalesce(b.spans, '')) as base_sha256, coalesce(a.spans, '') as spans
from docs left join written_base b using (r) left join written a using (r)
""",
    "op3_near_duplicates": r"""
with recursive w as (select row_number() over () as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws from documents),
sh as (select distinct doc_id, unnest(case when len(ws) = 0 then [] when len(ws) < 5 then [array_to_string(ws, ' ')] else list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) end) as s from w),
n as (select doc_id, count(*) as n from sh group by 1),
pairs as (select a.doc_id as x, b.doc_id as y, count(*) as c from sh a join sh b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2),
links as (select x, y from pairs join n nx on nx.doc_id = x join n ny on ny.doc_id = y where 100 * c >= 85 * (nx.n + ny.n - c)),
edges as (select x, y from links union all select y, x from links),
reach(x, y) as (select x, y from edges union select r.x, e.y from reach r join edges e on r.y = e.x),
least as (select x, min(y) as m from reach group by 1)
select d.doc_id, coalesce(n.n, 0) as n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) as component_id, d.doc_id = least(d.doc_id, coalesce(m, d.doc_id)) as kept
from documents d left join n on n.doc_id = d.doc_id left join least on least.x = d.doc_id
""",
    "op5_exact_duplicates": """
select doc_id, max(doc_id) over (partition by coalesce(text, '')) as keep_id, count(*) over (partition by coalesce(text, '')) as group_size,
       doc_id = max(doc_id) over (partition by coalesce(text, '')) as kept, sha256(coalesce(text, '')) as text_sha256
from documents
""",
}

_BEFORE, _AFTER = ORACLES["op2_personal_data"].split("windows as (")[0], "every as (" + ORACLES["op2_personal_data"].split("every as (")[1]
ORACLES["op2_personal_data_whole"] = _BEFORE + r"""held as (select distinct r, kind, case kind when 'email' then lower(hit) when 'ip' then hit else dg end as entity from base),
cut as (select r, regexp_extract_all(text, '[\p{L}\p{N}]+') as ws, string_split_regex(text, '[\p{L}\p{N}]+') as gs from docs where r in (select r from base)),
words as (select r, unnest(ws) as w, unnest(gs[1:len(ws)]) as g, generate_subscripts(ws, 1) as i from cut where len(ws) > 0),
spaced as (select r, lower(w) as term, length(w) as n, (sum(length(g) + length(w)) over (partition by r order by i))::int as e from words),
near as (select r, term, e - n as s, e from spaced x where n >= 3 and not exists (select 1 from base y where y.r = x.r and y.s < x.e and x.e - x.n < y.e)),
of_row as (select r, term, count(*)::double as n from near group by 1, 2),
pairs as (select kind, entity, term, sum(n) as k from held join of_row using (r) group by 1, 2, 3),
whole as (select kind, entity, sum(n) as n from held join of_row using (r) group by 1, 2),
terms as (select term, count(*)::double as c from (select unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) as term from docs) group by 1),
total as (select sum(len(regexp_extract_all(text, '[\p{L}\p{N}]+')))::double as n from docs),
told as (select kind, entity, term from pairs join terms using (term) join whole w using (kind, entity) cross join total t where ln(t.n / w.n) > 0 and ln(k * t.n / ((c + 1) * w.n)) / ln(t.n / w.n) >= 0.8),
marked as (select distinct near.r, 'term' as kind, 4 as rank, s, e from near join held using (r) join told on told.kind = held.kind and told.entity = held.entity and told.term = near.term),
""" + _AFTER
