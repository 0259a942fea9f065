"""Queries of the reference's own methods, each beside its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import sources
from ..operators import apriori, corpus, correlation, cube, lattice, matching, measures, sampling, select
from ..plans import workloads
from ..plans.recommend import Session
from ..schemas import settle, shared_folder
from . import sql as S

FLAG = {workloads.FLAGSHIP: [workloads.FLAGSHIP]}
TWO = {"thintion that": ["thintion", "that"]}
TION = {"tion": ["tion"]}
TEN = {q: [q] for q in workloads.TEN}
QUERIES, ORACLES = {}, {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def docs(spark, sf_dir) -> DataFrame:
    return sources.load(spark, sf_dir, "documents")


def session(spark, sf_dir, terms=(workloads.FLAGSHIP,), **changes) -> Session:
    return Session(docs(spark, sf_dir), list(terms), **changes)


def shown(df: DataFrame) -> DataFrame:
    """Lists without their array, for engines that print arrays differently."""
    return df.drop("combo")


def celled(cells: DataFrame) -> DataFrame:
    return cells.select(F.array_join("combo", ", ").alias("combination"), "score", F.col("n_docs").cast("long").alias("n_docs"))


CTE = S.query_ctes(FLAG)

# --- the collection

query("postings", f"with {S.POST} select doc_id, term, pos::int as pos from post")(lambda s, d: corpus.build_postings(docs(s, d)))
query("term_freq", f"with {S.POST}, {S.TF} select * from tf")(lambda s, d: corpus.term_freq_in_place(docs(s, d)))
query("term_freq_summary", f"with {S.POST}, {S.TF} select * from tf")(lambda s, d: corpus.summarize(corpus.build_postings(docs(s, d))))
query("term_sets", f"with {S.POST} select doc_id, string_agg(term, ' ' order by term) as terms from (select distinct doc_id, term from post) group by 1")(
    lambda s, d: corpus.term_sets(corpus.term_freq(docs(s, d))).select("doc_id", F.array_join("terms", " ").alias("terms"))
)
query("vectors", f"with {S.POST}, {S.TF} select doc_id, count(*) as terms, sum(f)::bigint as words, max(f) as largest from tf group by 1")(
    lambda s, d: corpus.vectors(corpus.term_freq(docs(s, d))).select(
        "doc_id", F.size("vector").cast("long").alias("terms"), F.aggregate(F.map_values("vector"), F.lit(0).cast("long"), lambda a, x: a + x).alias("words"), F.array_max(F.map_values("vector")).alias("largest")
    )
)
_PROFILE = "select '{0}' as collection, count(distinct doc_id) as n_docs, count(distinct term) as n_terms, round(count(*)::double / count(distinct doc_id), 6) as avg_terms, count(*) as tf_rows from (select doc_id, term from ({1}) group by 1, 2)"
_TEXT = r"select doc_id, unnest(regexp_extract_all(lower(text), '\p{{L}}+')) as term from ({0})"
_HTML = r"""select page_id as doc_id, trim(regexp_replace(replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(html, '(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'),
  '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '\s+', ' ', 'g')) as text from pages"""
COLLECTION_SQL = {
    "documents": _TEXT.format("select doc_id, text from documents"),
    "long_docs": _TEXT.format("select doc_id, text from documents where n_chars >= 8000"),
    "turns": _TEXT.format("select conv_id * 1000 + turn as doc_id, text from conversations"),
    "pages": _TEXT.format(_HTML),
    "benchmark": _TEXT.format("select item_id as doc_id, text from benchmark"),
    "baskets": "select l_orderkey as doc_id, p_name as term from lineitem join part on l_partkey = p_partkey",
    "customer_baskets": "select o_custkey as doc_id, p_name as term from orders join lineitem on o_orderkey = l_orderkey join part on l_partkey = p_partkey",
}
for _name in sources.COLLECTIONS:
    query(f"profile_{_name}", _PROFILE.format(_name, COLLECTION_SQL[_name]))(lambda s, d, n=_name: corpus.profile(sources.collection(s, d, n), n))
query("profile_approximate")(lambda s, d: corpus.profile(corpus.term_freq(docs(s, d)), "documents", approximate=True))
query("lattice_cells", """with k(t, b) as (select t, 1::bigint << (row_number() over (order by t) - 1) from (select distinct event_type as t from events where event_type is not null)), m as (select unnest(range(1, (select 1::bigint << count(*) from k))) as m)
select string_agg(t, ', ' order by t) as combination, count(*)::int as level from m join k on (m.m & b) <> 0 group by m.m""")(
    lambda s, d: workloads.cells_of_lattice(sources.load(s, d, "events").select(F.col("event_type").alias("term"))).select(F.array_join("combo", ", ").alias("combination"), "level")
)
query("lattice_sizes", "select k::int as k, l::int as level, (case l when 1 then k when 2 then k * (k - 1) / 2 else k * (k - 1) * (k - 2) / 6 end)::bigint as width, (2 ** k - 1)::bigint as cells from (select distinct count(distinct event_type) as k from events group by user_id) a, range(1, 4) b(l)")(
    lambda s, d: sources.load(s, d, "events").groupBy("user_id").agg(F.countDistinct("event_type").cast("int").alias("k")).select("k").distinct().select("k", F.explode(F.sequence(F.lit(1), F.lit(3))).alias("level"))
    .select("k", "level", lattice.width(F.col("k"), F.col("level")).alias("width"), lattice.size(F.col("k")).alias("cells"))
)
query("restricted_tf", f"with {S.once(CTE, 'post', 'tf', 'ranked', 'hat', 'kw')} select doc_id, term, f from hat where term in (select term from kw)")(lambda s, d: corpus.restrict((x := session(s, d)).tf_hat(), None, x.keywords()).select("doc_id", "term", "f"))
query("keyword_table_distance", f"with {CTE} select doc_id, term, pos::int as v from ph")(lambda s, d: matching.keyword_table("distance", (x := session(s, d)).post_hat(), x.keywords()))
query("keyword_table_correlation", f"""with {CTE}, both_ways as (select ta as x, tb as y, rho from rho union all select tb, ta, rho from rho)
select t.doc_id, t.term, round(b.rho, 6) as v from th t left join both_ways b on b.x = t.term and b.y = t.query""")(
    lambda s, d: matching.keyword_table("correlation", (x := session(s, d)).tf_hat(), x.keywords(), x.rho(), x.query).select("doc_id", "term", F.round("v", 6).alias("v"))
)

# --- documents and keywords

_RANK = "select doc_id, score, rank from ranked"
query("rank_tf_sum", f"with {CTE} {_RANK}")(lambda s, d: session(s, d).ranked())
query("rank_match_all", f"with {S.query_ctes(TWO, match='all')} {_RANK}")(lambda s, d: session(s, d, TWO["thintion that"], match="all").ranked())
query("rank_two_terms", f"with {S.query_ctes(TWO)} {_RANK}")(lambda s, d: session(s, d, TWO["thintion that"]).ranked())
_SCORED = "with {0}, {1}, {2}, n as (select count(*)::double as n from documents), df as (select term, count(*)::double as df from tf group by 1), dl as (select doc_id, sum(f)::double as dl from tf group by 1), sc as ({3}) select doc_id, score, (row_number() over (order by score desc, doc_id))::int as rank from sc qualify rank <= 50"
query("rank_tf_idf", _SCORED.format(S.POST, S.TF, S.asked(TWO), "select doc_id, round(sum(f * ln(n / df)), 6) as score from tf join qs using (term) join df using (term) cross join n group by 1"))(
    lambda s, d: session(s, d, TWO["thintion that"], scorer="tf_idf").ranked()
)
query("rank_bm25", _SCORED.format(S.POST, S.TF, S.asked(TWO), "select doc_id, round(sum(ln(1 + (n - df + 0.5) / (df + 0.5)) * f * 2.2 / (f + 1.2 * (0.25 + 0.75 * dl / m))), 6) as score from tf join qs using (term) join df using (term) join dl using (doc_id) cross join n cross join (select avg(dl) as m from dl) group by 1"))(
    lambda s, d: session(s, d, TWO["thintion that"], scorer="bm25").ranked()
)
query("rank_coverage", f"with {S.POST}, {S.TF}, {S.asked(TWO)}, sc as (select doc_id, count(*)::double as score, sum(f) as total from tf join qs using (term) group by 1) select doc_id, score, (row_number() over (order by score desc, total desc, doc_id))::int as rank from sc qualify rank <= 50")(
    lambda s, d: session(s, d, TWO["thintion that"], scorer="coverage").ranked()
)
query("rank_whole_collection", f"with {S.POST}, sc as (select doc_id, count(*)::double as score from post group by 1) select doc_id, score, (row_number() over (order by score desc, doc_id))::int as rank from sc qualify rank <= 100")(
    lambda s, d: select.rank_documents(corpus.term_freq(docs(s, d)), None, 100)
)
for _how, _expr in (("total_f", "sum(h.f)"), ("doc_freq", "count(*)"), ("max_f", "max(h.f)")):
    query(f"topk_{_how}", f"with {S.query_ctes(FLAG, importance=_expr)} select term, importance, rank from kwr")(
        lambda s, d, h=_how: select.top_keywords(session(s, d).tf_hat(), 8, h, [workloads.FLAGSHIP], 4)
    )
query("topk_tf_idf", f"""with {CTE}, df as (select term, count(*)::double as df from tf group by 1), sc as (select i.term, round(i.importance * ln((select count(*) from documents)::double / df), 6) as importance from imp i join df using (term))
select term, importance, (row_number() over (order by importance desc, term))::int as rank from sc qualify rank <= 8""")(
    lambda s, d: select.top_keywords((x := session(s, d)).tf_hat(), 8, "tf_idf", x.query, 4, collection=corpus.term_freq(x.docs), n_docs=x.n_docs)
)
query("topk_by_lang", f"""with {CTE}, g as (select lang, h.term, sum(f)::double as importance from hat h join documents using (doc_id) where length(term) >= 4 and term <> 'thintion' group by 1, 2)
select lang, term, importance, (row_number() over (partition by lang order by importance desc, term))::int as rank from g qualify rank <= 5""")(
    lambda s, d: select.top_keywords_by((x := session(s, d)).tf_hat().join(x.docs.select("doc_id", "lang"), "doc_id"), "lang", 5, exclude=x.query, min_len=4)
)

# --- correlation

_BIG = lambda df: df.select(*[F.col(c).cast("long").alias(c) if t.startswith("decimal") else F.col(c) for c, t in df.dtypes])


def _selected(x: Session) -> DataFrame:
    return corpus.term_freq(x.docs, only=x.terms())


query("corr_totals", f"with {CTE} select term, l::bigint as s from lt")(lambda s, d: _BIG(correlation.totals(_selected(session(s, d)))))
query("corr_products", f"with {CTE} select ta as term_a, tb as term_b, q::bigint as q from met union all select term, term, qq::bigint from lt")(lambda s, d: _BIG(correlation.products(_selected(session(s, d)))))
query("corr_one_pass", f"with {CTE} select ta as term_a, tb as term_b, q::bigint as q, null::bigint as s from met union all select term, term, qq::bigint, l::bigint from lt")(lambda s, d: _BIG(correlation.one_pass(_selected(session(s, d)))))
query("corr_table_restricted", f"with {CTE} select ta as term_a, tb as term_b, round(rho, 6) as rho, num > 0 and rho is not null as positive from rho")(
    lambda s, d: session(s, d).rho().withColumn("rho", F.round("rho", 6))
)
_MIN_DF = f"with {S.POST}, {S.TF}, terms as (select term from tf group by 1 having count(*) >= (select count(*) * 0.2 from documents)), {S.RHO} select ta as term_a, tb as term_b, round(rho, 6) as rho, num > 0 and rho is not null as positive from rho join met using (ta, tb)"


@query("corr_table_min_df", _MIN_DF)
def _corr_table(s, d):
    """Terms in at least a fifth of all documents."""
    x = docs(s, d)
    n = x.count()
    return correlation.table(corpus.term_freq(x), n, -(-n // 5)).withColumn("rho", F.round("rho", 6))


@query("corr_merge_equals_whole", f"with {CTE} select ta as term_a, tb as term_b, q::bigint as q, null::bigint as s from met union all select term, term, qq::bigint, l::bigint from lt")
def _merged(s, d):
    tf = _selected(session(s, d))
    half = F.pmod("doc_id", F.lit(2))
    return _BIG(correlation.merge(correlation.one_pass(tf.filter(half == 0)), correlation.one_pass(tf.filter(half == 1))))


query("corr_dense_check", f"with {CTE} select 'that' as term_a, 'with' as term_b, (select round(rho, 6) from rho where ta = 'that' and tb = 'with') as rho")(
    lambda s, d: correlation.dense_check(corpus.term_freq(docs(s, d), only=["that", "with"]), docs(s, d), "that", "with").withColumn("rho", F.round("rho", 6))
)
_TION = S.query_ctes(TION)
_SETS3 = """s3 as (select a.term x, b.term y, c.term z from kw a join kw b on a.term < b.term join kw c on b.term < c.term),
j as (select x, y, z, r1.num > 0 as p1, r2.num > 0 as p2, r3.num > 0 as p3, r1.rho as v1, r2.rho as v2, r3.rho as v3 from s3 join rho r1 on r1.ta = x and r1.tb = y join rho r2 on r2.ta = x and r2.tb = z join rho r3 on r3.ta = y and r3.tb = z)"""
for _rule, _test in (("all_pairs", "p1 and p2 and p3"), ("any", "p1 or p2 or p3"), ("mean", "(v1 + v2 + v3) / 3 > 1e-9")):
    query(f"corr_valid_sets_{_rule}", f"with {_TION}, {_SETS3} select x || ', ' || y || ', ' || z as combination from j where {_test}")(
        lambda s, d, r=_rule: correlation.valid_sets(lattice.cells((x := session(s, d, ["tion"])).keywords(), [3]), x.rho(), r).select(F.array_join("combo", ", ").alias("combination"))
    )
query("corr_query_affinity", f"""with {CTE}, both_ways as (select ta as x, tb as y, rho from rho union all select tb, ta, rho from rho), v as (select k.term, b.rho as v from kw k join both_ways b on b.x = k.term and b.y = 'thintion')
select a.term || ', ' || b.term as combination, 2 as level, round((a.v + b.v) / 2, 6) as avg_rho from v a join v b on a.term < b.term""")(
    lambda s, d: correlation.query_affinity(lattice.cells((x := session(s, d)).keywords(), [2]), x.query, x.rho()).select(F.array_join("combo", ", ").alias("combination"), "level", "avg_rho")
)

# --- techniques

query("single_match_l2", S.listed(S.SINGLE2, CTE))(lambda s, d: shown(session(s, d).list()))
query("single_match_l3", S.listed(S.SINGLE3, CTE))(lambda s, d: shown(session(s, d, levels=(3,)).list()))
query("single_match_doc_count", S.listed(S.SINGLE2.replace("sum(least(a.f, b.f))::double", "count(*)::double"), CTE))(lambda s, d: shown(session(s, d, measure="doc_count").list()))
query("single_match_threshold", S.listed(S.SINGLE2.replace("group by 1, 2)", "and least(a.f, b.f) >= 2 group by 1, 2 having sum(least(a.f, b.f)) >= 20)"), CTE, None))(lambda s, d: shown(session(s, d, min_freq=2, min_score=20.0, top=None).list()))
_BOTH = f"{S.SINGLE2.replace('cells as', 'c2 as')}, {S.SINGLE3.replace('cells as', 'c3 as')}, cells as (select * from c2 union all select * from c3)"
for _way in ("bottom_up", "top_down"):
    query(f"single_match_levels_{_way}", S.listed(_BOTH, S.query_ctes(TION)))(lambda s, d, w=_way: shown(session(s, d, ["tion"], levels=(2, 3), direction=w).list()))
query("single_match_two_terms", S.listed(S.SINGLE2, S.query_ctes(TWO)))(lambda s, d: shown(session(s, d, TWO["thintion that"]).list()))
query("single_match_correlation_bites", S.listed(S.SINGLE2, _TION))(lambda s, d: shown(session(s, d, ["tion"]).list()))
query("distance_l2", S.listed(S.DISTANCE2, CTE))(lambda s, d: shown(session(s, d, technique="distance").list()))
query("distance_docs", S.listed(S.DISTANCE2.replace("count(*)::double", "count(distinct a.doc_id)::double"), CTE))(lambda s, d: shown(session(s, d, technique="distance", unit="docs").list()))
_D3 = """cells as (select a.query, a.term || ', ' || b.term || ', ' || c.term as combination, count(*)::double as score, count(distinct a.doc_id) as n_docs
  from ph a join ph b on a.doc_id = b.doc_id and a.term < b.term join ph c on a.doc_id = c.doc_id and b.term < c.term
  join rho r1 on r1.ta = a.term and r1.tb = b.term join rho r2 on r2.ta = a.term and r2.tb = c.term join rho r3 on r3.ta = b.term and r3.tb = c.term
  where r1.num > 0 and r2.num > 0 and r3.num > 0 and {0} group by 1, 2)"""
query("distance_l3", S.listed(_D3.format("greatest(a.pos, b.pos, c.pos) - least(a.pos, b.pos, c.pos) <= 5"), CTE))(lambda s, d: shown(session(s, d, technique="distance", levels=(3,)).list()))
_MID = "(a.pos + b.pos + c.pos - greatest(a.pos, b.pos, c.pos) - least(a.pos, b.pos, c.pos))"
query("distance_gaps", S.listed(_D3.format(f"greatest(a.pos, b.pos, c.pos) - {_MID} <= 5 and {_MID} - least(a.pos, b.pos, c.pos) <= 5"), CTE))(lambda s, d: shown(session(s, d, technique="distance", levels=(3,), span="gaps").list()))
_ANCHOR = """cnt as (select doc_id, term, count(*) as n from ph group by 1, 2),
cells as (select r.query, least(x.term, y.term) || ', ' || greatest(x.term, y.term) as combination, count(*)::double as score, count(distinct p.doc_id) as n_docs
  from cnt x join cnt y on x.doc_id = y.doc_id and x.term <> y.term and (x.n < y.n or (x.n = y.n and x.term < y.term))
  join ph p on p.doc_id = x.doc_id and p.term = x.term join (select distinct query from qs) r on true join rho on ta = least(x.term, y.term) and tb = greatest(x.term, y.term)
  where num > 0 and exists (select 1 from ph o where o.doc_id = x.doc_id and o.term = y.term and abs(o.pos - p.pos) <= 5) group by 1, 2)"""
query("distance_anchor", S.listed(_ANCHOR, CTE))(lambda s, d: shown(session(s, d, technique="distance", unit="anchor").list()))
_WINDOWS = f"""ev as materialized (select doc_id, x.term as ta, y.term as tb, pos, p.term = x.term as is_a, row_number() over (partition by doc_id, x.term, y.term order by pos) as k from kw x join kw y on x.term < y.term join ph p on p.term in (x.term, y.term)),
walk(doc_id, ta, tb, k, la, lb, n) as (select distinct doc_id, ta, tb, 0::bigint, null::bigint, null::bigint, 0 from ev
  union all select doc_id, ta, tb, k, case when met then null else la end, case when met then null else lb end, n + met::int
  from (select *, coalesce(la >= pos - {S.DELTA} and lb >= pos - {S.DELTA}, false) as met
    from (select w.doc_id, w.ta, w.tb, e.k, e.pos, case when is_a then e.pos else la end as la, case when is_a then lb else e.pos end as lb, n from walk w join ev e on e.doc_id = w.doc_id and e.ta = w.ta and e.tb = w.tb and e.k = w.k + 1))),
found as (select doc_id, ta, tb, max(n) as n from walk group by 1, 2, 3)"""
_WINDOWED = f"{_WINDOWS}, cells as (select (select any_value(query) from qs) as query, f.ta || ', ' || f.tb as combination, sum(n)::double as score, count(*) as n_docs from found f join rho r on r.ta = f.ta and r.tb = f.tb where num > 0 and n > 0 group by 1, 2)"
WALKED = S.once(CTE, "post", "tf", "ranked", "hat", "kw", "ph").replace("post as", "recursive post as", 1)
WINDOWS_SQL = f"with {WALKED}, {_WINDOWS} select ta || ', ' || tb as combination, sum(n)::double as score from found where n > 0 group by 1"
query("distance_windows", S.listed(_WINDOWED, WALKED))(lambda s, d: shown(session(s, d, technique="distance", unit="windows").list()))
query("correlation_match", S.listed(S.CORRELATION2, CTE))(lambda s, d: shown(session(s, d, technique="correlation").list()))
query("correlation_match_two_terms", S.listed(S.CORRELATION2, S.query_ctes(TWO)))(lambda s, d: shown(session(s, d, TWO["thintion that"], technique="correlation").list()))
query("correlation_match_without_query", S.listed(S.CORRELATION2.replace("select query, term from kw union select query, term from qs", "select query, term from kw"), CTE))(
    lambda s, d: shown(session(s, d, technique="correlation", include_query=False).list())
)
query("correlation_match_min_rho", S.listed(S.CORRELATION2.replace("and b.v is not null)", "and b.v is not null and round((a.v + b.v) / 2, 6) >= 0.5)"), CTE, None))(
    lambda s, d: shown(session(s, d, technique="correlation", min_avg_rho=0.5, top=None).list())
)
_SEEN = S.CORRELATION2.replace("where num > 0", "where (a.term, b.term) in (select x.term, y.term from hat x join hat y on x.doc_id = y.doc_id) and num > 0")
query("correlation_match_from_docs", S.listed(_SEEN, CTE))(lambda s, d: shown(session(s, d, technique="correlation", cells_from="docs").list()))
_SIDE = lambda cells, name: f"{name} as (select rank, combination as {name}, score as {name}_score from (with {cells} select *, (row_number() over (order by score desc, combination))::int as rank from cells qualify rank <= 3))"
_W3 = f"with {CTE}, {_SIDE(S.SINGLE2, 'single')}, {_SIDE(S.DISTANCE2, 'distance')}, {_SIDE(S.CORRELATION2, 'correlation')} select * from single full join distance using (rank) full join correlation using (rank)"
query("table2_side_by_side", _W3)(lambda s, d: workloads.w3(s, d))

# --- engines

_PLAIN2 = "cells as (select query, a.term || ', ' || b.term as combination, {0} as score, count(*) as n_docs from th a join th b using (query, doc_id) where a.term < b.term {1} group by 1, 2)"
_PLAIN1 = "c1 as (select term as combination, 1 as level, sum(f)::double as score, count(*) as n_docs from th group by 1)"
_SUM, _COUNT = "sum(least(a.f, b.f))::double", "count(*)::double"
_CELLS = lambda body: f"with {CTE}, {body} select combination, score, n_docs from cells"


def _vtab(s, d) -> DataFrame:
    x = session(s, d)
    return matching.keyword_table("single", x.tf_hat(), x.keywords())


query("cube_array", _CELLS(_PLAIN2.format(_SUM, "")))(lambda s, d: celled(cube.level(_vtab(s, d), 2)))
query("cube_join", _CELLS(_PLAIN2.format(_SUM, "")))(lambda s, d: celled(cube.level(_vtab(s, d), 2, engine="join")))
query("cube_mask", _CELLS(_PLAIN2.format(_SUM, "")))(lambda s, d: celled(cube.level(_vtab(s, d), 2, engine="mask")))
query("cube_mask_doc_count", _CELLS(_PLAIN2.format(_COUNT, "")))(lambda s, d: celled(cube.level(_vtab(s, d), 2, "doc_count", engine="mask")))
query("cube_grouping_sets", _CELLS(_PLAIN2.format(_COUNT, "")))(lambda s, d: celled(cube.level(_vtab(s, d), 2, "doc_count", engine="grouping_sets")))
query("cube_min_freq", _CELLS(_PLAIN2.format(_SUM, "and least(a.f, b.f) >= 3")))(lambda s, d: celled(cube.level(_vtab(s, d), 2, min_freq=3)))
query("cube_filter_after", f"with {CTE}, {S.SINGLE2} select combination, score, n_docs from cells")(
    lambda s, d: celled(cube.level(matching.keyword_table("single", (x := session(s, d)).tf_hat(), x.keywords()), 2, corr_rule="all_pairs", rho=x.rho(), filter_at="after"))
)
_LEVELS = f"with {CTE}, {_PLAIN2.format(_SUM, '')}, {_PLAIN1}, c3 as (select a.term || ', ' || b.term || ', ' || c.term as combination, sum(least(a.f, b.f, c.f))::double as score, count(*) as n_docs from th a join th b on a.doc_id = b.doc_id and a.term < b.term join th c on a.doc_id = c.doc_id and b.term < c.term group by 1) "
_UNION = "select combination, 1 as level, score, n_docs from c1 union all select combination, 2, score, n_docs from cells union all select combination, 3, score, n_docs from c3"
_named = lambda df: df.select(F.array_join("combo", ", ").alias("combination"), "level", "score", F.col("n_docs").cast("long").alias("n_docs"))
query("cube_bottom_up", _LEVELS + _UNION)(lambda s, d: _named(cube.lattice_levels(_vtab(s, d), [1, 2, 3])))
query("cube_top_down", _LEVELS + _UNION)(lambda s, d: _named(cube.lattice_levels(_vtab(s, d), [1, 2, 3], direction="top_down")))
query("cube_top_down_correlated", f"with {_TION}, {S.SINGLE2}, " + S.SINGLE3.replace("cells as", "c3 as") + " select combination, 2 as level, score, n_docs from cells where score >= 20 union all select combination, 3, score, n_docs from c3 where score >= 20")(
    lambda s, d: _named(cube.lattice_levels(matching.keyword_table("single", (x := session(s, d, ["tion"])).tf_hat(), x.keywords()), [2, 3], direction="top_down", min_score=20.0, corr_rule="all_pairs", rho=x.rho()))
)
query("cube_pruned", _LEVELS + f"select * from ({_UNION}) where score >= 30")(lambda s, d: _named(cube.lattice_levels(_vtab(s, d), [1, 2, 3], prune=True, min_score=30.0)))
_ATTR = f"with {CTE}, a as (select t.*, lang, source from th t join documents using (doc_id)), p as (select x.lang, x.source, x.term || ', ' || y.term as combination, least(x.f, y.f) as low from a x join a y on x.doc_id = y.doc_id and x.term < y.term) "
query("cube_rollup_lang", _ATTR + "select lang, source, combination, sum(low)::double as score, count(*) as n_docs, grouping_id(lang, source)::bigint as grouping_level from p group by grouping sets ((lang, source, combination), (lang, combination), (combination))")(
    lambda s, d: cube.rollup(_vtab(s, d).join(docs(s, d).select("doc_id", "lang", "source"), "doc_id"), ["lang", "source"], 2).select("lang", "source", F.array_join("combo", ", ").alias("combination"), "score", "n_docs", "grouping_level")
)
query("cube_by_lang_and_source", _ATTR + "select lang, source, combination, count(*)::double as score, count(*) as n_docs, grouping_id(lang, source)::bigint as grouping_level from p group by grouping sets ((lang, source, combination), (lang, combination), (source, combination), (combination))")(
    lambda s, d: cube.rollup(_vtab(s, d).join(docs(s, d).select("doc_id", "lang", "source"), "doc_id"), ["lang", "source"], 2, "doc_count", every=True).select("lang", "source", F.array_join("combo", ", ").alias("combination"), "score", "n_docs", "grouping_level")
)

# --- Apriori

_items = lambda df: df.select(F.array_join("items", ", ").alias("combination"), "level", "support")
_APRIORI = lambda agg: f"with {CTE}, s as (select term as combination, 1 as level, {agg[0]}::double as support from th a group by 1 union all select a.term || ', ' || b.term, 2, {agg[1]}::double from th a join th b on a.doc_id = b.doc_id and a.term < b.term group by 1 union all select a.term || ', ' || b.term || ', ' || c.term, 3, {agg[2]}::double from th a join th b on a.doc_id = b.doc_id and a.term < b.term join th c on a.doc_id = c.doc_id and b.term < c.term group by 1) "
_AC, _AS = ("count(*)",) * 3, ("sum(a.f)", "sum(least(a.f, b.f))", "sum(least(a.f, b.f, c.f))")
for _n in (1, 2, 3):
    query(f"apriori_l{_n}", _APRIORI(_AC) + f"select * from s where support >= 5 and level <= {_n}")(lambda s, d, n=_n: _items(apriori.frequent_sets(_vtab(s, d), 5, n)))
query("apriori_min_sum", _APRIORI(_AS) + "select * from s where support >= 30")(lambda s, d: _items(apriori.frequent_sets(_vtab(s, d), 30, 3, "min_sum")))
_TIONA = _APRIORI(_AC).replace(CTE, _TION)


@query("apriori_correlated", _TIONA + "select s.combination, s.level, s.support from s where support >= 5 and (level = 1 or (level = 2 and (select num from rho where ta = split_part(combination, ', ', 1) and tb = split_part(combination, ', ', 2)) > 0))")
def _apriori_correlated(s, d):
    x = session(s, d, ["tion"])
    return _items(apriori.frequent_sets(matching.keyword_table("single", x.tf_hat(), x.keywords()), 5, 2, corr_rule="all_pairs", rho=x.rho()))


_CORR3 = " and ".join(f"(select num from rho where ta = split_part(combination, ', ', {i}) and tb = split_part(combination, ', ', {j})) > 0" for i, j in ((1, 2), (1, 3), (2, 3)))


@query("apriori_correlated_l3", _TIONA + f"select combination, level, support from s where support >= 5 and level = 3 and {_CORR3}")
def _apriori_correlated3(s, d):
    x = session(s, d, ["tion"])
    found = apriori.frequent_sets(matching.keyword_table("single", x.tf_hat(), x.keywords()), 5, 3, corr_rule="all_pairs", rho=x.rho())
    return _items(found.filter("level = 3"))


_NEAR = f"with {CTE}, {S.DISTANCE2.replace('cells as', 'c2 as')}, {_D3.format('greatest(a.pos, b.pos, c.pos) - least(a.pos, b.pos, c.pos) <= 5').replace('cells as', 'c3 as')} select combination, 2 as level, n_docs::double as support, score from c2 where n_docs >= 3 union all select combination, 3, n_docs::double, score from c3 where n_docs >= 3"


@query("apriori_distance", _NEAR)
def _apriori_distance(s, d):
    """Sets of at least three documents, as the cube's distance cells with so many."""
    x = session(s, d)
    found = apriori.near_sets(matching.keyword_table("distance", x.post_hat(), x.keywords()), 5, 3, 3, "all_pairs", x.rho())
    return found.filter("level > 1").select(F.array_join("items", ", ").alias("combination"), "level", "support", "score")


@query("apriori_correlation", f"with {CTE}, {S.CORRELATION2}, held as (select a.term || ', ' || b.term as combination, count(*)::double as support from hat a join hat b on a.doc_id = b.doc_id and a.term < b.term where a.term in (select term from cand) and b.term in (select term from cand) group by 1) select combination, 2 as level, support, score from cells join held using (combination) where support >= 3")
def _apriori_correlation(s, d):
    """Sets with the query in them that at least three documents hold, as the correlation technique scores them."""
    x = session(s, d, technique="correlation")
    found = apriori.correlated_sets(matching.keyword_table("single", x.tf_hat(), x.keywords()), x.query, x.rho(), 3, 2)
    return found.select(F.array_join("items", ", ").alias("combination"), "level", "support", "score")


query("apriori_facade_distance", S.listed(S.DISTANCE2, CTE))(lambda s, d: shown(session(s, d, technique="distance", engine="apriori").list()))
query("apriori_facade_correlation", ORACLES["correlation_match_from_docs"])(lambda s, d: shown(session(s, d, technique="correlation", cells_from="docs", engine="apriori").list()))
query("apriori_rules", f"""{_APRIORI(_AC)}, f as (select * from s where support >= 5 and level <= 2), n as (select count(*)::double as n from ranked)
select l.combination as lhs, r.combination as rhs, f.support, round(f.support / l.support, 6) as confidence, round(f.support * n / (l.support * r.support), 6) as lift
from f join f l on l.level = 1 and f.level = 2 and l.combination in (split_part(f.combination, ', ', 1), split_part(f.combination, ', ', 2)) join f r on r.level = 1 and r.combination in (split_part(f.combination, ', ', 1), split_part(f.combination, ', ', 2)) and r.combination <> l.combination cross join n""")(
    lambda s, d: apriori.rules(apriori.frequent_sets(matching.keyword_table("single", (x := session(s, d)).tf_hat(), x.keywords()), 5, 2), x.ranked().count()).select(F.array_join("lhs", ", ").alias("lhs"), F.array_join("rhs", ", ").alias("rhs"), "support", "confidence", "lift")
)


@query("apriori_fpgrowth", _APRIORI(_AC) + "select * from s where support >= 5")
def _fpgrowth(s, d):
    sets = corpus.term_sets(_vtab(s, d).withColumnRenamed("v", "f"))
    return _items(apriori.fpgrowth_check(sets, 5, sets.count(), 3))


query("apriori_brute_force", _APRIORI(_AC) + "select * from s")(lambda s, d: _items(apriori.brute_force(lattice.cells((x := session(s, d)).keywords(), [1, 2, 3]), corpus.term_sets(corpus.restrict(x.tf_hat(), None, x.keywords())))))

# --- sampling

TAU, SIZE = 10, 50
_M = "(select count(*) from ranked)"
_DR = f"{CTE}, {S.draws(TAU, SIZE, _M)}"
_SKW = "skw as (select sample_id, h.term, sum(h.f * weight)::double as importance, (row_number() over (partition by sample_id order by sum(h.f * weight) desc, h.term))::int as rank from hat h join wt using (doc_id) where length(h.term) >= 4 and h.term <> 'thintion' group by 1, 2 qualify rank <= 8), sth as (select w.sample_id, w.weight, h.doc_id, h.term, h.f from hat h join wt w using (doc_id) join skw k on k.sample_id = w.sample_id and k.term = h.term)"
_SCELLS = "sc as (select sample_id, a.term || ', ' || b.term as combination, {0}::double as score from sth a join sth b using (sample_id, doc_id) where a.term < b.term group by 1, 2)"
_WSUM, _WCOUNT = "sum(least(a.f, b.f) * a.weight)", "sum(a.weight)"
_percombo = lambda df: df.select("sample_id", F.array_join("combo", ", ").alias("combination"), "score")


def _sampled(s, d, method="replacement", size=SIZE, **o):
    x = session(s, d)
    return x, settle(sampling.sample(x.ranked(), TAU, size, method=method), "sampled")


def _run(s, d, **o):
    x, drawn = _sampled(s, d)
    return x, sampling.run(drawn, x.tf_hat(), 8, 2, exclude=x.query, min_len=4, **o)


query("sample_draws", f"with {_DR} select sample_id, draw_id, doc_id from drawn")(lambda s, d: sampling.draw(session(s, d).ranked(), TAU, SIZE))
query("sample_topk", f"with {_DR}, {_SKW} select sample_id, term, importance, rank from skw")(lambda s, d: sampling.keywords((r := _sampled(s, d))[0].tf_hat(), r[1], 8, exclude=r[0].query, min_len=4))
query("sample_single", f"with {_DR}, {_SKW}, {_SCELLS.format(_WSUM)} select * from sc")(lambda s, d: _percombo(_run(s, d)[1]))
query("sample_apriori", f"with {_DR}, {_SKW}, {_SCELLS.format(_WCOUNT)} select * from sc where score >= 10")(lambda s, d: _percombo(_run(s, d, engine="apriori", measure="doc_count", min_support=10)[1]))
query("sample_mask", f"with {_DR}, {_SKW}, {_SCELLS.format(_WCOUNT)} select * from sc")(lambda s, d: _percombo(_run(s, d, engine="mask", measure="doc_count")[1]))
query("sample_distance", f"""with {_DR}, {_SKW}, sph as (select w.sample_id, w.weight, p.doc_id, p.term, p.pos from post p join wt w using (doc_id) join skw k on k.sample_id = w.sample_id and k.term = p.term)
select sample_id, a.term || ', ' || b.term as combination, sum(a.weight)::double as score from sph a join sph b using (sample_id, doc_id) where a.term < b.term and abs(a.pos - b.pos) <= 5 group by 1, 2""")(
    lambda s, d: _percombo(sampling.run((r := _sampled(s, d))[1], r[0].tf_hat(), 8, 2, "distance", post=r[0].post_hat(), exclude=r[0].query, min_len=4))
)


@query("sample_correlation", f"""with {CTE.replace("terms as (select term from kw union", "terms as (select term from imp union")}, {S.draws(TAU, SIZE, _M)}, {_SKW}, {_SCELLS.format(_WSUM)}, both_ways as (select ta as x, tb as y, rho from rho union all select tb, ta, rho from rho),
v as (select x as term, rho as v from both_ways where y = 'thintion')
select sample_id, combination, round((a.v + b.v) / 2, 6) as score from sc join v a on a.term = split_part(combination, ', ', 1) join v b on b.term = split_part(combination, ', ', 2) join rho on ta = a.term and tb = b.term where num > 0""".replace("terms as (select term from imp union", "terms as (select term from (select term from imp order by importance desc, term limit 60) union"))
def _sample_correlation(s, d, engine="array"):
    x, drawn = _sampled(s, d)
    names = [r["term"] for r in sampling.keywords(x.tf_hat(), drawn, 8, exclude=x.query, min_len=4).select("term").distinct().collect()]  # samples * k at most
    rho = settle(correlation.table_for(corpus.term_freq(x.docs, only=[*names, *x.query]), x.n_docs, None), "rho")
    return _percombo(sampling.run(drawn, x.tf_hat(), 8, 2, "correlation", engine, rho=rho, query=x.query, exclude=x.query, min_len=4))


query("sample_distance_apriori", ORACLES["sample_distance"])(lambda s, d: _percombo(sampling.run((r := _sampled(s, d))[1], r[0].tf_hat(), 8, 2, "distance", "apriori", post=r[0].post_hat(), exclude=r[0].query, min_len=4)))


@query("sample_correlation_apriori", ORACLES["sample_correlation"])
def _sample_correlation_apriori(s, d):
    return _sample_correlation(s, d, "apriori")


_named3 = lambda df: df.select(F.array_join("combo", ", ").alias("combination"), "score", "n_samples")
query("sample_combined", f"with {_DR}, {_SKW}, {_SCELLS.format(_WSUM)} select combination, round(avg(score), 6) as score, count(*) as n_samples from sc group by 1")(lambda s, d: _named3(sampling.combine(_run(s, d)[1])))
query("sample_combined_all", f"with {_DR}, {_SKW}, {_SCELLS.format(_WSUM)} select combination, round(sum(score) / 10, 6) as score, count(*) as n_samples from sc group by 1")(lambda s, d: _named3(sampling.combine(_run(s, d)[1], "all", TAU)))
_EACH = f"{CTE}, each as (select s::int as sample_id, r.doc_id, r.rank, lang, ('0x' || substr(md5('42|' || s || '|' || r.doc_id), 1, 8))::bigint as h from ranked r join documents using (doc_id), range(1, 11) t(s))"
query("sample_without_replacement", f"with {_EACH} select sample_id, doc_id, 1::bigint as weight from each qualify row_number() over (partition by sample_id order by h, doc_id) <= 10")(lambda s, d: _sampled(s, d, "without_replacement", 10)[1])
query("sample_top_slice", f"with {_EACH} select sample_id, doc_id, 1::bigint as weight from each where rank <= 10")(lambda s, d: _sampled(s, d, "top_slice", 10)[1])
query("sample_stratified", f"with {_EACH}, quota as (select lang, ceil(count(*) * 10 / (select count(*) from ranked)) as quota from ranked join documents using (doc_id) group by 1) select sample_id, doc_id, 1::bigint as weight from each join quota using (lang) qualify row_number() over (partition by sample_id, lang order by h, doc_id) <= any_value(quota) over (partition by lang)")(
    lambda s, d: sampling.sample((x := session(s, d)).ranked().join(x.docs.select("doc_id", "lang"), "doc_id"), TAU, 10, method="stratified", strata="lang")
)
query("sample_poisson", f"""with {_EACH}, lam as (select 10.0::double / count(*) as l from ranked), pk as (select k, exp(-l) * l ** k / gamma(k + 1) as p from range(0, 30) r(k), lam), cdf as (select k, sum(p) over (order by k) as c from pk)
select sample_id, doc_id, count(*)::bigint as weight from each join cdf on c < (h + 0.5) / 4294967296.0::double group by 1, 2""")(lambda s, d: _sampled(s, d, "poisson", 10)[1])
query("inclusion_probability", "select m::int as m, t::int as draws, round(1 - (1 - 1.0::double / m) ** t, 6) as probability from (select distinct count(*) as m from orders group by o_custkey) a, range(1, 11) b(t)")(
    lambda s, d: sources.load(s, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).cast("int").alias("m")).select("m").distinct().select("m", F.explode(F.sequence(F.lit(1), F.lit(10))).alias("draws")).withColumn("probability", F.round(sampling.inclusion_probability(F.col("m"), F.col("draws")), 6))
)
query("sample_drawn_share", f"with {_DR} select sample_id, count(distinct doc_id) as docs, max(weight) as most from wt group by 1")(lambda s, d: _sampled(s, d)[1].groupBy("sample_id").agg(F.countDistinct("doc_id").alias("docs"), F.max("weight").alias("most")))

# --- measures

_TENC = CTE10 = S.query_ctes(TEN)
_LIST = lambda cells, name: f"{name} as (select query, combination, score, rank from (with {cells} select *, (row_number() over (partition by query order by score desc, combination))::int as rank from cells qualify rank <= 10))"
_TENL = f"{_TENC}, {_LIST(S.SINGLE2, 'single')}, {_LIST(S.DISTANCE2, 'distance')}"
_OVER = f"{_TENL}, o as (select query, count(a.rank + b.rank) as shared, count(a.rank) as na, count(b.rank) as nb, count(*) as every from single a full join distance b using (query, combination) group by 1), e as (select query, shared, round(shared::double / greatest(na, nb), 6) as share, round(shared::double / every, 6) as jaccard from o) "
query("overlap_ten_queries", f"with {_OVER} select * from e union all select '(mean)', sum(shared)::bigint, round(avg(share), 6), round(avg(jaccard), 6) from e")(lambda s, d: workloads.w4(s, d))
_ACC = f"""{_DR}, {_SKW}, {_SCELLS.format(_WSUM)}, {_PLAIN2.format(_SUM, '')}, firsts as (select combination, min(sample_id) as i from sc group by 1), seen as (select i, count(*) as n from cells join firsts using (combination) group by 1),
acc as (select r.i::int as i, coalesce(sum(n) over (order by r.i), 0)::bigint as found, (select count(*) from cells) as total from range(1, 11) r(i) left join seen using (i)), pct as (select i, found, total, round(100.0::double * found / total, 6) as pct from acc) """


@query("sampling_accuracy", f"with {_ACC} select * from pct")
def _accuracy(s, d):
    x, per = _run(s, d)
    return measures.sampling_accuracy(cube.level(matching.keyword_table("single", x.tf_hat(), x.keywords()), 2), settle(per, "per"), TAU)


query("samples_to_target", f"with {_ACC} select t::double as target_pct, (select min(i) from pct where pct >= t) as samples from (values (50), (80), (95)) v(t)")(lambda s, d: measures.samples_to(_accuracy(s, d), [50.0, 80.0, 95.0]))


@query("rank_shift", f"with {_DR}, {_SKW}, {_SCELLS.format(_WSUM)}, {_PLAIN2.format(_SUM, '')}, a as (select combination, (row_number() over (order by score desc, combination))::int as rank_full from cells qualify rank_full <= 20), m as (select combination, round(avg(score), 6) as score from sc group by 1), b as (select combination, (row_number() over (order by score desc, combination))::int as rank_sampled from m qualify rank_sampled <= 20) select combination, rank_full, rank_sampled, abs(rank_full - rank_sampled) as shift from a join b using (combination)")
def _shift(s, d):
    x, per = _run(s, d)
    full = matching.listed(cube.level(matching.keyword_table("single", x.tf_hat(), x.keywords()), 2), 20)
    return measures.rank_shift(full, matching.listed(sampling.combine(per), 20))


_CORR10 = _LIST(S.CORRELATION2, "correlation")
_W2 = f"{_TENL}, {_CORR10}, lists as (select query, 'single' as technique, rank, combination, score from single union all select query, 'distance', rank, combination, score from distance union all select query, 'correlation', rank, combination, score from correlation) "
_JUDGE = f"""{_W2}, lt2 as (select distinct query, combination, unnest(string_split(combination, ', ')) as term, len(string_split(combination, ', ')) as n from lists),
hold as (select l.query, l.combination, n, r.doc_id, max(quality) as quality from lt2 l join hat r on r.query = l.query and r.term = l.term join labels lb on lb.doc_id = r.doc_id group by 1, 2, 3, 4 having count(*) = n),
good as (select query, combination, (avg(quality::double) > 0.5)::int as useful from hold group by 1, 2)"""
query("label_judgements", f"with {_JUDGE} select query, combination, max(coalesce(useful, 0)) as useful from lists left join good using (query, combination) group by 1, 2")(
    lambda s, d: measures.label_judgements((b := workloads.ten_queries(s, d)).lists(), b.tf_hat, b.ranked, sources.load(s, d, "labels"))
)
_W5 = f"with {_JUDGE} select query, technique, round(avg(coalesce(useful, 0)::double), 6) as share_useful, avg(coalesce(useful, 0)::double) > 0.5 as accurate from lists left join good using (query, combination) group by 1, 2"
query("majority_accuracy", _W5)(lambda s, d: workloads.w5(s, d))


@query("cost_report")
def _cost(s, d):
    """Growth, stability and the ratio of engines from timed runs on the collections."""
    runs = settle(workloads.timed_engines(s, d, collections=("documents", "turns"), sizes=(100, 400, 1600), levels=(2,)), "runs")
    slopes = measures.growth(runs.withColumn("d", F.col("d").cast("double"))).select("engine", "collection", F.lit("slope").alias("measure"), F.col("slope").alias("value"))
    steady = measures.stability(runs).select("engine", F.lit("(all)").alias("collection"), F.lit("cv").alias("measure"), F.col("cv").alias("value"))
    ratios = measures.ratio(runs).groupBy("collection").agg(F.avg("ratio").alias("value")).select(F.lit("cube : apriori").alias("engine"), "collection", F.lit("ratio").alias("measure"), "value")
    return slopes.unionByName(steady).unionByName(ratios)


@query("sampling_gain")
def _gain(s, d):
    """Seconds of the full run over seconds on ten samples, for both engines."""
    full = workloads.timed_engines(s, d, collections=("documents",), levels=(2,))
    rows = [workloads.sampled_engines(s, d, e, levels=(2,), size=100) for e in ("cube", "apriori")]
    return measures.gain(full, rows[0].unionByName(rows[1]))


@query("work_counters", f"with {S.once(_TION, 'post', 'tf', 'ranked', 'hat', 'kw', 'th')}, {_PLAIN2.format(_SUM, '').replace('cells as', 'every as')}, {S.SINGLE2}, n as (select (select count(*) from every) as generated, (select count(*) from cells) as kept_corr, (select count(*) from cells where score >= 20) as kept_threshold) select 'cube' as engine, 2 as level, 1 as passes, *, generated - kept_threshold as pruned from n")
def _counters(s, d):
    x = session(s, d, ["tion"])
    v = matching.keyword_table("single", x.tf_hat(), x.keywords())
    every = settle(cube.level(v, 2), "every")
    kept = correlation.valid_sets(every, x.rho())
    return measures.counters(every, kept, kept.filter("score >= 20"), "cube", 2)


# --- workloads

query("wl_w1", " union all ".join(_PROFILE.format(n, COLLECTION_SQL[n]) for n in sources.COLLECTIONS))(lambda s, d: workloads.w1(s, d))
query("wl_w2", f"with {_W2} select * from lists")(lambda s, d: shown(workloads.w2(s, d)))
query("wl_w3", _W3)(lambda s, d: workloads.w3(s, d))
query("wl_w4", ORACLES["overlap_ten_queries"])(lambda s, d: workloads.w4(s, d))
query("wl_w5", _W5)(lambda s, d: workloads.w5(s, d))
for _i in (6, 7, 8, 9, 10, 11, 14, 15, 16):
    query(f"wl_w{_i}")(getattr(workloads, f"w{_i}"))
_DRAWN = S.draws(10, 1000, "(select count(*) from ranked)")


def _whole(collection: str, d: int) -> str:
    return f"""with post as (select doc_id, term from ({COLLECTION_SQL[collection]})), tf as materialized (select doc_id, term, count(*)::bigint as f from post group by 1, 2), rk as (select doc_id, sum(f)::double as score from tf group by 1),
ranked as materialized (select doc_id, (row_number() over (order by score desc, doc_id))::int as rank from rk qualify rank <= {d}), hat as materialized (select * from tf where doc_id in (select doc_id from ranked)),
kw as materialized (select term from hat group by 1 order by sum(f) desc, term limit 8), th as materialized (select * from hat where term in (select term from kw))"""


def _sets(rows: str, level: int, keys: str, agg: str) -> str:
    """Sets of a level of the rows of a table, grouped by keys (of the first alias) and combination."""
    names = "abc"[:level]
    joins = " ".join(f"join {rows} {y} on {' and '.join(f'{x}.{k} = {y}.{k}' for k in ('doc_id', *keys.split()))} and {x}.term < {y}.term" for x, y in zip(names, names[1:], strict=False))
    combination = " || ', ' || ".join(f"{x}.term" for x in names)
    return f"select {''.join(f'a.{k}, ' for k in keys.split())}{combination} as combination{agg} from {rows} a {joins} group by {', '.join([*(f'a.{k}' for k in keys.split()), combination])}"


_SAMPLED = "skw as materialized (select sample_id, h.term, (row_number() over (partition by sample_id order by sum(h.f * weight) desc, h.term))::int as rank from hat h join wt using (doc_id) group by 1, 2 qualify rank <= 8), sth as materialized (select w.sample_id, w.weight, h.doc_id, h.term from hat h join wt w using (doc_id) join skw k on k.sample_id = w.sample_id and k.term = h.term)"


def _accuracies(collection: str, level: int) -> str:
    return f"""select '{collection}' as collection, {level} as level, i, found, total, round(100.0::double * found / nullif(total, 0), 6) as pct from ({_whole(collection, 10000)},
cells as materialized ({_sets("th", level, "", "")}), {_DRAWN}, {_SAMPLED}, firsts as (select combination, min(sample_id) as i from ({_sets("sth", level, "sample_id", "")}) group by 1),
seen as (select i, count(*) as n from cells join firsts using (combination) group by 1)
select r.i::int as i, coalesce(sum(n) over (order by r.i), 0)::bigint as found, (select count(*) from cells) as total from range(1, 11) r(i) left join seen using (i))"""


_FIG3 = " union all ".join(f"({_accuracies(c, n)})" for c in workloads.SAMPLED for n in (2, 3))
query("wl_w12", _FIG3)(workloads.w12)
query("wl_w13", _FIG3)(workloads.w13)


@query("sample_scale_up", f"""{_whole("documents", 1000)}, cells as ({_sets("th", 2, "", ", count(*)::double as score")}), {S.draws(10, 100, "(select count(*) from ranked)")}, {_SAMPLED},
sc as ({_sets("sth", 2, "sample_id", ", sum(a.weight)::double as score")}), est as (select combination, round(sum(score) / 10.0::double * ((select count(*) from ranked)::double / 100), 6) as estimate from sc group by 1)
select combination, estimate, score from est full join cells using (combination)""")
def _scaled(s, d):
    return workloads.scale_up(s, d).select(F.array_join("combo", ", ").alias("combination"), "estimate", "score")


# --- formats, in and out

FORMATS = ("parquet", "orc", "json", "csv")


@query("source_formats", f"select format, count(*) as n, sum(length(text))::bigint as chars from benchmark, unnest({list(FORMATS)}) f(format) group by 1 union all select 'text', 1, max(length(text))::bigint from benchmark where item_id = (select min(item_id) from benchmark)")
def _formats(s, d):
    """A collection read from each format; the text format reads whole files as documents."""
    own = sources.load(s, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    base = f"{shared_folder(s)}/formats-{uuid.uuid4().hex}"
    out = None
    for kind in FORMATS:
        own.write.format(kind).options(**({"header": True, "escape": '"'} if kind == "csv" else {})).save(f"{base}/{kind}")
        part = sources.read_docs(s, f"{base}/{kind}", kind).agg(F.lit(kind).alias("format"), F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("chars"))
        out = part if out is None else out.unionByName(part)
    own.orderBy("doc_id").limit(1).select("text").coalesce(1).write.option("lineSep", " ").text(f"{base}/text")
    one = sources.read_docs(s, f"{base}/text", "text").agg(F.lit("text").alias("format"), F.count(F.lit(1)).alias("n"), F.sum(F.length("text") - 1).alias("chars"))
    return out.unionByName(one)


@query("sink_formats", f"with {CTE}, {_PLAIN2.format(_SUM, '')} select format, combination, score from cells, unnest({list(FORMATS)}) f(format)")
def _sinks(s, d):
    """Cells written to each format and read back."""
    cells = settle(cube.level(_vtab(s, d), 2).select("combo", "level", "score"), "sink-cells")
    base = f"{shared_folder(s)}/sinks-{uuid.uuid4().hex}"
    out = None
    for kind in FORMATS:
        sources.write(cells, f"{base}/{kind}", kind)
        reader = s.read.schema("combo string, level int, score double" if kind == "csv" else "combo array<string>, level int, score double")
        back = reader.format(kind).options(**({"header": True, "escape": '"'} if kind == "csv" else {})).load(f"{base}/{kind}")
        part = back.select(F.lit(kind).alias("format"), (F.col("combo") if kind == "csv" else F.array_join("combo", ", ")).alias("combination"), "score")
        out = part if out is None else out.unionByName(part)
    return out
