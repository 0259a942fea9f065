"""Relational operators around the methods, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from .. import sources
from ..operators import corpus
from ..plans import workloads
from ..schemas import settle
from . import core

QUERIES, ORACLES = {}, {}
C = F.col


def entry(name: str, f, sql: str | None = None):
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


def t(s, d, *names):
    """One table, or several."""
    found = [sources.load(s, d, n) for n in names]
    return found[0] if len(found) == 1 else found


def views(s, d, *names):
    for n in names:
        sources.load(s, d, n).createOrReplaceTempView(n)
    return s


def sql(name: str, text: str, *tables: str):
    """An entry whose statement both engines read alike."""
    entry(name, lambda s, d: views(s, d, *tables).sql(text), text)




def revenue():
    return C("l_extendedprice") * (1 - C("l_discount"))


def exact():
    """Exact sums: the same last digit in every engine and order."""
    return C("l_extendedprice").cast("decimal(18,2)") * (1 - C("l_discount").cast("decimal(18,2)"))


EXACT_SQL = "l_extendedprice::decimal(18,2) * (1 - l_discount::decimal(18,2))"


def micros():
    return F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', ts)")



entry("rel_r1_projection", lambda s, d: t(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(revenue(), 4).alias("price")), "select l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) as price from lineitem")
entry(
    "rel_r2_filter",
    lambda s, d: t(s, d, "lineitem").filter(C("l_discount").between(0.03, 0.07) & (C("l_quantity") < 24) & C("l_returnflag").isin("A", "R")).select("l_orderkey", "l_linenumber", "l_quantity"),
    "select l_orderkey, l_linenumber, l_quantity from lineitem where l_discount between 0.03 and 0.07 and l_quantity < 24 and l_returnflag in ('A', 'R')",
)
entry(
    "rel_r3_patterns",
    lambda s, d: t(s, d, "part").select("p_partkey", C("p_name").like("%red%").alias("a"), C("p_name").ilike("%RED%").alias("b"), C("p_name").rlike("^[a-m]").alias("c"), C("p_name").contains("plate").alias("e"), C("p_type").startswith("STANDARD").alias("f")),
    "select p_partkey, p_name like '%red%' as a, p_name ilike '%RED%' as b, regexp_matches(p_name, '^[a-m]') as c, contains(p_name, 'plate') as e, starts_with(p_type, 'STANDARD') as f from part",
)
entry(
    "rel_r4_nulls",
    lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left").select("doc_id", C("quality").isNull().alias("unknown"), F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("quality", F.lit(0)).alias("z"), C("quality").eqNullSafe(C("toxic")).alias("same")),
    "select doc_id, quality is null as unknown, coalesce(quality, -1) as q, nullif(quality, 0) as z, quality is not distinct from toxic as same from documents left join labels using (doc_id)",
)
entry(
    "rel_r5_conditional",
    lambda s, d: t(s, d, "orders").groupBy(F.when(C("o_orderpriority").isin("1-URGENT", "2-HIGH"), "high").when(C("o_totalprice") > 100000, "large").otherwise("rest").alias("class")).count(),
    "select case when o_orderpriority in ('1-URGENT', '2-HIGH') then 'high' when o_totalprice > 100000 then 'large' else 'rest' end as class, count(*) as count from orders group by 1",
)
entry(
    "rel_r6_broadcast_join",  # nation and region have 25 and 5 rows by definition
    lambda s, d: t(s, d, "customer").join(F.broadcast(t(s, d, "nation")), C("c_nationkey") == C("n_nationkey")).join(F.broadcast(t(s, d, "region")), C("n_regionkey") == C("r_regionkey")).select("c_custkey", "n_name", "r_name"),
    "select c_custkey, n_name, r_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
)
_OL = "select o_orderkey, count(*) as lines, round(sum(l_quantity), 2) as quantity from orders join lineitem on o_orderkey = l_orderkey group by 1"
entry("rel_r7_sort_merge_join", lambda s, d: t(s, d, "orders").hint("merge").join(t(s, d, "lineitem"), C("o_orderkey") == C("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity")), _OL)
entry(
    "rel_r8_shuffle_hash_join",
    lambda s, d: t(s, d, "lineitem").join(t(s, d, "part").hint("shuffle_hash"), C("l_partkey") == C("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")),
    "select p_brand, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1",
)
for _how in ("left", "right", "full"):
    entry(
        f"rel_r9_{_how}_outer",
        lambda s, d, h=_how: t(s, d, "labels").join(t(s, d, "supplier"), C("doc_id") == C("s_suppkey"), h).select("doc_id", "s_suppkey", "quality"),
        f"select doc_id, s_suppkey, quality from labels {_how} join supplier on doc_id = s_suppkey",
    )
entry("rel_r10_left_semi", lambda s, d: t(s, d, "customer").join(t(s, d, "orders").filter("o_totalprice > 200000"), C("c_custkey") == C("o_custkey"), "left_semi").select("c_custkey"), "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")
entry("rel_r11_left_anti", lambda s, d: t(s, d, "customer").join(t(s, d, "orders"), C("c_custkey") == C("o_custkey"), "left_anti").select("c_custkey"), "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
sql("rel_r11_not_in", "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_custkey is not null)", "customer", "orders")


def _theta(s, d) -> DataFrame:
    parts = t(s, d, "lineitem").join(t(s, d, "part"), C("l_partkey") == C("p_partkey")).select("l_orderkey", "p_name").distinct()
    a, b = parts.alias("a"), parts.alias("b")
    pairs = a.join(b, (C("a.l_orderkey") == C("b.l_orderkey")) & (C("a.p_name") < C("b.p_name")))
    return pairs.groupBy(C("a.p_name").alias("x"), C("b.p_name").alias("y")).agg(F.count(F.lit(1)).alias("orders"))


entry("rel_r12_theta_self_join", _theta, "with p as (select distinct l_orderkey, p_name from lineitem join part on l_partkey = p_partkey) select a.p_name as x, b.p_name as y, count(*) as orders from p a join p b on a.l_orderkey = b.l_orderkey and a.p_name < b.p_name group by 1, 2")


def _band(s, d, bucketed: bool) -> DataFrame:
    e = t(s, d, "events").select("event_id", "user_id", micros().alias("x"))
    width = 600 * 1_000_000
    a, b = e.select(*[C(c).alias(f"a_{c}") for c in e.columns]), e.select(*[C(c).alias(f"b_{c}") for c in e.columns])
    on = (C("a_user_id") == C("b_user_id")) & (C("a_event_id") < C("b_event_id")) & (F.abs(C("a_x") - C("b_x")) <= width)
    if bucketed:
        a = a.withColumn("cell", F.explode(F.array(*[F.floor(C("a_x") / width) + k for k in (-1, 0, 1)])))
        b = b.withColumn("b_cell", F.floor(C("b_x") / width))
        on = on & (C("cell") == C("b_cell"))
    return a.join(b, on).select("a_event_id", "b_event_id")


_BAND = "select a.event_id as a_event_id, b.event_id as b_event_id from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000"
entry("rel_r13_band_join", lambda s, d: _band(s, d, False), _BAND)
entry("rel_r13_band_join_bucketed", lambda s, d: _band(s, d, True), _BAND)


def _interval(s, d) -> DataFrame:
    e = t(s, d, "events")
    a = e.filter("event_type = 'click'").select(C("event_id").alias("click"), C("user_id").alias("u"), C("ts").alias("t0"))
    b = e.filter("event_type = 'purchase'").select(C("event_id").alias("purchase"), "user_id", "ts")
    return a.join(b, (C("u") == C("user_id")) & (C("ts") > C("t0")) & (C("ts") <= C("t0") + F.expr("interval 1 day"))).select("click", "purchase")


entry("rel_r14_interval_join", _interval, "select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 day where a.event_type = 'click' and b.event_type = 'purchase'")


def _as_of(s, d) -> DataFrame:
    """One pass: views and purchases of a user in order, the last view carried along."""
    e = t(s, d, "events").filter(C("event_type").isin("view", "purchase"))
    order = Window.partitionBy("user_id").orderBy("ts", F.when(C("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = e.withColumn("view_ts", F.last(F.when(C("event_type") == "view", C("ts")), ignorenulls=True).over(order))
    return seen.filter("event_type = 'purchase'").select("event_id", F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', view_ts)").alias("view_us"))


entry("rel_r15_as_of_join", _as_of, "select p.event_id, (select max(epoch_us(v.ts)) from events v where v.event_type = 'view' and v.user_id = p.user_id and v.ts <= p.ts) as view_us from events p where p.event_type = 'purchase'")
entry("rel_r16_cross_join", lambda s, d: (r := t(s, d, "region")).select(C("r_name").alias("a")).crossJoin(r.select(C("r_name").alias("b"))), "select x.r_name as a, y.r_name as b from region x cross join region y")
# Spark drops the order of a lateral subquery that doesn't return what it orders by, so this one returns the price too
entry(
    "rel_r17_lateral",
    lambda s, d: views(s, d, "customer", "orders").sql("select c_custkey, best.o_orderkey from customer, lateral (select o_orderkey, o_totalprice from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey nulls last limit 1) best"),
    "select c_custkey, best.o_orderkey from customer, lateral (select o_orderkey from orders where o_custkey = c_custkey order by o_totalprice desc, o_orderkey limit 1) best",
)
entry(
    "rel_r18_explode",
    lambda s, d: t(s, d, "benchmark").select("item_id", F.posexplode_outer(F.split("text", " ")).alias("pos", "word")).groupBy("item_id").agg(F.count("word").alias("words"), F.max("pos").cast("long").alias("last")),
    "select item_id, len(string_split(text, ' ')) as words, len(string_split(text, ' ')) - 1 as last from benchmark",
)
entry(
    "rel_r18_inline_stack",
    lambda s, d: t(s, d, "region").select("r_regionkey", F.inline(F.array(F.struct(F.lit("name").alias("k"), C("r_name").alias("v")), F.struct(F.lit("length").alias("k"), F.length("r_name").cast("string").alias("v"))))).union(t(s, d, "region").select("r_regionkey", F.stack(F.lit(1), F.lit("upper"), F.upper("r_name")).alias("k", "v"))),
    "select r_regionkey, 'name' as k, r_name as v from region union all select r_regionkey, 'length', length(r_name)::varchar from region union all select r_regionkey, 'upper', upper(r_name) from region",
)
entry(
    "rel_r19_hash_aggregate",
    lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.round(F.sum("l_quantity"), 2).alias("sum_qty"), F.sum(exact()).cast("double").alias("revenue"), F.round(F.avg("l_discount"), 6).alias("avg_disc"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"), F.count(F.lit(1)).alias("n")),
    f"select l_returnflag, l_linestatus, round(sum(l_quantity), 2) as sum_qty, sum({EXACT_SQL})::double as revenue, round(avg(l_discount), 6) as avg_disc, min(l_quantity) as least, max(l_quantity) as most, count(*) as n from lineitem group by 1, 2",
)
entry(
    "rel_r20_collect",
    lambda s, d: t(s, d, "lineitem").join(t(s, d, "part"), C("l_partkey") == C("p_partkey")).groupBy("l_orderkey").agg(F.array_join(F.sort_array(F.collect_list("p_name")), "|").alias("all_names"), F.size(F.collect_set("p_name")).cast("long").alias("names"), F.max("p_name").alias("last_name")),
    "select l_orderkey, string_agg(p_name, '|' order by p_name) as all_names, count(distinct p_name) as names, max(p_name) as last_name from lineitem join part on l_partkey = p_partkey group by 1",
)
entry("rel_r21_distinct_aggregates", lambda s, d: t(s, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("types"), F.count(F.lit(1)).alias("n")), "select ts::date::varchar as day, count(distinct user_id) as users, count(distinct event_type) as types, count(*) as n from events group by 1")
entry("rel_r22_approximate", lambda s, d: t(s, d, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", [0.25, 0.5, 0.75], 10000).alias("quartiles")))
entry(
    "rel_r23_statistics",
    lambda s, d: t(s, d, "lineitem").agg(*[F.round(f, 4).alias(n) for n, f in {"sp": F.stddev_pop("l_quantity"), "ss": F.stddev_samp("l_quantity"), "vp": F.var_pop("l_quantity"), "c": F.corr("l_quantity", "l_extendedprice"), "cv": F.covar_pop("l_quantity", "l_discount"), "slope": F.regr_slope("l_extendedprice", "l_quantity"), "r2": F.regr_r2("l_extendedprice", "l_quantity")}.items()]),
    "select round(stddev_pop(l_quantity), 4) as sp, round(stddev_samp(l_quantity), 4) as ss, round(var_pop(l_quantity), 4) as vp, round(corr(l_quantity, l_extendedprice), 4) as c, round(covar_pop(l_quantity, l_discount), 4) as cv, round(regr_slope(l_extendedprice, l_quantity), 4) as slope, round(regr_r2(l_extendedprice, l_quantity), 4) as r2 from lineitem",
)
entry(
    "rel_r24_conditional_aggregates",
    lambda s, d: t(s, d, "events").groupBy("user_id").agg(F.count_if(C("event_type") == "click").alias("clicks"), F.sum(F.when(C("event_type") == "view", 1).otherwise(0)).alias("views"), F.min_by("event_id", F.struct("value", "event_id")).alias("cheapest"), F.max_by("event_id", F.struct("value", "event_id")).alias("dearest")),
    "select user_id, count(*) filter (where event_type = 'click') as clicks, count(*) filter (where event_type = 'view') as views, arg_min(event_id, (value, event_id)) as cheapest, arg_max(event_id, (value, event_id)) as dearest from events group by 1",
)
entry("rel_r25_exact_quantiles", lambda s, d: t(s, d, "orders").groupBy("o_orderstatus").agg(F.round(F.median("o_totalprice"), 4).alias("middle"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90")), "select o_orderstatus, round(median(o_totalprice), 4) as middle, round(quantile_cont(o_totalprice, 0.9), 4) as p90 from orders group by 1")
_TYPE_BIT = "case event_type when 'click' then 1 when 'error' then 2 when 'purchase' then 4 when 'signup' then 8 else 16 end"
entry("rel_r26_bit_aggregates", lambda s, d: t(s, d, "events").withColumn("b", F.expr(_TYPE_BIT)).groupBy("user_id").agg(F.bit_or("b").alias("any_of"), F.bit_and("b").alias("all_of"), F.bit_xor("b").alias("odd_of")), f"select user_id, bit_or(b) as any_of, bit_and(b) as all_of, bit_xor(b) as odd_of from (select user_id, {_TYPE_BIT} as b from events) group by 1")
entry("rel_r27_grouping_sets", lambda s, d: (x := t(s, d, "documents")).groupingSets([[x.lang], [x.source], []], x.lang, x.source).agg(F.count(F.lit(1)).alias("n")), "select lang, source, count(*) as n from documents group by grouping sets ((lang), (source), ())")
entry("rel_r28_cube", lambda s, d: t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("g")), "select l_returnflag, l_linestatus, count(*) as n, grouping_id(l_returnflag, l_linestatus)::bigint as g from lineitem group by cube (l_returnflag, l_linestatus)")
entry("rel_r29_rollup", lambda s, d: t(s, d, "customer").join(t(s, d, "nation"), C("c_nationkey") == C("n_nationkey")).join(t(s, d, "region"), C("n_regionkey") == C("r_regionkey")).rollup("r_name", "n_name").agg(F.round(F.sum("c_acctbal"), 2).alias("balance")), "select r_name, n_name, round(sum(c_acctbal), 2) as balance from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")
entry("rel_r30_pivot", lambda s, d: t(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))), "select user_id, nullif(count(*) filter (where event_type = 'click'), 0) as click, nullif(count(*) filter (where event_type = 'purchase'), 0) as purchase from events group by 1")
entry("rel_r30_unpivot", lambda s, d: t(s, d, "part").unpivot("p_partkey", [C("p_brand").alias("brand"), C("p_type").alias("type")], "k", "v"), "select p_partkey, 'brand' as k, p_brand as v from part union all select p_partkey, 'type', p_type from part")
entry("rel_r31_having", lambda s, d: corpus.term_freq(t(s, d, "documents")).groupBy("term").agg(F.count(F.lit(1)).alias("df")).filter("df >= 50"), r"select term, count(*) as df from (select distinct doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) as term from documents) group by 1 having count(*) >= 50")


def _ranks(s, d) -> DataFrame:
    w = Window.partitionBy("o_orderpriority").orderBy(C("o_totalprice").desc(), "o_orderkey")
    return t(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


entry("rel_r32_ranking_windows", _ranks, "select o_orderkey, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over w as quarter, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from orders window w as (partition by o_orderpriority order by o_totalprice desc, o_orderkey)")


def _offsets(s, d) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    every = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after2"), F.first_value("event_id").over(every).alias("first_one"), F.last_value("event_id").over(every).alias("last_one"), F.nth_value("event_id", 2).over(every).alias("second"))


entry("rel_r33_offset_windows", _offsets, "select event_id, lag(event_id) over w as before, lead(event_id, 2) over w as after2, first_value(event_id) over e as first_one, last_value(event_id) over e as last_one, nth_value(event_id, 2) over e as second from events window w as (partition by user_id order by ts, event_id), e as (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following)")


def _frames(s, d) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"), F.round(F.sum("o_totalprice").over(w.rowsBetween(-1, 1)), 2).alias("sliding"))


entry("rel_r34_row_frames", _frames, "select o_orderkey, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and current row), 2) as running, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows between 1 preceding and 1 following), 2) as sliding from orders")
entry(
    "rel_r35_range_frames",
    lambda s, d: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(micros()).rangeBetween(-7 * 86400 * 1_000_000, 0)).alias("week")),
    "select event_id, count(*) over (partition by user_id order by ts range between interval 7 days preceding and current row) as week from events",
)
entry("rel_r36_sort", lambda s, d: t(s, d, "documents").join(t(s, d, "labels"), "doc_id", "left").select("doc_id", F.row_number().over(Window.orderBy(C("quality").asc_nulls_last(), C("doc_id").desc())).alias("place")).orderBy("place"), "select doc_id, row_number() over (order by quality asc nulls last, doc_id desc) as place from documents left join labels using (doc_id)")
entry("rel_r37_limit_offset", lambda s, d: t(s, d, "orders").orderBy(C("o_totalprice").desc(), "o_orderkey").offset(5).limit(10).select("o_orderkey", "o_totalprice"), "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10 offset 5")
entry("rel_r38_top_k_by_group", lambda s, d: t(s, d, "part").select("p_brand", "p_partkey", F.row_number().over(Window.partitionBy("p_brand").orderBy(C("p_retailprice").desc(), "p_partkey")).alias("place")).filter("place <= 3"), "select p_brand, p_partkey, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) as place from part qualify place <= 3")
entry("rel_r39_unions", lambda s, d: (x := t(s, d, "nation").select(C("n_name").alias("name"))).union(y := t(s, d, "region").select(C("r_name").alias("name"))).unionByName(y).union(x).groupBy("name").count(), "select name, count(*) as count from (select n_name as name from nation union all select r_name from region union all select r_name from region union all select n_name from nation) group by 1")
sql("rel_r39_union_distinct", "select c_nationkey as k from customer union select s_nationkey from supplier", "customer", "supplier")
for _n, _op in (("intersect", "intersect"), ("intersect_all", "intersectAll"), ("except", "subtract"), ("except_all", "exceptAll")):
    entry(
        f"rel_r40_{_n}",
        lambda s, d, o=_op: getattr(t(s, d, "customer").select(C("c_nationkey").alias("k")), o)(t(s, d, "supplier").select("s_nationkey")),
        f"select c_nationkey as k from customer {_n.replace('_', ' ')} select s_nationkey from supplier",
    )
entry("rel_r41_drop_duplicates", lambda s, d: t(s, d, "documents").select("lang", "text").dropDuplicates(["text"]).agg(F.count(F.lit(1)).alias("texts")), "select count(distinct text) as texts from documents")
sql("rel_r42_subqueries", "select o_orderkey, (select count(*) from nation) as nations from orders o where o_totalprice > (select avg(i.o_totalprice) from orders i where i.o_custkey = o.o_custkey) and o_custkey in (select c_custkey from customer where c_mktsegment = 'BUILDING') and exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity > 30)", "orders", "nation", "customer", "lineitem")
entry(
    "rel_r43_recursive_cte",
    lambda s, d: s.sql("with recursive cells(combo, last, n) as (select chr(96 + id), id, 1 from range(1, 6) union all select concat(combo, ', ', chr(96 + k.id)), k.id, n + 1 from cells join range(1, 6) k on k.id > last) select combo as combination, cast(n as int) as level from cells"),
    "with recursive cells(combo, last, n) as (select chr((96 + id)::int), id, 1 from range(1, 6) a(id) union all select combo || ', ' || chr((96 + k.id)::int), k.id, n + 1 from cells join range(1, 6) k(id) on k.id > last) select combo as combination, n::int as level from cells",
)
sql("rel_r43_cte", "with big as (select o_custkey, count(*) as n from orders group by 1), top as (select * from big where n >= 5) select c_mktsegment, count(*) as customers from top join customer on c_custkey = o_custkey group by 1", "orders", "customer")
entry("rel_r44_sampling", lambda s, d: (x := t(s, d, "orders")).sample(True, 0.2, 7).select("o_orderkey").union(x.sampleBy("o_orderstatus", {"F": 0.1, "O": 0.2}, 7).select("o_orderkey")).union(views(s, d, "orders").sql("select o_orderkey from orders tablesample (10 percent) repeatable (7)")).union(x.randomSplit([0.5, 0.5], 7)[0].select("o_orderkey")))
entry("rel_r44_hash_sample", lambda s, d: t(s, d, "orders").filter(F.conv(F.substring(F.md5(C("o_orderkey").cast("string").cast("binary")), 1, 2), 16, 10).cast("int") < 64).select("o_orderkey"), "select o_orderkey from orders where ('0x' || substr(md5(o_orderkey::varchar), 1, 2))::int < 64")


def _star(s, d) -> DataFrame:
    lines = t(s, d, "lineitem").join(t(s, d, "part"), C("l_partkey") == C("p_partkey")).join(t(s, d, "orders"), C("l_orderkey") == C("o_orderkey")).join(t(s, d, "customer"), C("o_custkey") == C("c_custkey"))
    named = lines.join(t(s, d, "nation"), C("c_nationkey") == C("n_nationkey")).join(t(s, d, "region"), C("n_regionkey") == C("r_regionkey"))
    return named.groupBy("r_name", "p_brand").agg(F.sum(exact()).cast("double").alias("revenue"))


entry("rel_r45_star", _star, f"select r_name, p_brand, sum({EXACT_SQL})::double as revenue from lineitem join part on l_partkey = p_partkey join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1, 2")


def _observed(s, d) -> DataFrame:
    seen = Observation("work")
    rows = t(s, d, "orders").observe(seen, F.count(F.lit(1)).alias("n"), F.max("o_totalprice").alias("most")).filter("o_totalprice > 1000")
    kept = settle(rows.select("o_orderkey"), "observed")
    return s.createDataFrame([(seen.get["n"], kept.count())], "seen long, kept long")


entry("rel_r46_observe", _observed, "select (select count(*) from orders) as seen, count(*) as kept from orders where o_totalprice > 1000")
entry("rel_r47_layouts", lambda s, d: t(s, d, "orders").repartition(6, "o_custkey").sortWithinPartitions("o_custkey").coalesce(3).repartitionByRange(4, "o_orderkey").hint("rebalance").select("o_orderkey", "o_custkey"), "select o_orderkey, o_custkey from orders")


def _checkpointed(s, d) -> DataFrame:
    from ..schemas import shared_folder

    shared_folder(s)
    kept = t(s, d, "orders").filter("o_totalprice > 1000").persist()
    return kept.groupBy("o_orderstatus").count().checkpoint()


entry("rel_r48_persist_checkpoint", _checkpointed, "select o_orderstatus, count(*) as count from orders where o_totalprice > 1000 group by 1")
entry("rel_keyword_sets_shared", lambda s, d: (b := workloads.ten_queries(s, d).keywords).filter("query = 'thintion'").select("term").intersect(b.filter("query = 'that'").select("term")), f"with {core.CTE10} select term from kw where query = 'thintion' intersect select term from kw where query = 'that'")
