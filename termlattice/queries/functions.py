"""Scalar and higher-order functions, and the user functions beside their native twins."""

from __future__ import annotations

import re

from pyspark.sql import functions as F

from .. import functions as U
from .. import sources
from ..operators import corpus, lattice, matching
from . import sql as S
from .core import _HTML, CTE, WINDOWS_SQL, _vtab, session

QUERIES, ORACLES = {}, {}
C, L = F.col, F.lit


def entry(name, f, sql=None):
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


def t(s, d, n):
    return sources.load(s, d, n)


def columns(name: str, table: str, key: str, spec: dict[str, tuple]):
    """spec: output column -> (Spark expression as SQL text, DuckDB expression)."""
    arrow = lambda x: re.sub(r"\b(\w) -> ", r"lambda \1: ", re.sub(r"\((\w), (\w)\) -> ", r"lambda \1, \2: ", x))
    spec = {k: (a, arrow(b)) for k, (a, b) in spec.items()}
    entry(name, lambda s, d: t(s, d, table).select(key, *[F.expr(a).alias(k) for k, (a, _) in spec.items()]), f"select {key}, " + ", ".join(f"{b} as {k}" for k, (_, b) in spec.items()) + f" from {table}")


same = lambda *e: {f"c{i}": (x, x) for i, x in enumerate(e)}
columns("fn_f1_strings", "part", "p_partkey", same("lower(p_brand)", "upper(p_name)", "length(p_name)", "substring(p_name, 2, 3)", "trim(p_name)", "lpad(p_name, 20, '*')", "reverse(p_name)", "concat(p_name, '/', p_brand)", "concat_ws('-', p_name, p_type)", "split_part(p_name, ' ', 1)", "translate(p_name, 'abc', 'xyz')", "replace(p_name, 'e', 'E')", "instr(p_name, 'a')", "repeat(p_brand, 2)", "left(p_name, 4)", "ascii(p_name)") | {"title": ("initcap(p_name)", "array_to_string(list_transform(string_split(p_name, ' '), x -> upper(x[1]) || lower(x[2:])), ' ')")})
columns("fn_f2_regex", "documents", "doc_id", {
    "first": (r"regexp_extract(text, '([a-z]+)', 1)", "regexp_extract(text, '([a-z]+)', 1)"),
    "n": (r"cast(regexp_count(text, '[0-9]+') as bigint)", "len(regexp_extract_all(text, '[0-9]+'))"),
    "words": (r"cast(size(regexp_extract_all(text, '([A-Z][a-z]+)', 1)) as bigint)", "len(regexp_extract_all(text, '([A-Z][a-z]+)', 1))"),
    "bare": (r"md5(regexp_replace(text, '[^a-z]+', '-'))", "md5(regexp_replace(text, '[^a-z]+', '-', 'g'))"),
    "hit": (r"rlike(text, 'tion [a-z]')", "regexp_matches(text, 'tion [a-z]')"),
})
columns("fn_f3_hashes", "part", "p_partkey", {
    "distance": ("levenshtein(p_name, 'red plate')", "levenshtein(p_name, 'red plate')"), "m": ("md5(p_name)", "md5(p_name)"), "s": ("sha2(p_name, 256)", "sha256(p_name)"),
    "h": ("lower(hex(p_partkey))", "lower(to_hex(p_partkey))"), "draw": ("cast(conv(substr(md5(p_name), 1, 8), 16, 10) as bigint)", "('0x' || substr(md5(p_name), 1, 8))::bigint"),
})
entry("fn_f3_spark_hashes", lambda s, d: t(s, d, "part").select("p_partkey", F.crc32(C("p_name").cast("binary")).alias("crc"), F.xxhash64("p_name").alias("xx"), F.hash("p_name").alias("m3"), F.soundex("p_name").alias("sound")))
columns("fn_f4_math", "customer", "c_custkey", {
    k: (f"round({a}, 6)", f"round({b or a}, 6)")
    for k, a, b in [
        ("a", "sqrt(abs(c_acctbal))", None), ("b", "pow(c_custkey, 0.5)", None), ("c", "exp(c_nationkey / 10.0D)", "exp(c_nationkey / 10.0::double)"), ("e", "ln(c_custkey + 1)", None), ("f", "log2(c_custkey + 1)", None), ("g", "log10(c_custkey + 1)", None),
        ("h", "floor(c_acctbal)", None), ("i", "ceil(c_acctbal)", None), ("j", "pmod(c_nationkey - 10, 7)", "((c_nationkey - 10) % 7 + 7) % 7"), ("k", "sign(c_acctbal)", None), ("l", "greatest(c_acctbal, 0, c_custkey)", None), ("m", "least(c_acctbal, 100)", None),
        ("n", "hypot(3.0D, c_nationkey)", "sqrt(9.0::double + c_nationkey * c_nationkey)"), ("o", "factorial(c_nationkey % 10)", "factorial((c_nationkey % 10)::int)"), ("p", "try_divide(c_acctbal, c_nationkey)", "c_acctbal / nullif(c_nationkey, 0)"),
    ]
})
entry("fn_f5_decimals", lambda s, d: t(s, d, "orders").agg(F.sum((C("o_orderkey").cast("decimal(18,0)") * C("o_custkey").cast("decimal(18,0)"))).cast("decimal(38,0)").cast("string").alias("q"), F.max(F.try_add(C("o_orderkey"), L(1))).alias("top"), F.max(F.try_multiply(C("o_orderkey"), L(2))).alias("two")), "select sum(o_orderkey::hugeint * o_custkey)::varchar as q, max(o_orderkey + 1) as top, max(o_orderkey * 2) as two from orders")
columns("fn_f6_dates", "orders", "o_orderkey", {
    "month": ("cast(date_trunc('month', o_orderdate) as date) || ''", "date_trunc('month', o_orderdate)::date::varchar"), "y": ("year(o_orderdate)", "year(o_orderdate)"), "m": ("month(o_orderdate)", "month(o_orderdate)"), "w": ("dayofweek(o_orderdate) - 1", "dayofweek(o_orderdate)"), "h": ("hour(o_orderdate)", "hour(o_orderdate)"),
    "gone": ("datediff(date'2000-01-01', o_orderdate)", "date_diff('day', o_orderdate::date, date '2000-01-01')"), "later": ("cast(add_months(o_orderdate, 2) as string)", "(o_orderdate::date + interval 2 month)::date::varchar"), "u": ("unix_timestamp(o_orderdate)", "epoch(o_orderdate)::bigint"), "hours": ("timestampdiff(HOUR, timestamp'1990-01-01 00:00:00', o_orderdate)", "date_sub('hour', timestamp '1990-01-01', o_orderdate::timestamp)"),
    "plus": ("unix_timestamp(o_orderdate + make_interval(0, 0, 0, 3, 4, 0, 0))", "epoch(o_orderdate + interval 3 day + interval 4 hour)::bigint"),
})
_ARR = "split(text, ' ')", "string_split(text, ' ')"
columns("fn_f7_arrays", "benchmark", "item_id", {
    "n": (f"cast(size({_ARR[0]}) as bigint)", f"len({_ARR[1]})"), "sorted": (f"array_join(sort_array({_ARR[0]}), '|')", f"array_to_string(list_sort({_ARR[1]}), '|')"), "low": (f"array_min({_ARR[0]})", f"list_aggregate({_ARR[1]}, 'min')"), "high": (f"array_max({_ARR[0]})", f"list_aggregate({_ARR[1]}, 'max')"),
    "d": (f"cast(size(array_distinct({_ARR[0]})) as bigint)", f"len(list_distinct({_ARR[1]}))"), "has": (f"array_contains({_ARR[0]}, 'the')", f"list_contains({_ARR[1]}, 'the')"), "at": (f"element_at({_ARR[0]}, 2)", f"{_ARR[1]}[2]"), "cut": (f"array_join(slice({_ARR[0]}, 2, 3), '|')", f"array_to_string({_ARR[1]}[2:4], '|')"),
    "seq": ("array_join(sequence(1, 5), '|')", "'1|2|3|4|5'"), "back": (f"array_join(reverse({_ARR[0]}), '|')", f"array_to_string(list_reverse({_ARR[1]}), '|')"), "more": (f"array_join(array_append({_ARR[0]}, 'z'), '|')", f"array_to_string(list_append({_ARR[1]}, 'z'), '|')"), "less": (f"array_join(array_remove({_ARR[0]}, 'the'), '|')", f"array_to_string(list_filter({_ARR[1]}, x -> x <> 'the'), '|')"),
    "place": (f"cast(array_position({_ARR[0]}, 'the') as int)", f"coalesce(list_position({_ARR[1]}, 'the'), 0)"), "flat": (f"cast(size(flatten(array({_ARR[0]}, {_ARR[0]}))) as bigint)", f"len(flatten([{_ARR[1]}, {_ARR[1]}]))"), "zip": (f"arrays_zip({_ARR[0]}, sequence(1, 300))[1]['1']", "2"),
})
_B = "split('the of and to in', ' ')", "string_split('the of and to in', ' ')"
columns("fn_f8_array_sets", "benchmark", "item_id", {
    "u": (f"cast(size(array_union({_ARR[0]}, {_B[0]})) as bigint)", f"len(list_distinct(list_concat({_ARR[1]}, {_B[1]})))"), "i": (f"array_join(sort_array(array_intersect({_ARR[0]}, {_B[0]})), '|')", f"array_to_string(list_sort(list_intersect({_ARR[1]}, {_B[1]})), '|')"),
    "x": (f"cast(size(array_except({_ARR[0]}, {_B[0]})) as bigint)", f"len(list_filter(list_distinct({_ARR[1]}), w -> not list_contains({_B[1]}, w)))"), "o": (f"arrays_overlap({_ARR[0]}, {_B[0]})", f"list_has_any({_ARR[1]}, {_B[1]})"),
})
columns("fn_f9_higher_order", "benchmark", "item_id", {
    "t": (f"array_join(transform({_ARR[0]}, x -> reverse(x)), '|')", f"array_to_string(list_transform({_ARR[1]}, x -> reverse(x)), '|')"), "f": (f"cast(size(filter({_ARR[0]}, x -> length(x) > 4)) as bigint)", f"len(list_filter({_ARR[1]}, x -> length(x) > 4))"),
    "e": (f"exists({_ARR[0]}, x -> length(x) > 9)", f"len(list_filter({_ARR[1]}, x -> length(x) > 9)) > 0"), "a": (f"forall({_ARR[0]}, x -> length(x) > 1)", f"len(list_filter({_ARR[1]}, x -> length(x) <= 1)) = 0"),
    "g": (f"aggregate({_ARR[0]}, 0, (acc, x) -> acc + length(x))", f"list_sum(list_transform({_ARR[1]}, x -> length(x)))::int"), "z": (f"array_join(zip_with({_ARR[0]}, sequence(1, size({_ARR[0]})), (x, i) -> concat(x, i)), '|')", f"array_to_string(list_transform({_ARR[1]}, (x, i) -> x || i), '|')"),
    "s": (f"array_join(array_sort({_ARR[0]}, (x, y) -> case when length(x) < length(y) then -1 when length(x) > length(y) then 1 when x < y then -1 when x > y then 1 else 0 end), '|')", f"array_to_string(list_transform(list_sort(list_transform({_ARR[1]}, x -> {{'n': length(x), 'w': x}})), r -> r.w), '|')"),
})
entry(
    "fn_f10_maps",
    lambda s, d: corpus.vectors(corpus.term_freq(t(s, d, "benchmark").withColumnRenamed("item_id", "doc_id"))).select(
        "doc_id", F.array_join(F.sort_array(F.map_keys("vector")), "|").alias("keys"), F.aggregate(F.map_values(F.transform_values("vector", lambda k, v: v * 2)), L(0).cast("long"), lambda a, x: a + x).alias("twice"),
        F.size(F.map_filter("vector", lambda k, v: v > 1)).cast("long").alias("repeated"), F.map_contains_key("vector", "the").alias("has"), F.size(F.map_concat(F.map_filter("vector", lambda k, v: k < "m"), F.map_from_arrays(F.array(L("~")), F.array(L(1).cast("long"))))).cast("long").alias("joined"),
        F.aggregate(F.map_values(F.map_zip_with("vector", "vector", lambda k, a, b: a * b)), L(0).cast("long"), lambda a, x: a + x).alias("square")),
    r"with tf as (select item_id as doc_id, term, count(*) as f from (select item_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) as term from benchmark) group by 1, 2) select doc_id, string_agg(term, '|' order by term) as keys, (sum(f) * 2)::bigint as twice, count(*) filter (where f > 1) as repeated, bool_or(term = 'the') as has, count(*) filter (where term < 'm') + 1 as joined, sum(f * f)::bigint as square from tf group by 1",
)
entry(
    "fn_f11_json",
    lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k bigint")["k"].alias("b"), F.from_json(F.to_json(F.struct("event_id", F.named_struct(L("x"), C("user_id")).alias("in"))), "event_id bigint, `in` struct<x: bigint>")["in"]["x"].alias("c"), F.json_tuple("props", "k").alias("e")),
    "select event_id, (props->>'$.k')::bigint as a, (props->>'$.k')::bigint as b, user_id as c, props->>'$.k' as e from events",
)
columns("fn_f12_bits", "orders", "o_orderkey", {"l": ("shiftleft(o_orderkey, 3)", "o_orderkey << 3"), "r": ("shiftright(o_orderkey, 2)", "o_orderkey >> 2"), "n": ("bit_count(o_orderkey)", "bit_count(o_orderkey)::int"), "g": ("cast(bit_get(o_orderkey, 1) as int)", "((o_orderkey >> 1) & 1)::int"), "a": ("o_orderkey & 12", "o_orderkey & 12"), "o": ("o_orderkey | 5", "o_orderkey | 5"), "x": ("o_orderkey ^ 9", "xor(o_orderkey, 9)"), "i": ("~o_orderkey", "~o_orderkey")})


def _cosine(s, d):
    e = t(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    first = F.array(*[L(float(i % 5) - 2) for i in range(64)])
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), L(0.0), lambda acc, x: acc + x)
    return e.select("vec_id", F.round(dot(C("v"), first), 5).alias("dot"), F.round(F.sqrt(dot(C("v"), C("v"))), 5).alias("norm"), F.round(dot(C("v"), first) / (F.sqrt(dot(C("v"), C("v"))) * F.sqrt(dot(first, first))), 5).alias("cosine"))


entry("fn_f13_vectors", _cosine, "with q as (select list_transform(range(0, 64), lambda i: (i % 5 - 2)::double) as q), e as (select vec_id, list_transform(embedding, lambda x: x::double) as v from embeddings) select vec_id, round(list_dot_product(v, q), 5) as dot, round(sqrt(list_dot_product(v, v)), 5) as norm, round(list_dot_product(v, q) / (sqrt(list_dot_product(v, v)) * sqrt(list_dot_product(q, q))), 5) as cosine from e cross join q")
entry(
    "fn_f14_urls",
    lambda s, d: t(s, d, "pages").select("page_id", F.parse_url("url", L("HOST")).alias("host"), F.parse_url("url", L("PATH")).alias("path"), F.parse_url("url", L("QUERY")).alias("query"), F.url_decode(F.url_encode("url")).alias("same"), F.length(sources.strip_html(C("html"))).cast("long").alias("chars")),
    rf"select page_id, regexp_extract(url, '://([^/?#]*)', 1) as host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) as path, nullif(regexp_extract(url, '\?([^#]*)', 1), '') as query, url as same, length(h.text) as chars from pages join ({_HTML}) h on h.doc_id = page_id",
)
entry(
    "fn_f15_combinatorics",
    lambda s, d: t(s, d, "supplier").select("s_suppkey", (C("s_suppkey") % 15 + 1).alias("id")).select("s_suppkey", C("id").alias("mask"), F.array_join(lattice.mask_to_combo(C("id"), (n := F.array(*[L(x) for x in "abcd"]))), "").alias("combo"), lattice.combo_to_mask(lattice.mask_to_combo(C("id"), n), n).alias("back"), lattice.n_choose(C("id"), L(2)).alias("pairs"), F.size(lattice.combos(F.transform(F.sequence(L(1), C("id").cast("int")), lambda x: x.cast("string")), 2)).cast("long").alias("counted")),
    "select s_suppkey, m as mask, (case when m & 1 <> 0 then 'a' else '' end) || (case when m & 2 <> 0 then 'b' else '' end) || (case when m & 4 <> 0 then 'c' else '' end) || (case when m & 8 <> 0 then 'd' else '' end) as combo, m as back, m * (m - 1) // 2 as pairs, m * (m - 1) // 2 as counted from (select s_suppkey, s_suppkey % 15 + 1 as m from supplier)",
)

# --- user functions

entry("udf_u1_python", lambda s, d: t(s, d, "documents").select("doc_id", U.normalize_term("text").alias("term")), r"select doc_id, nullif(regexp_extract(lower(text), '\p{L}+'), '') as term from documents")
entry("udf_u2_pandas_scalar", lambda s, d: session(s, d).keywords().agg(F.sort_array(F.collect_set("term")).alias("t")).select(F.explode(U.combos_udf(2)("t")).alias("combo")).select(F.array_join("combo", ", ").alias("combination")), f"with {CTE} select a.term || ', ' || b.term as combination from kw a join kw b on a.term < b.term")
entry("udf_u3_pandas_aggregate", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(U.pair_corr("l_quantity", "l_extendedprice"), 6).alias("r")), "select l_returnflag, round(corr(l_quantity, l_extendedprice), 6) as r from lineitem group by 1")
entry("udf_u4_apply_in_pandas", lambda s, d: U.windows_per_document(matching.keyword_table("distance", (x := session(s, d)).post_hat(), x.keywords()), 5), WINDOWS_SQL)
entry("udf_u4_native_twin", lambda s, d: matching.distance((x := session(s, d)).post_hat(), x.keywords(), 2, 5, "windows").select(F.array_join("combo", ", ").alias("combination"), "score"), WINDOWS_SQL)
entry("udf_u5_map_in_pandas", lambda s, d: U.partition_cells(_vtab(s, d), 2), f"with {CTE} select a.term || ', ' || b.term as combination, sum(least(a.f, b.f))::double as score from th a join th b using (doc_id) where a.term < b.term group by 1")


def _cogrouped(s, d):
    from ..plans import workloads

    lists = workloads.ten_queries(s, d).lists(("single", "distance"))
    part = lambda t: lists.filter(C("technique") == t).select(C("query").alias("query"), C("combination").alias("combination"))
    return U.overlap_cogrouped(part("single"), part("distance"))


def _shared_sql() -> str:
    from . import core

    return f"with {core._OVER} select query, shared from e"


entry("udf_u6_cogroup", _cogrouped, _shared_sql())


def _sql(s, d, text, terms=None):
    U.register(s, t(s, d, "documents"), terms)
    return s.sql(text)


entry("udf_u7_table_functions", lambda s, d: _sql(s, d, "select * from lattice_cells('abcde')"), "with k(t, b) as (select chr((96 + i)::int), 1 << (i - 1) from range(1, 6) r(i)), m as (select range as m from range(1, 32)) select string_agg(t, ', ' order by t) as combination, count(*)::int as level from m join k on (m.m & b) <> 0 group by m.m")
entry(
    "udf_u7_doc_combos",
    lambda s, d: (U.register(s), _vtab(s, d).groupBy("doc_id").agg(F.collect_list("term").alias("terms"), F.collect_list("v").alias("freqs")).createOrReplaceTempView("doc_vectors"), s.sql("select combination, cast(sum(low) as double) as score from doc_vectors, lateral doc_combos(terms, freqs, 2) group by 1"))[-1],
    ORACLES["udf_u5_map_in_pandas"],
)
entry("udf_u8_sql_function", lambda s, d: _sql(s, d, "select round(rho(4, 4, 5, 3, 9, 5), 6) as ab, round(rho(4, 2, 3, 2, 3, 2), 6) as cd, rho(2, 1, 2, 2, 2, 2) as undefined"), "select 0.090909 as ab, 0.57735 as cd, null::double as undefined")
entry("udf_u9_sql_views", lambda s, d: _sql(s, d, "select term, count(*) as df, sum(f) as total from term_freq where term in (select distinct term from postings where pos = 1) group by term having count(*) >= 20"), f"with {S.POST}, {S.TF} select term, count(*) as df, sum(f)::bigint as total from tf where term in (select term from post where pos = 1) group by 1 having count(*) >= 20")
entry("udf_u9_rho_view", lambda s, d: _sql(s, d, "select term_a, term_b, round(rho, 6) as rho from rho where positive", ["that", "with", "from", "tion"]), f"with {S.POST}, {S.TF}, terms as (select unnest(['that', 'with', 'from', 'tion']) as term), {S.RHO} select ta as term_a, tb as term_b, round(rho, 6) as rho from rho where num > 0")
