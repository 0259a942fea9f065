"""Building blocks of the DuckDB statements that the registered queries are held against."""

from __future__ import annotations

D, K, MIN_LEN, DELTA = 50, 8, 4, 5
POST = r"post as (select doc_id, unnest(l) as term, generate_subscripts(l, 1) as pos from (select doc_id, regexp_extract_all(lower(text), '\p{L}+') as l from documents))"
TF = "tf as (select doc_id, term, count(*)::bigint as f from post group by 1, 2)"


def asked(queries: dict[str, list[str]]) -> str:
    rows = ", ".join(f"('{q}', '{t}')" for q, terms in queries.items() for t in terms)
    return f"qs(query, term) as (values {rows})"


def query_ctes(queries: dict[str, list[str]], d: int = D, k: int = K, min_len: int = MIN_LEN, match: str = "any", importance: str = "sum(h.f)") -> str:
    """post, tf, qs, ranked, hat, kw, th, ph, terms, lt, rho for a set of queries."""
    every = "having count(*) = (select count(*) from qs z where z.query = q.query)" if match == "all" else ""
    return f"""{POST}, {TF}, {asked(queries)},
hits as (select q.query, t.doc_id, sum(t.f)::double as score from tf t join qs q using (term) group by 1, 2 {every}),
ranked as (select query, doc_id, score, (row_number() over (partition by query order by score desc, doc_id))::int as rank from hits qualify rank <= {d}),
hat as (select r.query, t.* from tf t join ranked r using (doc_id)),
imp as (select h.query, h.term, ({importance})::double as importance from hat h where length(h.term) >= {min_len} and (h.query, h.term) not in (select query, term from qs) group by 1, 2),
kwr as (select *, (row_number() over (partition by query order by importance desc, term))::int as rank from imp qualify rank <= {k}),
kw as (select query, term from kwr),
th as (select h.* from hat h join kw using (query, term)),
ph as (select r.query, p.* from post p join ranked r using (doc_id) join kw on kw.query = r.query and kw.term = p.term),
terms as (select term from kw union select term from qs),
{RHO}"""


RHO = """sel as (select * from tf where term in (select term from terms)),
lt as (select term, sum(f)::hugeint as l, sum(f * f)::hugeint as qq from sel group by 1),
nn as (select count(*)::hugeint as n from documents),
met as (select a.term as ta, b.term as tb, sum(a.f * b.f)::hugeint as q from sel a join sel b on a.doc_id = b.doc_id and a.term < b.term group by 1, 2),
nums as (select x.term as ta, y.term as tb, n * coalesce(q, 0) - x.l * y.l as num, (n * x.qq - x.l * x.l)::double as va, (n * y.qq - y.l * y.l)::double as vb
  from lt x join lt y on x.term < y.term cross join nn left join met on met.ta = x.term and met.tb = y.term),
rho as (select ta, tb, num, case when va > 0 and vb > 0 then num::double / (sqrt(va) * sqrt(vb)) end as rho from nums)"""

SINGLE2 = """cells as (select a.query, a.term || ', ' || b.term as combination, sum(least(a.f, b.f))::double as score, count(*) as n_docs
  from th a join th b on a.query = b.query and a.doc_id = b.doc_id and a.term < b.term join rho on ta = a.term and tb = b.term where num > 0 group by 1, 2)"""
SINGLE3 = """cells as (select a.query, a.term || ', ' || b.term || ', ' || c.term as combination, sum(least(a.f, b.f, c.f))::double as score, count(*) as n_docs
  from th a join th b on a.query = b.query and a.doc_id = b.doc_id and a.term < b.term join th c on a.query = c.query and a.doc_id = c.doc_id and b.term < c.term
  join rho r1 on r1.ta = a.term and r1.tb = b.term join rho r2 on r2.ta = a.term and r2.tb = c.term join rho r3 on r3.ta = b.term and r3.tb = c.term
  where r1.num > 0 and r2.num > 0 and r3.num > 0 group by 1, 2)"""
DISTANCE2 = f"""cells as (select a.query, a.term || ', ' || b.term as combination, count(*)::double as score, count(distinct a.doc_id) as n_docs
  from ph a join ph b on a.query = b.query and a.doc_id = b.doc_id and a.term < b.term and abs(a.pos - b.pos) <= {DELTA} join rho on ta = a.term and tb = b.term where num > 0 group by 1, 2)"""
CORRELATION2 = """cand as (select query, term from kw union select query, term from qs),
both_ways as (select ta as x, tb as y, rho from rho union all select tb, ta, rho from rho),
aff as (select c.query, c.term, avg(case when c.term = q.term then 1.0::double else b.rho end) as v from cand c join qs q using (query) left join both_ways b on b.x = c.term and b.y = q.term group by 1, 2),
cells as (select a.query, a.term || ', ' || b.term as combination, round((a.v + b.v) / 2, 6) as score, 0 as n_docs
  from aff a join aff b on a.query = b.query and a.term < b.term join rho on ta = a.term and tb = b.term where num > 0 and a.v is not null and b.v is not null)"""


def listed(cells: str, ctes: str, top: int | None = 10, columns: str = "rank, combination, score", order: str = "score desc, combination") -> str:
    limit = f"qualify rank <= {top}" if top else ""
    return f"with {ctes}, {cells}, list as (select query, combination, score, n_docs, (row_number() over (partition by query order by {order}))::int as rank from cells {limit}) select {columns} from list"


def once(ctes: str, *names: str) -> str:
    """The same with these tables computed once."""
    for name in names:
        ctes = ctes.replace(f"{name} as (", f"{name} as materialized (", 1)
    return ctes


def draws(tau: int, size: int, m: str, seed: int = 42) -> str:
    """ids and draws out of a ranked CTE named ranked, with m documents."""
    return f"""dr as (select s::int as sample_id, g::int as draw_id, (('0x' || substr(md5('{seed}|' || s || '|' || g), 1, 8))::bigint % {m} + 1)::int as rank from range(1, {tau + 1}) t(s), range(1, {size + 1}) u(g)),
drawn as (select sample_id, draw_id, r.doc_id from dr join ranked r using (rank)),
wt as (select sample_id, doc_id, count(*)::bigint as weight from drawn group by 1, 2)"""
