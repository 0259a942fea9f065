import re
import time
from collections import Counter
from itertools import combinations

from pyspark.sql import functions as F

from termlattice.llm import url_rules

SF = "/root/testdata/sf0.01"
ODD = [None, "", "no scheme", "http://", "http://NET", "http://net/", "https://a.B.Net/x?y#z", "http://example.net/en/x", "http://www.example.net/en/", "http://example.net/en", "ftp://x.example.com/de/1", "http://ORG/fr/", "http://org/fr", "http://notnet/en/", "x://a.org/fr/?q=http://net/", "http://x.net?a/b", "http://u#/en/", "http://é.net/\n/x"]


def parts(url):
    m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
    host, path = m.groups() if m else ("", "")
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host), path


def stated(host, path):
    best = None
    for action, rule in url_rules.RULES:
        domain, _, rest = rule.partition("/")
        if (host == domain or host.endswith("." + domain)) and path.startswith("/" + rest) and (best is None or len(rule) > len(best[1])):
            best = (action, rule)
    return best


def pages(spark, urls):
    return spark.createDataFrame([(i, u, "x", "x", "x") for i, u in enumerate(urls)], "page_id long, url string, host string, row string, tokens string")


def test_stated_rules(spark):
    for r in url_rules.judge(pages(spark, ODD)).collect():
        host, path = parts(ODD[r["page_id"]])
        best = stated(host, path)
        assert (r["host"], r["path"], r["rule"]) == (host, path, best and best[1])
        assert r["verdict"] == best[0] if best else r["verdict"] in ("allow", "block")


def test_mined_rules_equal_brute_force(spark):
    df = spark.read.parquet(f"{SF}/pages.parquet")
    rows = df.select("page_id", url_rules.tokens(url_rules.host_of(F.col("url")), url_rules.path_of(F.col("url"))).alias("t"), "url").collect()
    labelled, tokens = [], {}
    for r in rows:
        tokens[r["page_id"]] = set(r["t"])
        best = stated(*parts(r["url"]))
        if best:
            labelled.append((r["t"], best[0]))
    count, with_verdict = Counter(), Counter()
    for t, verdict in labelled:
        for n in range(1, len(t) + 1):
            for c in combinations(sorted(t), n):
                count[c] += 1
                with_verdict[c, verdict] += 1
    least = -(-url_rules.SUPPORT * len(labelled) // 1)
    rules = [(k / count[c], k / len(labelled), len(c), v == "allow", c) for (c, v), k in with_verdict.items() if k >= least and k / count[c] >= url_rules.CONFIDENCE]
    assert rules
    for r in url_rules.judge(df).collect():
        if r["rule"] is None:
            hits = [x[:4] for x in rules if set(x[4]) <= tokens[r["page_id"]]]
            assert r["verdict"] == ("allow" if not hits or max(hits)[3] else "block")


def test_degenerate_tables(spark):
    assert url_rules.judge(pages(spark, [])).count() == 0
    assert [r["verdict"] for r in url_rules.judge(pages(spark, ["http://a.com/en/1", None])).collect()] == ["allow", "allow"]
    assert url_rules.judge(pages(spark, ["http://a.net/1"] * 50)).filter("verdict = 'block'").count() == 50


def best_rule(own, labelled, support, confidence):
    """The best rule over any choice of a page's tokens, through the sets of labelled pages that choices lead to."""
    where = {t: frozenset(i for i, (x, _) in enumerate(labelled) if t in x) for t in own}
    sets = set()
    for t in own:
        sets |= {where[t]} | {s & where[t] for s in sets}
    found = []
    for s in sets:
        for verdict in ("allow", "block"):
            k = sum(labelled[i][1] == verdict for i in s)
            if k and k >= support * len(labelled) and k / len(s) >= confidence:
                found.append((k / len(s), k / len(labelled), sum(s <= where[t] for t in own), verdict == "allow"))
    return max(found, default=None)


def test_long_shared_paths(spark):
    """Thirty steps that pages share, some of them only by some pages: as brute force has it, and in seconds."""
    steps = "/".join(f"step{c}" for c in "abcdefghijklmnopqrstuvwxyzABCD")
    urls = [f"http://{'x' if i % 3 else 'y'}.{'net' if i % 2 else 'org'}/fr/{steps}/{'odd' if i % 5 == 0 else 'even'}" for i in range(60)]
    urls += [f"http://z.com/{steps}/odd", f"http://x.com/{'/'.join(steps.split('/')[:9])}", "http://y.com/even", "http://q.com/none", f"http://w.com/fr/{steps.upper()}/even/x"]
    start = time.monotonic()
    got = {r["page_id"]: (r["verdict"], r["confidence"]) for r in url_rules.judge(pages(spark, urls), confidence=0.5).collect()}
    assert time.monotonic() - start < 120
    rows = {r["page_id"]: r["t"] for r in pages(spark, urls).select("page_id", url_rules.tokens(url_rules.host_of(F.col("url")), url_rules.path_of(F.col("url"))).alias("t")).collect()}
    labelled = [(set(rows[i]), stated(*parts(u))[0]) for i, u in enumerate(urls) if stated(*parts(u))]
    assert len(labelled) == 60
    for i, u in enumerate(urls):
        if not stated(*parts(u)):
            best = best_rule(rows[i], labelled, url_rules.SUPPORT, 0.5)
            assert got[i] == (("allow" if best[3] else "block") if best else "allow", best and best[0])
