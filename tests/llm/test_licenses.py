import math
import re
from collections import Counter

from pyspark.sql import functions as F
from tests.llm.helpers import SF

from termlattice.llm import licenses

KIND = "doc_id long, path string, text string, dir string, line string, row string"
CUES = ("license", "licence", "licens", "copyright", "all rights reserved", "creative commons", "spdx", "permission is hereby", "permission to use", "redistribution and use", "unencumbered", "free software")


def files(spark, rows):
    return spark.createDataFrame([(*r, "x", "x", "x") for r in rows], KIND)


def terms(line):
    return re.findall(r"[^\W_]+(?:\.[0-9]+)*", line.lower())


def has_cue(x):
    return any(c in x.lower() for c in CUES) or re.search(r"(?i)\bcc[ -]?(by|0)", x)


def units(text):
    """Whole text, header, blocks and lines with a licence word (no line of more than 1,000 characters here)."""
    lines = text.split("\n")
    assert all(len(x) <= 1000 for x in lines if has_cue(x))
    out = {x.strip(" ") for x in lines if has_cue(x)}
    out |= {x.strip(" ") for x in re.split(r"\n[ \t\r]*\n", text) if "\n" in x and has_cue(x)}
    head = []
    for x in text.strip().split("\n"):
        if not re.match(r"[ \t]*(#|//|/\*|\*|--|;|%|<!--)", x):
            break
        head.append(x + "\n")
    out |= {x.strip(" ") for x in ["".join(head)] if has_cue(x)}
    return out | ({text.strip(" ")} if has_cue(text) else set())


def brute(found):
    """units -> (licence, score) by dense TF-IDF."""
    known = [(t[0], Counter(terms(t[1])), *t[2:]) for t in licenses.templates()]
    bags = {x: Counter(terms(x)) for x in found}
    by_bag = {tuple(sorted(b.items())): x for x, b in bags.items()}
    df = Counter(t for b in [*bags.values(), *(k[1] for k in known)] for t in b)
    n = len(bags) + len(known)
    weigh = lambda b: {t: k * (math.log((1 + n) / (1 + df[t])) + 1) for t, k in b.items()}
    size = lambda w: math.sqrt(sum(a * a for a in w.values()))
    templates = [(name, v, size(v), least, needs, others) for name, k, least, needs, others in known for v in [weigh(k)]]
    out = {}
    for x in by_bag.values():
        w = weigh(bags[x])
        scored = []
        for name, v, nv, least, needs, others in templates:
            score = round(sum(w[t] * v.get(t, 0) for t in w) / (size(w) * nv), 6) if w else 0
            if score >= least and all(set(g) & set(w) for g in needs) and not set(others) & set(w):
                scored.append((-score, name))
        out[tuple(sorted(bags[x].items()))] = (min(scored)[1], -min(scored)[0]) if scored else None
    return {x: out[tuple(sorted(b.items()))] for x, b in bags.items() if out[tuple(sorted(b.items()))]}


def text_of(name):
    return next(t[1] for t in licenses.templates() if t[0] == name)


MINE = "Copyright 2020 A. Body\n"
WHOLE = {
    20: ("ISC", text_of("ISC").replace("<year> <copyright holders>", "2019 Somebody Else")),
    21: ("GPL-3.0", text_of("GPL-3.0")),
    22: ("BSD-2-Clause", MINE + text_of("BSD-2-Clause")),
    23: ("BSD-3-Clause", MINE + text_of("BSD-3-Clause")),
    24: ("MIT", "\n".join("# " + x for x in text_of("MIT").split("\n")) + "\n\nimport os\nprint(os.name)\n" + "value = 1\n" * 400),
    25: ("0BSD", text_of("0BSD")),
    26: ("LGPL-2.1", text_of("LGPL-2.1")),
    27: ("AGPL-3.0", "// This program is free software: you can redistribute it and/or modify\n// it under the terms of the GNU Affero General Public License as published by\n// the Free Software Foundation, either version 3 of the License, or\n// (at your option) any later version.\n\nint main() {}\n"),
    28: ("Unlicense", text_of("Unlicense")),
    29: ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2.\nsome words follow\n"),
    30: (None, "Licensed under the Wonderful Public License, version 7.\nGNU is not meant here\n"),
    31: ("Apache-2.0", text_of("Apache-2.0")),
    32: ("CC-BY-NC-SA-4.0", "Licensed under CC BY-NC-SA 4.0.\nand text"),
}


def test_whole_files_headers_and_statements_equal_brute_force(spark):
    rows = [(i, f"r{i}/file.txt", t) for i, (_, t) in WHOLE.items()] + [(50, "q/x", None), (51, "q/y", ""), (52, "q/z", "plain words\n\nof no concern")]
    found = brute({u for _, _, t in rows for u in units(t or "")})
    got = {r["doc_id"]: (r["licence"], r["score"]) for r in licenses.scan(files(spark, rows)).collect()}
    for i, _, t in rows:
        best = min(((-found[u][1], found[u][0]) for u in units(t or "") if u in found), default=None)
        assert got[i][0] == (best[1] if best else None) and (best is None or abs(got[i][1] + best[0]) < 2e-6)
    assert {i: got[i][0] for i in WHOLE} == {i: name for i, (name, _) in WHOLE.items()}


def test_documents_equal_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = docs.select("doc_id", "text").collect()
    found = brute({u for r in rows for u in units(r["text"] or "")})
    assert found
    got = {r["doc_id"]: (r["licence"], r["score"]) for r in licenses.scan(docs.select("doc_id", F.concat(F.lit("a/"), F.col("doc_id").cast("string")).alias("path"), "text")).collect()}
    for r in rows:
        best = min(((-found[x][1], found[x][0]) for x in units(r["text"] or "") if x in found), default=None)
        assert got[r["doc_id"]][0] == (best[1] if best else None)
        assert best is None or abs(got[r["doc_id"]][1] + best[0]) < 2e-6


def test_spdx_identifiers(spark):
    rows = [(1, "a/x", "// SPDX-License-Identifier: MIT\ncode"), (2, "a/y", "# SPDX-License-Identifier: Apache-2.0 OR EPL-2.0\n"), (3, "a/z", "SPDX-License-Identifier:\nnone"), (4, "a/w", "/* spdx-license-identifier: (BSL-1.0) */ Released under the MIT License.")]
    got = {r["doc_id"]: (r["licence"], r["score"]) for r in licenses.scan(files(spark, rows)).collect()}
    assert got == {1: ("MIT", 1.0), 2: ("Apache-2.0 OR EPL-2.0", 1.0), 3: (None, None), 4: ("BSL-1.0", 1.0)}


def test_inheritance_along_urls(spark):
    """Licence pages by their name, or by being a licence text as a whole; several levels up, never from a sibling or another host."""
    mit = "".join(f"<p>{x}</p>" for x in text_of("MIT").replace("<", "").replace(">", "").split("\n\n"))
    rows = [
        (1, "http://A.example.com/license.html", "<html><body><p>Released under the MIT License.</p></body></html>"),
        (2, "https://a.example.com/docs/v1/deep/page?x=1#y", "<p>words</p>"),
        (3, "http://a.example.com/docs/about", f"<article>{mit}</article>"),
        (4, "http://a.example.com/docs/v1/", "<p>more words</p>"),
        (5, "http://b.example.com/docs/v1/page", "<p>other host</p>"),
        (6, "http://a.example.com/code/terms", "<div>This work is licensed under the GNU General Public License, version 3.</div>"),
        (7, "http://a.example.com/code/x/y/z", "<script>var license = 'All rights reserved.'</script>text"),
        (8, "http://a.example.com/codes/x", "text"),
        (9, None, "text"), (10, "nothing", None), (11, "http://a.example.com", "text"), (12, "http://b.example.com/license/x", "Released under the MIT License."),
    ]
    pages = spark.createDataFrame([(*r, "x", "x") for r in rows], "page_id long, url string, html string, path string, dir string")
    got = {r["page_id"]: (r["licence"], r["how"], r["from_dir"]) for r in licenses.scan_pages(pages).collect()}
    host = "a.example.com"
    inherited = lambda name, where: (name, "inherited", where)
    own = lambda name: (name, "own", None)
    assert got == {1: own("MIT"), 2: inherited("MIT", f"{host}/docs"), 3: own("MIT"), 4: inherited("MIT", f"{host}/docs"), 5: (None, None, None), 6: own("GPL-3.0"), 7: inherited("GPL-3.0", f"{host}/code"), 8: inherited("MIT", host), 9: (None, None, None), 10: (None, None, None), 11: inherited("MIT", host), 12: own("MIT")}


def test_inheritance(spark):
    mit, gpl = "Released under the MIT License.", "This work is licensed under the GNU General Public License, version 3."
    rows = [
        (1, "LICENSE", mit), (2, "a/b/COPYING.txt", gpl), (3, "a/b/c/d/x.py", "code"), (4, "a/x.py", "code"), (5, "a/b/y.py", "x\n" + mit + "\ny"), (6, "z.py", ""), (7, None, "code"), (8, "a/b/c/d/x.py", "code"), (8, "a/b/c/d/x.py", "code"), (9, "/a//b/q.py", None), (10, "a/bc/x", "no")
    ]
    got = {r["doc_id"]: (r["licence"], r["how"], r["from_dir"]) for r in licenses.scan(files(spark, rows)).collect()}
    assert got == {1: ("MIT", "own", None), 2: ("GPL-3.0", "own", None), 3: ("GPL-3.0", "inherited", "a/b"), 4: ("MIT", "inherited", ""), 5: ("MIT", "own", None), 6: ("MIT", "inherited", ""), 7: (None, None, None), 8: ("GPL-3.0", "inherited", "a/b"), 9: got[9], 10: ("MIT", "inherited", "")}
    assert licenses.scan(files(spark, rows)).count() == len(rows)
    assert licenses.scan(files(spark, [])).count() == 0


def test_odd_lines(spark):
    long = "All rights reserved. " * 3000
    rows = [(1, "a/x", long), (2, "b/x", "the licence of the poet"), (3, "c/x", "\n\nLicensed under CC BY-NC 4.0.\n"), (4, "d/x", "copyright")]
    got = {r["doc_id"]: r["licence"] for r in licenses.scan(files(spark, rows)).collect()}
    assert got[1] == "proprietary" and got[3] == "CC-BY-NC-4.0" and got[2] is None and got[4] is None
