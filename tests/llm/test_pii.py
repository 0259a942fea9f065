import hashlib
import math
import re

import duckdb
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tests.llm.helpers import AWKWARD, documents, frame

from termlattice.llm import pii
from termlattice.llm.queries import ORACLES

#: The plain forms of the patterns.
PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def base(text):
    out = []
    for rank, (kind, pattern) in enumerate(PLAIN.items()):
        for m in re.finditer(pattern, text or ""):
            value = m.group(0)
            digits = re.sub("[^0-9]", "", value)
            good = {"email": lambda: True, "ip": lambda: all(int(p) <= 255 for p in value.split(".")), "card": lambda: 14 <= len(digits) <= 19 and luhn(digits), "phone": lambda: 10 <= len(digits) <= 15}[kind]()  # noqa: B023
            if good:
                out.append((m.start(), rank, m.end(), kind))
    return sorted(out)


def digest(spans):
    return hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, _, e, k in spans).encode()).hexdigest()


def check(df):
    rows = {(r["doc_id"], digest(base(r["text"]))): r["text"] for r in df.select("doc_id", "text").collect()}
    found = pii.report(df).collect()
    assert len(found) == df.count()
    for r in found:
        spans = base(rows[(r["doc_id"], r["base_sha256"])])
        assert [r[f"n_{k}"] for k in PLAIN] == [sum(x[3] == k for x in spans) for k in PLAIN]
        shown = [x for x in r["spans"].split(",") if x]
        assert [x for x in shown if not x.startswith("term:")] == [f"{k}:{s}:{e}" for s, _, e, k in spans]
        assert shown == sorted(shown, key=lambda x: (int(x.split(":")[1]), [*PLAIN, "term"].index(x.split(":")[0])))


CASES = [*AWKWARD, (30, "Mail a.b@c.de, a@b, x@y.z@w.v or 1.2.3.4.5 and 256.1.1.1; 001.002.003.004"), (31, "4111 1111 1111 1111 4111-1111-1111-1112 41111111111111111111111"), (32, "+1 (555) 123-4567, +1 2, ++49 30 1234567890 +1((((((((((((((((((2"), (33, "\U0001f600é a@b.co +49 30 123456 789"), (34, "1" * 5000 + "." + "9" * 5000), (35, "a" * 40000 + "@"), (36, "1 " * 20000), (37, "@" * 3000), (38, "+1" + "(" * 30000)]


def test_documents(spark):
    check(documents(spark, "/root/testdata/sf0.01"))


def test_awkward_rows(spark):
    check(frame(spark, CASES))
    assert pii.report(frame(spark, [])).count() == 0


PIECES = st.sampled_from(["a", "b.c", "@", "x@y.z", ".", "-", " ", "+", "1", "22", "255", "256", "4111111111111111", "(", ")", "é", "_", "%", "\n", "+4930123456", "1.1.1.1"])


@settings(max_examples=15, deadline=None)
@given(st.lists(st.lists(PIECES, max_size=14).map("".join), min_size=10, max_size=30))
def test_patterns_equal_their_plain_forms(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").select("doc_id", "text", pii.base_spans(F.col("text")).alias("b"))
    for r in df.collect():
        assert [(x["start"], x["rank"], x["end"], x["kind"]) for x in r["b"]] == base(r["text"])


def test_disclosing_terms(spark):
    """A word that stands near one address only is told; common words and words seen in one window aren't."""
    filler = " ".join(f"plain{i} text{i % 7}" for i in range(400))
    rows = [(i, f"the common words here Zorblax wrote to zed@x.org about {'this' if i else 'that'} matter number{i}") for i in range(3)]
    rows += [(10 + i, f"the common words here {filler} and the common words") for i in range(5)]
    df = frame(spark, rows)
    by_id = {r["doc_id"]: r for r in pii.spans(df).collect()}
    texts = dict(rows)
    told = {d: {texts[d][x["start"] : x["end"]] for x in r["terms"]} for d, r in by_id.items()}
    assert told[0] >= {"Zorblax", "wrote"} and "common" not in told[0] and "number0" not in told[0] and not told[10]
    n = sum(len(re.findall(r"\w+", t)) for _, t in rows)
    k_all = sum(len([w for w in re.findall(r"\w+", t.replace("zed@x.org", "")) if len(w) >= 3]) for _, t in rows[:3])
    assert math.log(3 * n / (3 * k_all)) >= pii.GENERALISE * math.log(n / k_all)
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    assert "zed@" not in clean[0] and "[email]" in clean[0] and "Zorblax" not in clean[0] and clean[10] == texts[10]


def test_sanitise_keeps_columns_and_rows(spark):
    df = frame(spark, AWKWARD)
    out = pii.sanitise(df)
    assert out.columns == df.columns and out.count() == df.count()


def test_whole_texts_and_identifiers_that_stand_once(spark):
    """A name far from the only place of an address is told where whole texts are judged, at each of its places."""
    filler = " ".join(f"plain{i}" for i in range(60))
    rows = [(0, f"Zorblax {filler} zed@x.org {filler} Zorblax{'é'} Zorblax"), (1, f"Yendrik {filler} zed@x.org")]
    rows += [(10 + i, f"common {filler}") for i in range(150)]
    df = frame(spark, rows)
    texts = dict(rows)
    told = {}
    for reach in ("window", "text"):
        told[reach] = {r["doc_id"]: [(x["start"], texts[r["doc_id"]][x["start"] : x["end"]]) for x in r["terms"]] for r in pii.spans(df, reach).collect()}
    assert not any("Zorblax" in [w for _, w in x] for x in told["window"].values())
    assert told["text"][0] == [(m.start(), m.group(0)) for m in re.finditer(r"\w+", texts[0]) if m.group(0).startswith("Zorblax")]
    assert told["text"][1] == [(0, "Yendrik")] and not told["text"][10]
    once = frame(spark, [rows[0], *rows[2:]])
    assert [x["start"] for r in pii.spans(once, "text").collect() for x in r["terms"]] == [s for s, _ in told["text"][0]]
    n, k_all = sum(len(re.findall(r"\w+", t)) for _, t in rows), sum(len(re.findall(r"\w+", texts[d].replace("zed@x.org", ""))) for d in (0, 1))
    assert math.log(n / ((1 + pii.SMOOTH) * k_all)) >= pii.GENERALISE * math.log(n / k_all)
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df, "text").collect()}
    assert "Zorblax" not in clean[0] and "Yendrik" not in clean[1] and clean[10] == texts[10]


def test_whole_texts_equal_the_sql(spark):
    """Rows of op2_personal_data_whole, held against its own SQL: names far off, identifiers that stand once or share a text, awkward texts."""
    filler = " ".join(f"plain{i}" for i in range(60))
    rows = [*(r for r in CASES if len(r[1] or "") < 200), (50, f"Zorblax {filler} zed@x.org {filler} Zorblaxé +49 30 1234567 Zorblax"), (51, f"Yendrik {filler} ZED@x.org 10.0.0.1"), (51, None)]
    rows += [(60 + i, f"common {filler}") for i in range(300)]
    con = duckdb.connect()
    con.register("documents", pa.table({"doc_id": pa.array([r[0] for r in rows], pa.int64()), "text": pa.array([r[1] for r in rows], pa.string())}))
    cursor = con.execute(ORACLES["op2_personal_data_whole"])
    names = [c[0] for c in cursor.description]
    wanted = [dict(zip(names, r)) for r in cursor.fetchall()]
    found = [r.asDict() for r in pii.report(frame(spark, rows), "text").collect()]
    key = lambda r: [str(r[c]) for c in sorted(names)]
    assert sorted(map(key, found)) == sorted(map(key, wanted))
    assert any("term:0:7" in r["spans"] for r in found if r["doc_id"] == 50) and any("term:0:7" in r["spans"] for r in found if r["doc_id"] == 51)
