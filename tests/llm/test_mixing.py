import hashlib
import re
from collections import Counter

import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tests.llm.helpers import AWKWARD, documents, frame

from termlattice.llm import mixing

WEIGHTS = (5, 2, 1)


def filled(sizes, share=1.5, cap=2.0):
    """Round by round: give by weight, stop at the cap, share what is left over again."""
    w = [WEIGHTS[i % 3] for i in range(len(sizes))]
    target, open_, left = [0.0] * len(sizes), set(range(len(sizes))), share * sum(sizes)
    while open_ and left > 1e-9:
        total = sum(w[i] for i in open_)
        give = {i: left * w[i] / total for i in open_}
        full = {i for i in open_ if target[i] + give[i] >= cap * sizes[i] - 1e-9}
        if not full:
            for i in open_:
                target[i] += give[i]
            break
        for i in full:
            left -= cap * sizes[i] - target[i]
            target[i] = cap * sizes[i]
        open_ -= full
    return target


def named(rows):
    """What is hashed: the id; for null and repeated ids also the text's hash and a running number of equal rows."""
    ids, seen, out = Counter(d for d, _, _ in rows), Counter(), []
    for d, t, s in rows:
        name = "" if d is None else str(d)
        if d is None or ids[d] > 1:
            seen[d, t, s] += 1
            key = 42 if t is None else xxhash.xxh64_intdigest(t.encode(), seed=42)
            name = f"{name}/{key - 2**64 if key >= 2**63 else key}/{seen[d, t, s]}"
        out.append(name)
    return out


def brute(rows):
    """rows (doc_id, text, source) -> {(doc_id): (size, source_size, target, taken)} by sorting."""
    each = [(d, len(re.findall(r"[^\x20\x09-\x0D]+", t or "")), s, int(hashlib.md5(name.encode()).hexdigest()[:9], 16)) for (d, t, s), name in zip(rows, named(rows), strict=True)]
    sources = sorted({s for _, _, s, _ in each}, key=lambda s: (s is None, (s or "").encode()))
    sizes = [sum(n for _, n, s, _ in each if s == x) for x in sources]
    out = []
    for source, size, target in zip(sources, sizes, filled(sizes), strict=True):
        mine = [x for x in each if x[2] == source]
        copies = int(target / size + 1e-9) if size else 0
        left = target - copies * size
        threshold, cum = 0, 0
        if left > 1e-6:
            for h in sorted({x[3] for x in mine}):
                here = sum(x[1] for x in mine if x[3] == h)
                if cum + here > left:
                    threshold = h + (1 if cum + here - left < left - cum else 0)
                    break
                cum += here
        out += [(d, n, size, round(target, 4), (copies + (h < threshold)) * n) for d, n, _, h in mine]
    return sorted(out, key=str)


def got(df):
    return sorted(((r["doc_id"], r["size"], r["source_size"], round(r["target"], 4), r["taken"]) for r in mixing.mix(df).collect()), key=str)


@pytest.mark.parametrize("make", [documents, lambda s: frame(s, AWKWARD), lambda s: frame(s, [(i, "a b " * (i % 7), None, f"s{i % 5}") for i in range(60)])])
def test_equals_sorting(spark, make):
    df = make(spark)
    assert got(df) == brute([(r["doc_id"], r["text"], r["source"]) for r in df.collect()])


def test_sources_come_near_their_targets(spark):
    df = documents(spark, "/root/testdata/sf0.01")
    rows = mixing.mix(df).join(df.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("taken"), F.first("target").alias("target"), F.max("size").alias("largest")).collect()
    assert all(abs(r["taken"] - r["target"]) <= r["largest"] for r in rows)


def test_mixed_rows_are_the_counts(spark):
    df = frame(spark, [(i, "a b " * (i % 7), None, f"s{i % 5}") for i in range(60)])
    out = mixing.mixed_rows(df)
    assert out.columns == df.columns
    times = {r["doc_id"]: r["n"] for r in out.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert times == {r["doc_id"]: r["copies"] for r in mixing.mix(df).collect() if r["copies"]}


def test_empty_table(spark):
    assert mixing.mix(frame(spark, [])).count() == 0 and mixing.mixed_rows(frame(spark, [])).count() == 0


@settings(max_examples=12, deadline=None)
@given(st.lists(st.integers(0, 1000), min_size=1, max_size=9))
def test_water_fill(spark, sizes):
    totals = spark.createDataFrame([(f"s{i}", n) for i, n in enumerate(sizes)], "source string, source_size long")
    rows = {r["source"]: r["target"] for r in mixing.water_fill(totals).collect()}
    for i, target in enumerate(filled(sizes)):
        assert rows[f"s{i}"] == pytest.approx(target, abs=1e-6)


def test_null_and_repeated_ids_have_fates_of_their_own(spark):
    """Taken words come near the target in bulk, rows agree between runs, and the rows of the mix are those it counts."""
    words = lambda i: " ".join(["w"] * (1 + i % 9))
    rows = [(None, f"{words(i)} t{i}", "en", "a") for i in range(500)] + [(7, words(i), "en", "a") for i in range(400)] + [(1000 + i, words(i), "en", "b") for i in range(300)]
    rows += [(None, None, "en", "b"), (7, "", "en", None)]
    df = frame(spark, rows)
    key = lambda df: sorted((str(r["doc_id"]), r["size"], r["source_size"], r["target"], r["taken"], r["copies"]) for r in df.collect())
    got = key(mixing.mix(df))
    assert got == key(mixing.mix(frame(spark, rows[::-1]).repartition(5)))
    by_target = {}
    for _, size, _, target, taken, _ in got:
        assert taken <= 2 * size
        by_target[target] = by_target.get(target, 0) + taken
    assert all(abs(taken - target) <= 10 for target, taken in by_target.items())
    made = mixing.mixed_rows(df)
    assert made.columns == df.columns
    counted = sorted((str(r["doc_id"]), r["size"]) for r in mixing.mix(df).collect() for _ in range(r["copies"]))
    assert sorted((str(r["doc_id"]), len((r["text"] or "").split())) for r in made.collect()) == counted
