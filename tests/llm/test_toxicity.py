import math
import re

import numpy as np
from pyspark.sql import functions as F
from tests.llm.helpers import AWKWARD, frame

from termlattice.llm import toxicity

SF = "/root/testdata/sf0.1"


def labels(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def test_held_out_accuracy(spark):
    docs, marks = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    test = F.col("doc_id") % 4 == 0
    chain = toxicity.fit(docs, marks.filter(~test))
    rows = docs.join(marks.filter(test), "doc_id").select("text", "toxic", "quality").collect()
    odds = chain.odds([r["text"] for r in rows])
    y, bad = np.array([r["toxic"] for r in rows]), np.array([1 - r["quality"] for r in rows])
    got = 1 / (1 + np.exp(-odds[1])) >= chain.threshold
    assert (y * got).sum() >= 0.9 * y.sum() and (y * got).sum() >= 0.98 * got.sum()
    low = odds[0] > 0
    assert (bad * low).sum() >= 0.9 * low.sum()


def test_later_links_see_earlier_ones():
    """The second target follows the first and nothing else: its model must use the earlier odds."""
    rng = np.random.default_rng(0)
    texts = [" ".join(f"w{rng.integers(50)}" for _ in range(20)) + (" signal" if i % 3 == 0 else "") for i in range(600)]
    y = np.array([i % 3 == 0 for i in range(600)], float)
    chain = toxicity.Chain(texts, {"low_quality": y, "toxic": y})
    assert chain.models[1].v.shape == (1,) and chain.models[1].v[-1] > 0
    odds = chain.odds(["w1 w2 signal", "w1 w2 w3"])
    assert (odds[:, 0] > 0).all() and (odds[:, 1] < 0).all()


def test_awkward_rows(spark):
    df = frame(spark, AWKWARD)
    for marks in ([], [(4, 1, 0)], [(4, 1, 0), (4, 0, 1), (5, None, None), (99, 1, 1), (None, 1, 1)]):
        out = toxicity.scores(df, labels(spark, marks)).collect()
        assert len(out) == len(AWKWARD) and not any(r["rejected"] for r in out)
        kept = toxicity.survivors(df, labels(spark, marks))
        assert kept.columns == df.columns and kept.count() == len(AWKWARD)
    assert toxicity.scores(frame(spark, []), labels(spark, [])).count() == 0


def test_rejected_rows_go(spark):
    rows = [(i, f"some plain words {i} here" + (" vile slur" if i % 4 == 0 else ""), "en", "a") for i in range(200)]
    df = frame(spark, rows)
    marks = labels(spark, [(i, 1, int(i % 4 == 0)) for i in range(0, 160)])
    assert sorted(r["doc_id"] for r in toxicity.survivors(df, marks).collect()) == [i for i in range(200) if i % 4]


def plain_features(text):
    """Words and beginnings as strings, shares of characters."""
    words = {w.strip(".,;:!?\"'()[]{}<>|*%$&#-_/\\`~+=") for w in text.lower().split()} - {""}
    names = words | {w[:k] + "*" for w in words for k in (4, 5, 6) if len(w) >= k}
    n = max(1, len(text))
    lines = [x for x in text.split("\n") if x]
    share = lambda pattern: len(re.findall(pattern, text)) / n
    return names, [share("[A-Z]"), share(r"[!-/:-@\[-`{-~]"), share("[0-9]"), 1 - len(set(lines)) / max(1, len(lines)), math.log1p(n) / 10]


def plain_fit(names, dense, y):
    """One link a row and a feature at a time: the function that predicts its probability."""
    rate = sum(y) / len(y)
    if rate in (0, 1):
        return lambda s, d: max(rate, 1e-6) / (max(rate, 1e-6) + max(1 - rate, 1e-6))
    seen = [f for f in sorted(set().union(*names)) if sum(f in s for s in names) >= 4]
    assert len(seen) < toxicity.FEATURES
    k = len(dense[0])
    mean = [sum(d[j] for d in dense) / len(dense) for j in range(k)]
    scale = [max(math.sqrt(sum((d[j] - mean[j]) ** 2 for d in dense) / len(dense)), 0.01) for j in range(k)]
    standard = lambda d: [min(4, max(-4, (d[j] - mean[j]) / scale[j])) for j in range(k)]
    w, v, b = dict.fromkeys(seen, 0.0), [0.0] * k, math.log(rate / (1 - rate))
    gw2, gv2, gb2 = dict.fromkeys(seen, 0.0), [0.0] * k, 0.0
    z = [standard(d) for d in dense]
    value = lambda s, x: 1 / (1 + math.exp(-min(30, max(-30, sum(w[f] for f in s if f in w) + sum(a * c for a, c in zip(x, v, strict=True)) + b))))
    for _ in range(200):
        off = [(value(s, x) - t) / len(y) for s, x, t in zip(names, z, y, strict=True)]
        gw = {f: sum(o for o, s in zip(off, names, strict=True) if f in s) + 5e-5 * w[f] for f in seen}
        gv = [sum(o * x[j] for o, x in zip(off, z, strict=True)) + 2e-2 * v[j] for j in range(k)]
        gb = sum(off)
        gw2, gv2, gb2 = {f: gw2[f] + gw[f] ** 2 for f in seen}, [a + g * g for a, g in zip(gv2, gv, strict=True)], gb2 + gb * gb
        w.update({f: w[f] - 0.3 * gw[f] / math.sqrt(gw2[f] + 1e-12) for f in seen})
        v[:] = [v[j] - 0.2 * gv[j] / math.sqrt(gv2[j] + 1e-12) for j in range(k)]
        b -= 0.2 * gb / math.sqrt(gb2 + 1e-12)
    final = (dict(w), list(v), b)

    def predict(s, d):
        w, v, b = final
        return 1 / (1 + math.exp(-min(30, max(-30, sum(w[f] for f in s if f in w) + sum(a * c for a, c in zip(standard(d), v, strict=True)) + b))))

    return predict


def test_chain_equals_plain_chain(spark):
    """Every probability and rejection, held against a chain written out row by row; some rows have one label only."""
    rng = np.random.default_rng(7)
    rows, marks = [], []
    for i in range(72):
        bad, low = i % 3 == 0, i % 4 == 0
        rows.append((i, " ".join(f"word{rng.integers(9)}" for _ in range(12)) + (" Vileness, 12!" if bad else "") + ("\nSPAM\nSPAM" if low else "")))
        if i % 9 != 8:
            marks.append((i, None if i % 11 == 5 else int(not low), None if i % 13 == 7 else int(bad or i == 10)))
    rows.append((100, None))
    truth = {d: (None if q is None else float(q == 0), t) for d, q, t in marks if (q, t) != (None, None)}
    ids = sorted(truth)
    texts = {d: t or "" for d, t in rows}
    made = {d: plain_features(t) for d, t in texts.items()}
    names, dense = {d: s for d, (s, _) in made.items()}, {d: x for d, (_, x) in made.items()}
    seen, want = {d: dense[d] for d in ids}, {d: [] for d in texts}
    for link in range(2):
        labelled = [d for d in ids if truth[d][link] is not None]
        fitted = lambda some: plain_fit([names[d] for d in some], [seen[d] for d in some], [truth[d][link] for d in some])  # noqa: E731, B023
        whole = fitted(labelled)
        apart = {d: whole(names[d], seen[d]) for d in ids}
        for f in range(toxicity.FOLDS):
            model = fitted([d for d in labelled if ids.index(d) % toxicity.FOLDS != f])
            apart.update({d: model(names[d], seen[d]) for d in labelled if ids.index(d) % toxicity.FOLDS == f})
        for d in texts:
            want[d].append(whole(names[d], dense[d] if not link else want[d][:1]))
        seen = {d: [apart[d]] for d in ids}
    steps = [0.3 + 0.05 * k for k in range(14)]
    f1 = [2 * sum(truth[d][1] for d in labelled if apart[d] >= t) / (sum(truth[d][1] for d in labelled) + sum(apart[d] >= t for d in labelled)) for t in steps]
    threshold = steps[f1.index(max(f1))]
    got = {r["doc_id"]: r for r in toxicity.scores(frame(spark, rows), labels(spark, marks)).collect()}
    for d, (low, toxic) in want.items():
        assert abs(got[d]["p_low_quality"] - low) < 1e-6 and abs(got[d]["p_toxic"] - toxic) < 1e-6
        assert got[d]["rejected"] == (toxic >= threshold)


def test_repeated_ids_and_contradictions_give_the_same_model(spark):
    rows = [(i % 50, f"plain words {i}" + (" vile slur" if i % 4 == 0 else "")) for i in range(200)] + [(None, "vile slur")]
    marks = [(i % 50, 1, int(i % 4 == 0)) for i in range(50)] + [(7, 1, 1), (7, 0, 0), (8, None, 0), (None, 1, 1)]
    key = lambda df: sorted((str(r["doc_id"]), r["p_low_quality"], r["p_toxic"], r["rejected"]) for r in df.collect())
    once = key(toxicity.scores(frame(spark, rows), labels(spark, marks)))
    assert once == key(toxicity.scores(frame(spark, rows[::-1]).repartition(3, "text"), labels(spark, marks[::-1])))
    assert len(once) == len(rows)


def test_whole_texts_are_learnt_from(spark):
    """The insult stands beyond the first 20,000 characters of the labelled texts."""
    rows = [(i, "calm words here " * 1500 + ("vile slur" if i % 2 else "")) for i in range(24)]
    out = toxicity.scores(frame(spark, rows), labels(spark, [(i, 1, i % 2) for i in range(20)])).collect()
    assert all(r["rejected"] == bool(r["doc_id"] % 2) for r in out)


def test_any_chain(spark):
    rows = [(i, f"w{i % 7} " + ("x1 " if i % 2 else "") + ("x2 " if i % 3 == 0 else "") + "end") for i in range(60)]
    marks = spark.createDataFrame([(i, i % 2, int(i % 3 == 0), int(i % 6 == 3)) for i in range(60)], "doc_id long, a int, b int, c int")
    out = toxicity.scores(frame(spark, rows), marks, {"a": "a = 1", "b": "b = 1", "both": "c = 1"})
    assert out.columns == ["doc_id", "p_a", "p_b", "p_both", "rejected"]
    assert all((r["p_a"] > 0.5) == bool(r["doc_id"] % 2) and (r["p_b"] > 0.5) == (r["doc_id"] % 3 == 0) for r in out.collect())
