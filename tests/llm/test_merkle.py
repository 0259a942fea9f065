import hashlib

from pyspark.sql import functions as F
from tests.llm.helpers import AWKWARD, documents, frame

from termlattice.llm import merkle


def cut(text):
    """Leaves, a character at a time: a line break ends one; from 12 characters on a sign and a space do, or a, e, i or o and
    a space before n to z; at 95 characters one ends anyhow."""
    out, i = [], 0
    while i < len(text):
        stop = text.find("\n", i)
        line = len(text) if stop < 0 else stop
        end = None
        for k in range(i + 12, min(i + 94, line) + 1):
            if k == len(text) or text[k] == "\n":
                end = min(k + 1, len(text))
            elif k + 1 < line and text[k] in ".,;!?" and text[k + 1] == " ":
                end = k + 2
            elif k + 2 < line and text[k] in "aeio" and text[k + 1] == " " and "n" <= text[k + 2] <= "z":
                end = k + 2
            elif k + 2 == line and text[k] in ".,;!?" and text[k + 1] == " ":
                end = k + 2
            if end:
                break
        if not end:
            end = min(i + 95, line)
            end += end < len(text) and text[end] == "\n"
        out.append(text[i:end])
        i = end
    return out


def sha(level, content):
    return hashlib.sha256(f"{level}{content}".encode()).hexdigest()


def runs(items):
    """Lists of at most 64 that end after an item whose hash ends in 0 or 8."""
    out, run = [], []
    for x in items:
        run.append(x)
        if x[0][-1] in "08" or len(run) == 64:
            out.append(run)
            run = []
    return [*out, run] if run else out


def short(x):
    return x[:8]


def tree(text):
    leaves = [(sha(0, x),) for x in cut(text)]
    sections = [(sha(1, "".join(h + "= " for h, in run)), "".join(short(h) for h, in run)) for run in runs(leaves)]
    chapters = [(sha(2, "".join(h for h, _ in run)), "".join(f"{short(h)}={m}." for h, m in run)) for run in runs(sections)]
    return sha(3, "".join(h for h, _ in chapters)) + "/" + "".join(f"{short(h)}:{shown}" for h, shown in chapters)


def likeness(a, b):
    """Of two fingerprints, by the leaves they show."""
    a, b = ({m[i : i + 8] for s in x.split("/")[1].split(".") for m in [s.split("=")[-1]] for i in range(0, len(m), 8)} for x in (a, b))
    return 2 * len(a & b) / (len(a) + len(b)) if a or b else 1.0


def check(df):
    rows = sorted(((r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()), key=lambda r: (r[0] is not None, r[0] or 0, hashlib.sha256(r[1].encode()).hexdigest()))
    expected = []
    for i, (d, text) in enumerate(rows):
        after = rows[(i + 1) % len(rows)][1]
        cut = len(text) // 4
        edited = text[: len(text) - cut] + after[:cut]
        expected.append((d, len(text), hashlib.sha256(edited.encode()).hexdigest(), tree(text), tree(edited), round(likeness(tree(text), tree(edited)), 9), round(likeness(tree(text), tree(after)), 9)))
    found = [(r["doc_id"], r["n_chars"], r["edited_sha256"], r["fingerprint"], r["edited_fingerprint"], round(r["near_edited"], 9), round(r["near_next"], 9)) for r in merkle.edited_pairs(df).collect()]
    assert sorted(found, key=str) == sorted(expected, key=str)
    return found


def test_documents(spark):
    found = check(documents(spark))
    long = [r for r in found if r[1] >= 400]
    assert sum(r[5] > r[6] for r in long) >= 0.97 * len(long)
    assert sum(r[5] for r in long) / len(long) > 0.6


def test_awkward_rows(spark):
    check(frame(spark, AWKWARD))
    check(frame(spark, [(5, "only one")]))
    check(frame(spark, [(None, "a"), (None, "b"), (None, None)]))
    assert merkle.edited_pairs(frame(spark, [])).count() == 0


def test_sections_locate_an_edit(spark):
    lines = [f"Line {i} says {i * i} and then {i * 7919 % 1000}, no more.\n" for i in range(400)]
    edited = [*lines]
    edited[200] = "Something else stands here now.\n"
    row = spark.createDataFrame([("".join(lines), "".join(edited))], "a string, b string").select(*[merkle.fingerprint(merkle.leaves(F.col(c))).alias(c) for c in "ab"])
    hit = row.select(merkle.changed_sections(F.col("a"), F.col("b")).alias("x"), merkle.changed_sections(F.col("a"), F.col("a")).alias("same"), F.size(F.split("a", "=")).alias("n")).first()
    assert 1 <= len(hit["x"]) <= 2 and hit["same"] == [] and hit["n"] > 20


def test_likeness_is_of_the_returned_fingerprints(spark):
    out = merkle.edited_pairs(documents(spark).limit(60)).select("*", merkle.likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("again"))
    assert all(abs(r["near_edited"] - r["again"]) < 1e-12 for r in out.collect())


def test_long_texts_have_chapters(spark):
    text = "".join(f"Line {i} says {i * i} and then {i * 7919 % 1000}, no more.\n" for i in range(6000))
    got = frame(spark, [(1, text)]).select(merkle.fingerprint(merkle.leaves(F.col("text"))).alias("x")).first()["x"]
    assert got == tree(text) and got.count(":") > 20 and got.count("=") > 4 * got.count(":")


def test_repeated_rows_are_followed_by_themselves_but_once(spark):
    a, b = "first text of some length " * 9, "second text, quite another " * 9
    check(frame(spark, [(1, a), (1, a), (1, a), (2, b), (2, b), (2, a), (None, b), (None, b)]))
    check(frame(spark, [(1, a), (1, a)]))


def test_small_tasks_give_the_same(spark, monkeypatch):
    monkeypatch.setattr(merkle, "TASK_CHARS", 300)
    check(frame(spark, [*AWKWARD[:6], (None, "x y " * 300), (11, "first, second. " * 200), (12, "third ")]))
