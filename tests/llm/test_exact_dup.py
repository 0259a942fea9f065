import hashlib

import pytest
from pyspark.sql import functions as F
from tests.llm.helpers import AWKWARD, LONG, documents, frame

from termlattice.llm import exact_dup


def check(df):
    rows = [(r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()]
    best, size = {}, {}
    for d, t in rows:
        size[t] = size.get(t, 0) + 1
        if t not in best or (d is not None and (best[t] is None or d > best[t])):
            best[t] = d
    found = exact_dup.classes(df).collect()
    key = lambda x: str(x)
    assert sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in found), key=key) == sorted(((d, best[t], size[t], hashlib.sha256(t.encode()).hexdigest()) for d, t in rows), key=key)
    kept = [r for r in found if r["kept"]]
    assert len(kept) == len(best) and all(r["doc_id"] == r["keep_id"] for r in kept)
    out = exact_dup.survivors(df)
    assert out.columns == df.columns
    assert sorted((str(r["doc_id"]), r["text"] or "") for r in out.collect()) == sorted((str(d), t) for t, d in best.items())


CASES = [*AWKWARD, (20, LONG), (21, LONG[:-1] + "?"), (22, LONG), (22, LONG), (None, "x"), (None, "x"), (23, "X")]


def test_documents(spark):
    check(documents(spark))


def test_awkward_rows(spark):
    check(frame(spark, CASES))


@pytest.mark.parametrize("bits", [0, 1])
def test_colliding_identifiers_are_found_out(spark, monkeypatch, bits):
    """With identifiers of no or one bit nearly all chunks collide, and texts must still be told apart."""
    own = exact_dup.recipe
    monkeypatch.setattr(exact_dup, "recipe", lambda text: F.transform(own(text), lambda c: F.struct((c["id"].bitwiseAND(F.lit(bits))).alias("id"), c["n"].alias("n"), c["sha"].alias("sha"))))
    check(frame(spark, CASES))


def test_recipes_rebuild_the_text_and_survive_edits(spark):
    cut = lambda t: spark.createDataFrame([(t,)], "t string").select(F.regexp_extract_all("t", F.lit(exact_dup.CUTS), F.lit(0)).alias("c")).first()["c"]
    a, b = cut(LONG), cut("one more word at the start " + LONG)
    assert "".join(a) == LONG and max(map(len, a)) <= 4096
    assert len(set(a) & set(b)) >= len(set(a)) - 3


def test_empty_table(spark):
    assert exact_dup.classes(frame(spark, [])).count() == 0 and exact_dup.survivors(frame(spark, [])).count() == 0
