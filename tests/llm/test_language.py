import re
import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from tests.llm.helpers import AWKWARD, LONG, frame

from termlattice.llm import language


def naive_phrases(text, reference):
    """Greedy longest matches over the whole text."""
    n = i = 0
    while i < len(text):
        k = 1
        while i + k <= len(text) and text[i : i + k] in reference:
            k += 1
        i += max(1, k - 1)
        n += 1
    return n


def letters(text):
    """Lower-case letters with one mark for whatever is between them."""
    return re.sub("\0+", "\0", "".join(c.lower() if c.isalpha() else "\0" for c in text))


@settings(max_examples=120, deadline=None)
@given(st.text("abcéд漢 ", min_size=1, max_size=60), st.lists(st.text("abcdéèд漢字", min_size=1, max_size=60), min_size=1, max_size=4), st.integers(1, 9))
def test_phrases_equal_naive_longest_matches(reference, texts, block):
    """Blocks of any size give the parse of the whole text; symbols are the bytes of letters."""
    if not any(map(str.isalpha, reference)):
        return
    old, language.BLOCK = language.BLOCK, block
    try:
        cost = language.Parser({"x": reference, "y": "abd" + reference[::-1]}).costs([*texts, "  "])
    finally:
        language.BLOCK = old
    for row, text in zip(cost, texts, strict=False):
        for j, known in enumerate((letters(reference), letters("abd" + reference[::-1]))):
            n = naive_phrases(letters(text).encode(), known.encode())
            assert np.isclose(row[j], n * np.log2(max(2, len(known))) / len(letters(text)))


def test_scripts_with_many_letters():
    """Languages that share a script differ by letters beyond any alphabet's most frequent ones."""
    rng = np.random.default_rng(2)
    signs = [chr(c) for c in range(0x4E00, 0x4E00 + 3000)]
    cyrillic, latin = [chr(c) for c in range(0x430, 0x450)], list("abcdefghijklmnopqrstuvwxyz")
    own = {"a": signs[:2000], "b": signs[1000:], "c": cyrillic[:28], "d": cyrillic[4:], "e": latin}
    words = {k: ["".join(rng.choice(v, 2 if k in "ab" else 6)) for _ in range(400)] for k, v in own.items()}
    draw = lambda k, n: " ".join(rng.choice(words[k], n))
    parser = language.Parser({k: draw(k, 3000) for k in own})
    texts = [draw(k, 40) for k in own for _ in range(10)]
    assert parser.predict(texts)[0] == [k for k in own for _ in range(10)]


def test_sample_is_of_whole_texts(spark):
    rows = [(3 * i, f"{'x' * (i % 7)} mot{i} " * (9000 if i == 2 else 20), "fr", "a") for i in range(60)]
    found = language.references(frame(spark, [*rows, (500, "lang " * 40000, "de", "a"), (None, "nul", "de", "a"), (501, None, "de", "b")]))
    assert all(" ".join(t.split()) in " ".join(found["fr"].split()) or t not in found["fr"] for _, t, _, _ in rows) and "mot2 " not in found["fr"]
    assert found["de"].startswith("nul")
    only_long = language.references(frame(spark, [(500, "lang " * 40000, "de", "a")]))
    assert only_long.get("de", "lang " * 40000) == "lang " * 40000


def test_predictions_equal_naive_parse(spark):
    """The query's languages and scores, from the samples it learns from and longest matches looked up one by one."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    known = {k: letters(v) for k, v in language.references(docs).items()}
    texts = {r["doc_id"]: r["text"] for r in docs.filter("length(text) between 1 and 400").collect()}
    assert len(known) == 4 and len(texts) >= 10
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.predict(docs).collect()}
    for d, text in texts.items():
        own = letters(text)
        if not own.strip("\0"):
            assert got[d] == ("und", 0)
            continue
        costs = sorted((naive_phrases(own.encode(), v.encode()) * np.log2(max(2, len(v))) / len(own), k) for k, v in known.items())
        assert got[d][0] == costs[0][1] and np.isclose(got[d][1], 1 - costs[0][0] / costs[1][0])


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = language.predict(docs).join(docs.select("doc_id", "lang", "text"), "doc_id").collect()
    assert len(rows) == docs.count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in rows)
    assert all(0 <= r["score"] <= 1 for r in rows)
    apart = [r for r in rows if r["held_out"]]
    assert sum(r["lang"] == r["lang_pred"] for r in apart) / len(apart) >= 0.97


def test_only_what_may_be_learned_from_matters(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    other = docs.selectExpr("doc_id", "text", "case when crc32(cast(string(doc_id) as binary)) % 3 = 1 then 'xx' else lang end as lang", "'s' as source", "n_chars")
    key = lambda df: sorted((r["doc_id"], r["lang_pred"], r["score"]) for r in df.collect())
    assert key(language.predict(docs)) == key(language.predict(other))


def test_awkward_rows(spark):
    rows = {(r["doc_id"], r["lang_pred"]) for r in language.predict(frame(spark, [*AWKWARD, (40, "12 34 !!", "en"), (41, "\U00010400\U00010401", None)])).collect()}
    assert {(1, "und"), (2, "und"), (3, "und"), (40, "und")} <= rows and all(x != "und" for d, x in rows if d in (4, 7, 9, 41))
    assert {r["lang_pred"] for r in language.predict(frame(spark, [(1, "abc", None), (2, LONG, None)])).collect()} == {"und"}
    assert language.predict(frame(spark, [])).count() == 0


def test_long_texts_are_read_whole():
    parser = language.Parser({"a": "aaab" * 300, "b": "ccdd" * 300})
    names, scores = parser.predict(["ccdd" * 100, "aaab" * 20000 + "ccdd" * 30000, None, "  ", "aaab" * 30000 + "ccdd" * 20000])
    assert names == ["b", "b", "und", "und", "a"] and scores[0] > 0.5
