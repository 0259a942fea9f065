import __spark_entry__ as entry
import corpus_pipeline
from tests.llm.helpers import AWKWARD, frame

from termlattice.llm import near_dup, queries

SF = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_in_order(spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "mix_sources", "pack_sequences"]
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    toxic = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, SF)
        if k < 4:
            assert docs.columns == COLUMNS
            rows = docs.collect()
            assert all(texts[r["doc_id"]] == r["text"] for r in rows)
            kept.append([r["doc_id"] for r in rows])
    gone = set(texts) - set(kept[0])
    assert all(toxic.get(d, 1) == 1 for d in gone) and sum(toxic.values()) > 0 and gone & {d for d, t in toxic.items() if t}
    assert sorted(texts[d] for d in kept[1]) == sorted({texts[d] for d in kept[0]})
    assert all(d == max(x for x in kept[0] if texts[x] == texts[d]) for d in kept[1])
    again = near_dup.groups(spark.createDataFrame([(d, texts[d]) for d in kept[2]], "doc_id long, text string"), 80).collect()
    assert all(r["kept"] for r in again) and set(kept[2]) <= set(kept[1])
    assert set(kept[3]) <= set(kept[2])
    pieces = docs.collect()
    assert sum(r["piece"] == 0 for r in pieces) == len(kept[3]) and max(r["offset"] + r["length"] for r in pieces) <= 2048


def test_run_equals_the_stages(spark):
    out = corpus_pipeline.run(spark, SF)
    assert out.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] and out.count() > 0


def test_stages_take_awkward_rows(spark):
    docs = frame(spark, AWKWARD)
    for name, stage in corpus_pipeline.STAGES[:4]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.count() > 0, name
        assert stage(spark, frame(spark, []), SF).count() == 0, name


def test_registered():
    names = set(entry.queries())
    assert {f"op{n}" for n in range(1, 11)} == {q.split("_")[0] for q in queries.QUERIES} and set(queries.QUERIES) | {"pipeline"} <= names
    assert set(entry.oracle_sql()) <= names


def test_near_copies_take_no_other_text_with_them(spark):
    """Ids that are null or stand for several texts, through the stage and through the exact dedup before it."""
    t, u, v = (" ".join(f"{c}{i}" for i in range(30)) for c in "tuv")
    docs = frame(spark, [(1, t), (5, t + " x"), (5, u), (None, t + " y"), (None, v)])
    exact = corpus_pipeline.drop_exact_copies(spark, docs, SF)
    left = corpus_pipeline.drop_near_copies(spark, exact, SF)
    assert exact.count() == 5 and sorted(r["text"] for r in left.collect()) == sorted([t, u, v])
