import tracemalloc
import zlib
from collections import Counter

import numpy as np
from termlattice import _tokenizer_assets
from hypothesis import given, settings
from hypothesis import strategies as st
from tests.llm.helpers import AWKWARD, documents, frame
from tokenizers import Tokenizer

from termlattice.llm import packing


def audit(rows, texts, capacity):
    """Round trip: pieces rebuild every document's ids; sequences are gapless and within the capacity."""
    reference = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = {d: [*reference.encode(t or "", add_special_tokens=False).ids, 0] for d, t in texts.items()}
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
    assert by_doc.keys() == ids.keys()
    for d, pieces in by_doc.items():
        pieces.sort(key=lambda r: r["piece"])
        at = 0
        for k, r in enumerate(pieces):
            assert (r["piece"], r["start"]) == (k, at) and r["length"] <= capacity
            assert k == 0 or r["length"] == capacity
            assert zlib.crc32(np.array(ids[d][at : at + r["length"]], "<u4").tobytes()) == r["ids_crc32"]
            at += r["length"]
        assert at == len(ids[d]) and (len(pieces) == 1 or len(ids[d]) > capacity)
    places = {}
    for r in rows:
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in places.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= capacity
    return len(places)


def test_documents_round_trip(spark):
    docs = documents(spark)
    rows = packing.packed(docs).collect()
    used = audit(rows, {r["doc_id"]: r["text"] for r in docs.collect()}, 2048)
    assert used <= 1.02 * packing.lower_bound(Counter(r["length"] for r in rows), 2048)


def test_awkward_rows(spark):
    unique = [r for i, r in enumerate(AWKWARD) if r[0] is not None and r[0] not in [x[0] for x in AWKWARD[:i]]]
    rows = packing.packed(frame(spark, unique), capacity=64).collect()
    audit(rows, {r[0]: r[1] for r in unique}, 64)
    assert packing.packed(frame(spark, AWKWARD)).count() >= len(AWKWARD)
    assert packing.packed(frame(spark, [])).count() == 0


def optimum(sizes, capacity):
    sizes = sorted(sizes, reverse=True)
    best = [len(sizes)]

    def place(i, rooms):
        if len(rooms) >= best[0]:
            return
        if i == len(sizes):
            best[0] = len(rooms)
            return
        for k in {r: k for k, r in enumerate(rooms) if r >= sizes[i]}.values():
            place(i + 1, [*rooms[:k], rooms[k] - sizes[i], *rooms[k + 1 :]])
        place(i + 1, [*rooms, capacity - sizes[i]])

    place(0, [])
    return best[0] if sizes else 0


@settings(max_examples=120, deadline=None)
@given(st.lists(st.integers(1, 20), max_size=9))
def test_plan_is_valid_and_near_optimal(sizes):
    counts = Counter(sizes)
    plan = packing.pack(counts, 20)
    assert all(sum(p) <= 20 for p, _ in plan)
    made = Counter()
    for p, n in plan:
        for s in p:
            made[s] += n
    assert made == counts
    best = optimum(sizes, 20)
    assert packing.lower_bound(counts, 20) <= best
    assert best <= sum(n for _, n in plan) <= best + 1


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(st.integers(1, 64), st.integers(1, 500)), max_size=30))
def test_large_histograms(pairs):
    counts = dict(pairs)
    plan = packing.pack(counts, 64)
    made = Counter()
    for p, n in plan:
        assert sum(p) <= 64
        for s in p:
            made[s] += n
    assert made == Counter(counts)
    assert sum(n for _, n in plan) >= packing.lower_bound(counts, 64)


def test_fast_ids_equal_reference():
    reference = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for text in ("", " ", "  a\n\n b\t", "I'm 'll 12345 çé ¿? \U0001f600‍", "a" * 3000, " " * 3000, "\n" * 999 + "x", "é" * 500, "()!!" * 100):
        assert packing.token_ids(text).tolist() == [*reference.encode(text, add_special_tokens=False).ids, 0]


def test_fillings_of_many_pieces():
    """Sequences of eight and more pieces are found: 4 * 259 + 4 * 253 = 2048."""
    counts = {259: 2240, 253: 2240}
    assert sum(n for _, n in packing.best_fit(counts)) == 600
    plan = packing.pack(counts)
    made = Counter()
    for p, n in plan:
        assert sum(p) <= 2048
        for s in p:
            made[s] += n
    assert made == Counter(counts) and sum(n for _, n in plan) == 560
    assert packing.fillings([100], {100: 50}, 1948) == [(100,) * 19]
    assert packing.complete({100: 50}, 2048, -1, 4) == [((100,) * 20, 2), ((100,) * 10, 1)]


def test_added_tokens_in_a_text(spark):
    """As the .json file has it: the token in a text is its single id."""
    reference = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = {i: t for i, t in enumerate(("a <|endoftext|>b", "<|endoftext|>", "<|endoftext|><|endoftext|> x", "<|endoftext|", " <|ENDOFTEXT|>"))}
    for text in texts.values():
        assert packing.token_ids(text).tolist() == [*reference.encode(text, add_special_tokens=False).ids, 0]
    assert 50256 in packing.token_ids("a <|endoftext|>b")
    audit(packing.packed(frame(spark, list(texts.items()))).collect(), texts, 2048)


def valid(plan, counts, capacity):
    made = Counter()
    for p, n in plan:
        assert sum(p) <= capacity and n > 0
        for s in p:
            made[s] += n
    assert made == Counter(counts)
    return sum(n for _, n in plan)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=9))
def test_search_meets_the_optimum(sizes):
    """Best fit left aside: the search alone ends at the brute-force optimum of small cases."""
    best = optimum(sizes, 20)
    assert valid(packing.Search(Counter(sizes), 20, 10**5).best(10**6, 0), Counter(sizes), 20) == best
    assert sum(n for _, n in packing.pack(Counter(sizes), 20)) == best


def test_completion_beats_best_fit():
    rng = np.random.default_rng(3)
    better = 0
    for _ in range(20):
        counts = {int(k): 7 for k in rng.choice(np.arange(1, 1000), 60, replace=False)}
        first, plan = packing.best_fit(counts), packing.pack(counts)
        assert valid(plan, counts, 2048) <= valid(first, counts, 2048)
        better += sum(n for _, n in plan) < sum(n for _, n in first)
    assert better >= 10


def test_completion_alone_on_short_pieces():
    rng = np.random.default_rng(4)
    for counts in ({1: 5000}, {10: 500}, {k: 1 for k in range(100, 160)}, {k: int(rng.integers(1, 300)) for k in range(1, 161)}):
        assert valid(packing.complete(counts), counts, 2048) <= valid(packing.best_fit(counts), counts, 2048)


def test_domination():
    """9 and 1 don't dominate 5, 3 and 2; 8 takes the place of 5 and 3."""
    counts = {1: 1, 2: 1, 3: 1, 5: 1, 9: 1}
    assert packing.undominated(Counter((5, 3, 2)), counts, sorted(counts), 10)
    assert packing.undominated(Counter((9, 1)), counts, sorted(counts), 10)
    assert not packing.undominated(Counter((5, 3, 2)), counts | {8: 1}, [1, 2, 3, 5, 8, 9], 10)
    assert not packing.undominated(Counter((5, 3)), counts, sorted(counts), 10)


def test_waiting_nodes_hold_no_tables():
    """The search is hundreds of nodes deep here; what it holds doesn't grow with the depth times the lengths."""
    counts = {k: 3 for k in range(20, 600)}
    tracemalloc.start()
    plan, _ = packing.Search(counts, 2048, 10**9)._round(10**6, 0, 0)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    valid(plan, counts, 2048)
    assert len(plan) > 100 and peak < 4e6
