import re
from itertools import combinations

import numpy as np
from tests.llm.helpers import AWKWARD, documents, frame

from termlattice.llm import near_dup


def shingles(text):
    lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", lowered)
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4)))


def brute(rows, percent):
    sets = [shingles(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in combinations(range(len(rows)), 2):
        a, b = sets[i], sets[j]
        if a and b and min(len(a), len(b)) * 100 >= percent * max(len(a), len(b)) and 100 * len(a & b) >= percent * len(a | b):
            root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return [(d is None, d, len(sets[i]), least.get(find(i))) for i, (d, _) in enumerate(rows)]


def check(spark, df, percent):
    rows = [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]
    got = near_dup.groups(df, percent).collect()
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)
    key = lambda x: tuple((y is None, y) for y in x)
    assert sorted(((r["doc_id"] is None, r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=key) == sorted(brute(rows, percent), key=key)


def test_real_documents(spark):
    check(spark, documents(spark), 85)


def test_awkward_rows(spark):
    check(spark, frame(spark, AWKWARD), 80)


def test_chain_of_edits_in_one_large_group(spark):
    """Neighbours are alike, ends are not: no link may get lost, also through blocks."""
    rng = np.random.default_rng(1)
    words = [f"w{rng.integers(10**6)}" for _ in range(120)]
    rows = []
    for i in range(160):
        words = list(words)
        words[int(rng.integers(120))] = f"n{i}"
        rows.append((i, " ".join(words)))
    rows += [(1000 + i, " ".join(f"w{rng.integers(10**6)}" for _ in range(50))) for i in range(20)]
    old, near_dup.BLOCK = near_dup.BLOCK, 16
    try:
        check(spark, frame(spark, rows), 85)
        check(spark, frame(spark, rows), 92)
    finally:
        near_dup.BLOCK = old


def test_empty_table(spark):
    assert near_dup.groups(frame(spark, [])).count() == 0
    assert near_dup.survivors(frame(spark, [])).count() == 0


def test_survivors_keep_columns(spark):
    df = frame(spark, AWKWARD)
    out = near_dup.survivors(df)
    assert out.columns == df.columns
    assert {1, 2, 3, 4, 7, 9} == {r["doc_id"] for r in out.collect()}


def test_ids_with_several_texts_are_judged_by_text(spark):
    """What groups() keeps survives: neither a repeated nor a null id takes another text with it."""
    t, u, v = (" ".join(f"{c}{i}" for i in range(30)) for c in "tuv")
    rows = [(1, t), (5, t), (5, u), (None, t), (None, v), (6, u + " more"), (7, None), (7, u)]
    df = frame(spark, rows)
    left = sorted(((r["doc_id"], r["text"]) for r in near_dup.survivors(df).collect()), key=str)
    assert left == sorted([(1, t), (5, u), (None, v), (7, None)], key=str)
    check(spark, df, 80)


def test_large_sets_make_smaller_tiles(spark):
    rng = np.random.default_rng(5)
    base = [f"w{rng.integers(10**6)}" for _ in range(400)]
    rows = []
    for i in range(40):
        base = list(base)
        for _ in range(4):
            base[int(rng.integers(400))] = f"n{i}x{rng.integers(10**6)}"
        rows.append((i, " ".join(base)))
    old, near_dup.BLOCK_BYTES = near_dup.BLOCK_BYTES, 4 * 400 * 8
    try:
        check(spark, frame(spark, rows), 85)
    finally:
        near_dup.BLOCK_BYTES = old


def test_register_estimates():
    rng = np.random.default_rng(3)
    errors = []
    for share in (0.5, 0.8, 0.95):
        base = rng.integers(0, 2**63, 4000, dtype=np.uint64)
        other = np.concatenate([base[: int(4000 * share)], rng.integers(0, 2**63, 4000 - int(4000 * share), dtype=np.uint64)])
        a, b = (near_dup.registers(np.unique(near_dup._mixed(x))) for x in (base, other))
        true = len(np.intersect1d(base, other)) / len(np.union1d(base, other))
        found, used = near_dup.estimate(a[None], b[None], np.array([4000]), np.array([4000]))
        errors.append(abs(found[0] - true))
        assert used[0] == near_dup.REGISTERS
    assert max(errors) < 0.2
