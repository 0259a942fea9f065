"""Near duplicates by HyperMinHash: compressed registers, banding, corrected estimates, exact links, components.

1. Each distinct shingle set is one node (sets by a 128-bit digest), with 125 registers: of the smallest hash in its
   bucket, the leading zeros (6 bits) and the 10 bits that follow. Empty buckets borrow from a fixed random order for
   banding only. 25 bands of 5 registers propose candidates; a pair at 0.85 is missed with chance 4e-7,
   one at 0.8 with chance 5e-5.
2. In every band bucket all nodes are paired with one hub, so pairs grow linearly with the bucket. A bucket is dealt out
   by SALTS parts, each with a hub of its own that is paired with the bucket's, so no key holds more than its share.
3. Pairs whose collision-corrected register estimate is more than 5 standard errors below the threshold are
   dropped; the rest is verified on the full sets.
4. Components by contraction. Buckets that still hold several components are gone through completely, in tiles of
   bounded size (rows and bytes): members that look like one of another component are compared on their full sets there,
   by matrix products, and of the links found those that join components are kept. So no link that a bucket proposes is lost, and
   no list of pairs grows with the square of a group.

Edge cases: null or wordless texts have no shingle and link with nothing; fewer than five words make one shingle;
sets of fewer than six shingles can only link when equal. A group without any doc_id has a null component_id, and rows
with null doc_id are kept only then; repeated rows are one node and share its component. Where rows of one doc_id have
different texts, each is judged by its own text. Very long texts are taken whole. Columns beside doc_id and text, whatever
their names, aren't read; survivors() returns them unchanged.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import discard, shelve, slices

WORDS, BANDS, ROWS, MANTISSA = 5, 25, 5, 10
REGISTERS = BANDS * ROWS
EMPTY = np.uint16(0xFFFF)
#: Parts of a bucket's key; members and bytes of shingles (a set has 8 for each) in a block, two of which make a tile.
SALTS, BLOCK, BLOCK_BYTES = 16, 2048, 16 << 20
_rng = np.random.default_rng(20)
_ORDERS = np.array([_rng.permutation(REGISTERS) for _ in range(REGISTERS)])
_ODD = _rng.integers(1, 2**63, size=WORDS + ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.empty(0, np.uint64)
    if len(tokens) < words:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(tokens), seed=len(tokens))], np.uint64)
    each = np.fromiter(map(xxhash.xxh3_64_intdigest, tokens), np.uint64, len(tokens))
    n = len(each) - words + 1
    total = each[:n] * _ODD[0]
    for i in range(1, words):
        total = total + each[i : i + n] * _ODD[i % len(_ODD)] + np.uint64(i)
    return np.unique(_mixed(total))


def registers(hashes: np.ndarray) -> np.ndarray:
    """One 16-bit register for each bucket, EMPTY where no hash falls."""
    out = np.full(REGISTERS, EMPTY, np.uint16)
    k = np.uint64(REGISTERS)
    bucket = (((hashes >> np.uint64(32)) * k + (((hashes & np.uint64(0xFFFFFFFF)) * k) >> np.uint64(32))) >> np.uint64(32)).astype(np.int64)
    bucket, first = np.unique(bucket, return_index=True)  # hashes ascend, so the first of a bucket is its smallest
    inside = hashes[first] * k  # what is left of the hash below the bucket number
    top = np.floor(np.log2(np.maximum(inside, np.uint64(1)).astype(np.float64))).astype(np.int64)
    top = np.minimum(top, 63)
    top = np.where((np.uint64(1) << top.astype(np.uint64)) > inside, np.maximum(top - 1, 0), top)  # floats round up near powers of two
    zeros = 63 - top
    rest = np.where(zeros < 63, inside << np.minimum(zeros + 1, 63).astype(np.uint64), np.uint64(0))
    out[bucket] = (np.minimum(zeros, 62).astype(np.uint64) << np.uint64(MANTISSA) | rest >> np.uint64(64 - MANTISSA)).astype(np.uint16)
    return out


def band_keys(regs: np.ndarray) -> np.ndarray:
    """One hash for each band; an empty register takes the value of the first filled one in its own fixed order."""
    filled = regs != EMPTY
    full = regs if filled.all() else np.where(filled, regs, regs[_ORDERS[np.arange(REGISTERS), np.argmax(filled[_ORDERS], axis=1)]])
    rows = full.reshape(BANDS, ROWS).astype(np.uint64)
    total = (np.arange(1, BANDS + 1, dtype=np.uint64) << np.uint64(48)) + (rows + np.uint64(1)) @ _ODD[WORDS:]
    return _mixed(total).view(np.int64)


def estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Corrected Jaccard estimates of rows of registers, and the number of buckets each rests on."""
    used = np.maximum(((a != EMPTY) | (b != EMPTY)).sum(axis=-1), 1)
    equal = ((a == b) & (a != EMPTY)).sum(axis=-1)
    ratio = 4.0 * (nb / na) / (1.0 + nb / na) ** 2
    chance = 0.169919487159739 * ratio / 2**MANTISSA
    return np.clip((equal / used - chance) / (1 - chance), 0, 1), used


def _likely(a, b, na, nb, least: float) -> np.ndarray:
    found, used = estimate(a, b, na, nb)
    smaller, larger = np.minimum(na, nb), np.maximum(na, nb)
    return (found >= least - 5 * np.sqrt(least * (1 - least) / used)) & (smaller >= least * larger)


def _signatures(words: int, smallest: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            n, digest, regs, keys = [], [], [], []
            for text in batch.column(1):
                s = shingle_set(text.as_py(), words)
                n.append(len(s))
                digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
                r = registers(s) if len(s) >= smallest else None
                regs.append(None if r is None else r.tobytes())
                keys.append(None if r is None else band_keys(r))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(regs, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "text_key", "n", "digest", "regs", "keys"])

    return run


def _sets(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            sets = [shingle_set(t.as_py(), words) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], ["digest", "members"])

    return run


def _register_rows(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(-1, REGISTERS)


def _estimated(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                a, b, na, nb, ra, rb = batch.columns
                keep = _likely(_register_rows(ra), _register_rows(rb), na.to_numpy(), nb.to_numpy(), least)
                yield pa.RecordBatch.from_arrays([a.filter(pa.array(keep)), b.filter(pa.array(keep))], ["a", "b"])

    return run


def _verified(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                common = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * common >= percent * (len(x) + len(y) - common))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["a", "b"])

    return run


def _tiles(batches: Iterator[pa.RecordBatch], names: tuple[str, ...], binary: str) -> Iterator[dict]:
    """Rows sorted by (key, tile) as one dict of arrays for each tile; binary is a list of bytes."""
    held: dict | None = None
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = {k: batch.column(k).to_numpy() for k in names}
        rows[binary] = np.array(batch.column(binary).to_pylist() + [None], dtype=object)[:-1]
        if held is not None:
            rows = {k: np.concatenate([held[k], rows[k]]) for k in rows}
        ends = np.flatnonzero((rows["key"][1:] != rows["key"][:-1]) | (rows["tile"][1:] != rows["tile"][:-1])) + 1
        bounds = [0, *ends.tolist()]
        for s, e in zip(bounds, bounds[1:], strict=False):
            yield {k: v[s:e] for k, v in rows.items()}
        held = {k: v[bounds[-1] :] for k, v in rows.items()}
    if held is not None:
        yield held


def _promising(least: float):
    """Members of a tile that look like a member of another component with which they haven't been compared."""

    def keep(rows: dict) -> np.ndarray:
        left, right = np.flatnonzero(rows["side"] <= 1), np.flatnonzero(rows["side"] >= 1)
        regs, n, comp, id_, tie = np.frombuffer(b"".join(rows["regs"]), np.uint16).reshape(-1, REGISTERS), rows["n"], rows["comp"], rows["id"], rows["tie"]
        hit = np.zeros(len(n), bool)
        for start in range(0, len(left), 64):
            some = left[start : start + 64]
            i, j = (x.ravel() for x in np.meshgrid(some, right, indexing="ij"))
            open_ = (comp[i] != comp[j]) & (tie[i] != id_[j]) & (tie[j] != id_[i])
            i, j = i[open_], j[open_]
            for s in range(0, len(i), 65536):
                p, q = i[s : s + 65536], j[s : s + 65536]
                ok = _likely(regs[p], regs[q], n[p], n[q], least)
                hit[p[ok]] = True
                hit[q[ok]] = True
        return hit

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("key", "tile", "id", "side", "comp", "n", "tie")
        for rows in _tiles(batches, names, "regs"):
            hit = keep(rows)
            if hit.any():
                yield pa.RecordBatch.from_arrays([pa.array(rows[k][hit]) for k in ("key", "id", "comp", "n")], ["key", "id", "comp", "n"])

    return run


def exact_links(sets: list[np.ndarray], comp: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int, step: int = 128) -> list[tuple[int, int]]:
    """Links between different components that join them: all pairs of left and right are compared on their full sets, by
    products of 0/1 matrices over shared shingles; pairs whose components are joined meanwhile are left out."""
    sizes = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(len(sets)), sizes)
    _, ids, often = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = often[ids] > 1
    ids, owner = ids[shared], owner[shared]
    ends = np.searchsorted(owner, np.arange(len(sets) + 1))
    comp, out = comp.copy(), []
    for start in range(0, len(left), step):
        some = left[start : start + step]
        others = right[np.isin(comp[right], np.unique(comp[some]), invert=True)] if len(np.unique(comp[some])) == 1 else right
        if not len(others):
            continue
        mine = [ids[ends[i] : ends[i + 1]] for i in some]
        columns = np.unique(np.concatenate(mine))
        common = np.zeros((len(some), len(others)), np.float32)
        theirs = [ids[ends[j] : ends[j + 1]] for j in others]
        rows_a, rows_b = np.repeat(np.arange(len(some)), [len(x) for x in mine]), np.repeat(np.arange(len(others)), [len(x) for x in theirs])
        flat_a, flat_b = np.concatenate(mine), np.concatenate(theirs)
        for c in range(0, len(columns), 2048):
            part = columns[c : c + 2048]
            a, b = np.zeros((len(some), len(part)), np.float32), np.zeros((len(others), len(part)), np.float32)
            for matrix, rows, flat in ((a, rows_a, flat_a), (b, rows_b, flat_b)):
                at = np.minimum(np.searchsorted(part, flat), len(part) - 1)
                inside = part[at] == flat
                matrix[rows[inside], at[inside]] = 1
            common += a @ b.T
        met = common.astype(np.int64)
        linked = 100 * met >= percent * (sizes[some][:, None] + sizes[others][None, :] - met)
        linked &= comp[some][:, None] != comp[others][None, :]
        for x, y in zip(*np.nonzero(linked), strict=True):
            i, j = some[x], others[y]
            if comp[i] != comp[j]:
                out.append((int(i), int(j)))
                comp[comp == comp[j]] = comp[i]
    return out


def _linked(percent: int):
    """Rows sorted by (key, tile) with full sets: links (a, b) that join components."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _tiles(batches, ("key", "tile", "side", "id", "comp"), "members"):
            left, right = np.flatnonzero(rows["side"] <= 1), np.flatnonzero(rows["side"] >= 1)
            if len(left) and len(right):
                found = exact_links([np.frombuffer(m, np.uint64) for m in rows["members"]], rows["comp"], left, right, percent)
                if found:
                    a, b = (rows["id"][list(x)] for x in zip(*found, strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])

    return run


def components(edges: DataFrame) -> DataFrame:
    """edges(a, b) -> (id, comp): comp is one node of the component. Contracts every node to its smallest neighbour's
    smallest neighbour until no edge is left; on the driver only the count of edges."""
    labels, left = None, edges
    while True:
        both = left.select("a", "b").unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        near = shelve(near, "cc-near")
        step = near.alias("x").join(near.alias("y"), F.col("x.m") == F.col("y.a")).select(F.col("x.a").alias("v"), F.col("y.m").alias("to"))
        step = shelve(step, "cc-step")
        before = labels
        if labels is None:
            labels = shelve(step.select(F.col("v").alias("id"), F.col("to").alias("comp")), "cc-labels")
        else:
            labels = shelve(labels.join(step, F.col("comp") == F.col("v"), "left").select("id", F.coalesce("to", "comp").alias("comp")), "cc-labels")
            discard(before)
        moved = left.join(step, F.col("a") == F.col("v")).select(F.col("to").alias("a"), "b").join(step, F.col("b") == F.col("v")).select("a", F.col("to").alias("b"))
        done = left if left is not edges else None
        left = shelve(moved.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "cc-left")
        discard(near, step, *([done] if done is not None else []))
        if left.isEmpty():
            discard(left)
            return labels


def _sets_of(ids: DataFrame, docs: DataFrame, nodes: DataFrame, words: int) -> DataFrame:
    """(id, members): full sets of the nodes in ids(id), made again from the texts of these nodes only."""
    wanted = shelve(nodes.join(ids.distinct(), "id", "left_semi").select("id", "digest", "first_doc"), "near-wanted")
    texts = docs.select("doc_id", "text").join(wanted.select(F.col("first_doc").alias("_d")), F.col("doc_id").eqNullSafe(F.col("_d")), "left_semi").select("text")
    sets = texts.mapInArrow(_sets(words), "digest binary, members binary").dropDuplicates(["digest"])
    out = shelve(sets.join(wanted, "digest").select("id", "members"), "near-sets")
    discard(wanted)
    return out


def _salt() -> Column:
    return F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")


def _hubs(bands: DataFrame) -> DataFrame:
    """bands(key, salt, id) -> (key, salt, id, tie, m) of buckets of m > 1 nodes; tie: the node that id is compared with."""
    bands = bands.filter("key is not null and salt is not null").repartition("key", "salt")  # moved once, for the parts and for the join with them
    parts = bands.groupBy("key", "salt").agg(F.min("id").alias("part_hub"), F.count(F.lit(1)).alias("k"))
    of_key = Window.partitionBy("key")  # at most SALTS parts
    tops = parts.select("key", "salt", "part_hub", F.min("part_hub").over(of_key).alias("hub"), F.sum("k").over(of_key).alias("m"))
    live = bands.join(tops.filter("m > 1"), ["key", "salt"])  # most buckets hold one node only, and are done with
    return live.select("key", "salt", "id", F.when(F.col("id") == F.col("part_hub"), F.col("hub")).otherwise(F.col("part_hub")).alias("tie"), "m")


def _in_parts(member: DataFrame, found: DataFrame) -> DataFrame:
    """member(key, salt, ..) joined with found(key, ..), a row a key, through the parts of the keys."""
    return member.join(member.select("key", "salt").distinct().join(found, "key"), ["key", "salt"])


def _dealt(inside: DataFrame) -> DataFrame:
    """inside(key, id, .., g) -> tiles of a bucket in g blocks: a member goes to the g tiles of its block; side: 0 left, 2
    right, 1 both."""
    block = F.pmod(F.xxhash64("id", F.lit(1)), F.col("g")).cast("int")
    tiled = inside.withColumn("i", block).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    side = F.when(F.col("i") == F.col("j"), 1).when(F.col("i") < F.col("j"), 0).otherwise(2)
    return tiled.withColumn("tile", F.least("i", "j").cast("long") * F.col("g") + F.greatest("i", "j")).withColumn("side", side).drop("i", "j", "g")


def _classes(docs: DataFrame, percent: int, words: int) -> DataFrame:
    """groups(), and text_key: the hash of the text."""
    least = percent / 100
    smallest = next(n for n in range(1, 1000) if 100 * n >= percent * (n + 1))  # smaller sets can only be equal
    rows = shelve(docs.select("doc_id", "text", F.xxhash64("text").alias("text_key")).mapInArrow(_signatures(words, smallest), "doc_id long, text_key long, n long, digest binary, regs binary, keys array<long>"), "near-rows")
    nodes = rows.filter("digest is not null").groupBy("digest").agg(F.min("doc_id").alias("first_doc"), F.count(F.lit(1)).alias("copies"), F.first("n").alias("n"), F.first("regs").alias("regs"), F.first("keys").alias("keys"))
    nodes = shelve(nodes.withColumn("id", F.monotonically_increasing_id()), "near-nodes")
    live = shelve(_hubs(nodes.filter("regs is not null").select(F.explode("keys").alias("key"), _salt().alias("salt"), "id")), "near-live")
    pairs = shelve(live.filter("id <> tie").select(F.least("tie", "id").alias("a"), F.greatest("tie", "id").alias("b")).distinct(), "near-pairs")
    sig = nodes.filter("regs is not null").select("id", "n", "regs")
    left, right = sig.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("regs").alias("ra")), sig.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("regs").alias("rb"))
    likely = pairs.join(left, "a").join(right, "b").select("a", "b", "na", "nb", "ra", "rb").mapInArrow(_estimated(least), "a long, b long")
    likely = shelve(likely, "near-likely")
    discard(pairs)
    sets = _sets_of(likely.select(F.col("a").alias("id")).unionByName(likely.select(F.col("b").alias("id"))), docs, nodes, words)
    both = likely.join(sets.select(F.col("id").alias("a"), F.col("members").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("members").alias("y")), "b")
    links = shelve(both.select("a", "b", "x", "y").mapInArrow(_verified(percent), "a long, b long"), "near-links")
    discard(likely, sets)
    labels = components(links)

    # buckets of three or more that still hold several components: their pairs with the hubs are done, the others not
    known = sig.select("id", "n").join(labels, "id", "left").select("id", "n", F.coalesce("comp", "id").alias("comp"))
    known = shelve(known, "near-known")
    member = live.filter("m > 2").join(known, "id")
    parts = member.groupBy("key", "salt").agg(F.min("comp").alias("low"), F.max("comp").alias("high"))
    mixed = parts.groupBy("key").agg(F.min("low").alias("low"), F.max("high").alias("high")).filter("low <> high").select("key")
    inside = shelve(_in_parts(member, mixed).select("key", "id", "comp", "n", "tie", F.ceil(F.col("m") / BLOCK).cast("int").alias("g")), "near-mixed")
    discard(live, known)
    tiled = _dealt(inside).join(sig.drop("n"), "id").repartition("key", "tile").sortWithinPartitions("key", "tile").select("key", "tile", "side", "id", "comp", "n", "tie", "regs")
    found = tiled.mapInArrow(_promising(least), "key long, id long, comp long, n long").distinct()
    open_ = shelve(found.withColumn("salt", _salt()), "near-open")
    discard(inside)
    if not open_.isEmpty():
        weight = open_.groupBy("key", "salt").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("m")).groupBy("key").agg(F.sum("n").alias("n_all"), F.sum("m").alias("m"))
        g = F.greatest(F.ceil(F.col("m") / BLOCK), F.ceil(F.col("n_all") * 8 / BLOCK_BYTES)).cast("int")
        sized = _dealt(_in_parts(open_, weight).select("key", "id", "comp", g.alias("g")))
        sets = _sets_of(open_.select("id"), docs, nodes, words)
        full = sized.join(sets, "id").repartition("key", "tile").sortWithinPartitions("key", "tile").select("key", "tile", "side", "id", "comp", "members")
        more = shelve(full.mapInArrow(_linked(percent), "a long, b long").distinct(), "near-more")
        discard(sets)
        if not more.isEmpty():
            discard(labels)
            labels = components(links.unionByName(more))

    joined = nodes.select("id", "digest", "first_doc", "copies").join(labels, "id", "left")
    smallest_doc = joined.filter("comp is not null").groupBy("comp").agg(F.min("first_doc").alias("least_doc"))
    shared = joined.join(smallest_doc, "comp", "left").filter("copies > 1 or comp is not null").select("digest", F.coalesce("least_doc", "first_doc").alias("component"), F.lit(True).alias("hit"))
    out = rows.select("doc_id", "text_key", "n", "digest").join(shared, "digest", "left")
    component = F.when(F.col("hit"), F.col("component")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"), "text_key")


def groups(docs: DataFrame, percent: int = 80, words: int = WORDS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, for similarity of at least percent / 100."""
    return _classes(docs, percent, words).drop("text_key")


def survivors(docs: DataFrame, percent: int = 80, words: int = WORDS) -> DataFrame:
    """docs with one document of each group, its columns unchanged: the rows that groups() keeps, so a repeated row stays as
    often as it is there."""
    found = shelve(_classes(docs, percent, words).select("doc_id", "text_key", "kept"), "near-classes")
    ids = lambda which: found.filter(which).select(F.col("doc_id").alias("_tl_id")).distinct()
    gone = shelve(ids("not kept"), "near-gone")
    on_id = docs["doc_id"].eqNullSafe(F.col("_tl_id"))
    if gone.alias("g").join(ids("kept").alias("k"), F.col("g._tl_id").eqNullSafe(F.col("k._tl_id")), "left_semi").isEmpty():
        return docs.join(gone, on_id, "left_anti")
    # ids with a text that stays and one that goes: id and text decide together
    gone = shelve(found.filter("not kept").select(F.col("doc_id").alias("_tl_id"), F.col("text_key").alias("_tl_key")).distinct(), "near-gone-texts")
    return docs.join(gone, on_id & (F.xxhash64(docs["text"]) == F.col("_tl_key")), "left_anti")
