"""Best-fit packing of tokenised documents into sequences, by bin completion in a branch and bound.

Documents are tokenised once; longer ones than a sequence are cut so that only the first piece may be short. What
is packed is the histogram of piece lengths (at most CAPACITY rows, whatever the corpus), so the search runs
on the driver in bounded memory. Best-fit decreasing is the first incumbent. Where it needs more than the lower bound, a
depth-first search branches over the undominated fillings around the largest length left, the fullest first, each taken
as often as its lengths last, later also once; a branch whose waste shows that it can't beat the incumbent is cut. Branches
that depart from the first filling at 0, 1, 2, 4 .. places are gone through in turn. The search ends at the lower bound,
when no branch is left (the plan is then the best there is), or after NODES fillings: the only bound of the effort, and
none on what is packed. Pieces then find their place by their number within their length, which needs no sort.

Ids are those of the vocabulary's .json file, texts that hold one of its added tokens included.

Edge cases: null is the empty text, a document of the end token alone; very long texts are cut, never shortened; repeated
rows and null ids are packed like others; columns beside doc_id and text, whatever their names, aren't read; an empty
table gives an empty result.
"""

from __future__ import annotations

import base64
import functools
import zlib
from bisect import bisect_left, bisect_right, insort
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import shelve, slices

CAPACITY, END = 2048, 0
#: Fillings that the search looks at.
NODES = 10_000
TOKENIZER = "byte_bpe_50k"


@functools.cache
def _fast(name: str):
    """The vocabulary as ranks: the same ids as the .json file for texts without an added token, four times as fast."""
    from termlattice import _tokenizer_assets
    import tiktoken

    with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@functools.cache
def _reference(name: str):
    from termlattice import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))


@functools.cache
def _added(name: str) -> tuple[str, ...]:
    """Tokens that stand for themselves wherever a text holds them."""
    return tuple(t.content for t in _reference(name).get_added_tokens_decoder().values())


def token_ids(text: str | None, name: str = TOKENIZER, added: tuple[str, ...] | None = None) -> np.ndarray:
    """Ids of the text, then the end token. added: the vocabulary's added tokens, where the caller has them."""
    text = text or ""
    ids = None
    if not any(t in text for t in (_added(name) if added is None else added)):
        try:
            ids = _fast(name).encode_ordinary(text)
        except BaseException as e:  # noqa: BLE001 - the fast library panics on some degenerate inputs
            if isinstance(e, (KeyboardInterrupt, SystemExit)):
                raise
    if ids is None:
        ids = _reference(name).encode(text, add_special_tokens=False).ids
    return np.array([*ids, END], "<u4")


def cut_points(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: all full but for the first."""
    first = n % capacity or capacity
    return [(0, first), *((s, capacity) for s in range(first, n, capacity))]


def _pieces(capacity: int, name: str):
    added = _added(name)  # on the driver, so that tasks load the .json file only for texts that need it

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seen = TaskContext.get().partitionId(), Counter()
        for batch in slices(batches):
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = token_ids(text.as_py(), name, added)
                for k, (start, length) in enumerate(cut_points(len(ids), capacity)):
                    rows.append((doc_id, k, start, length, zlib.crc32(ids[start : start + length].tobytes()), part, seen[length]))
                    seen[length] += 1
            columns = zip(*rows, strict=True) if rows else [[]] * 7
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32", "part", "local"])

    return run


def lower_bound(counts: dict[int, int], capacity: int = CAPACITY) -> int:
    """Sequences that no packing can do without: by all tokens, and by large pieces that exclude each other."""
    total = sum(k * n for k, n in counts.items())
    best = -(-total // capacity)
    for small in sorted(k for k in counts if 2 * k <= capacity) or [1]:
        lone = sum(n for k, n in counts.items() if k > capacity - small)
        half = sum(n for k, n in counts.items() if capacity - small >= k > capacity / 2)
        free = half * capacity - sum(k * n for k, n in counts.items() if capacity - small >= k > capacity / 2)
        rest = sum(k * n for k, n in counts.items() if capacity / 2 >= k >= small)
        best = max(best, lone + half + max(0, -(-(rest - free) // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing on the histogram: (lengths of a sequence, how many such sequences)."""
    open_bins: dict[int, Counter] = {}  # room left -> patterns
    rooms: list[int] = []
    for size in sorted(counts, reverse=True):
        left = counts[size]
        while left:
            at = next((r for r in rooms if r >= size), None) if rooms and rooms[-1] >= size else None
            if at is None:
                per = capacity // size
                full, odd = divmod(left, per)
                for times, bins in ((per, full), (odd, 1 if odd else 0)):
                    if bins:
                        room = capacity - times * size
                        open_bins.setdefault(room, Counter())[(size,) * times] += bins
                        if room not in rooms:
                            rooms.append(room)
                            rooms.sort()
                left = 0
                continue
            pattern, bins = next(iter(open_bins[at].items()))
            times = min(at // size, left)
            used = min(bins, left // times)
            open_bins[at][pattern] -= used
            if not open_bins[at][pattern]:
                del open_bins[at][pattern]
                if not open_bins[at]:
                    del open_bins[at]
                    rooms.remove(at)
            room = at - times * size
            if room not in open_bins:
                open_bins[room] = Counter()
                rooms.append(room)
                rooms.sort()
            open_bins[room][pattern + (size,) * times] += used
            left -= used * times
    return [(p, n) for group in open_bins.values() for p, n in group.items()]


def _sums(size: int, n: int, sums: int, within: int) -> int:
    """Bit set of the sums that up to n more pieces of a size reach."""
    step = 1
    while n:
        step = min(step, n)
        sums |= (sums << (step * size)) & within
        n -= step
        step *= 2
    return sums


def undominated(chosen: Counter, counts: dict[int, int], usable: list[int], room: int) -> bool:
    """Whether no piece left out could take the place of some chosen ones (or of none) and fill as much or more."""
    slack = room - sum(k * n for k, n in chosen.items())
    inside = sorted(chosen)
    below, at = 1, 0  # the sums of chosen pieces smaller than the one left out
    for y in usable:
        while at < len(inside) and inside[at] < y:
            below = _sums(inside[at], chosen[inside[at]], below, (1 << (room + 1)) - 1)
            at += 1
        if counts[y] > chosen.get(y, 0) and (below >> max(0, y - slack)) & ((1 << (y - max(0, y - slack) + 1)) - 1):
            return False
    return True


class _Tables:
    """Lengths, their counts, and which sums each prefix of the lengths reaches, for a room; made when asked for.

    A node that waits for its children drops them and makes them again from what is then left, which is the same: so only
    the deepest open node holds any, however deep the search is."""

    def __init__(self, now, room: int):
        self.now, self.room, self.made = now, room, None

    def __call__(self) -> tuple[list[int], dict[int, int], list[int]]:
        if self.made is None:
            sizes, counts = self.now()
            usable = sizes[: bisect_right(sizes, self.room)]
            within = (1 << (self.room + 1)) - 1
            reached = [1]
            for size in usable:
                reached.append(_sums(size, min(counts[size], self.room // size), reached[-1], within))
            self.made = usable, counts, reached
        return self.made

    def drop(self) -> None:
        self.made = None


def _fillings(tables: _Tables, spend) -> Iterator[tuple[int, ...]]:
    """All undominated multisets of the lengths for the room, the fullest first, of any number of pieces.

    For each prefix of the lengths a bit set tells which sums it reaches, so the walk down from the largest length never
    meets a dead end. spend() is asked before each multiset, and ends the walk where it says no. No table is held across a
    yield."""
    room = tables.room

    def sets(target: int) -> Iterator[Counter]:
        """Multisets of the sum, the largest lengths first."""
        stack: list[tuple[int, int, tuple]] = [(target, len(tables()[0]), ())]
        while stack:
            usable, counts, reached = tables()
            left, i, picked = stack.pop()
            while left:
                i = min(i, bisect_right(usable, left)) - 1
                size = usable[i]
                options = [n for n in range(min(counts[size], left // size) + 1) if reached[i] >> (left - n * size) & 1]
                stack += [(left - n * size, i, (*picked, (size, n)) if n else picked) for n in options[:-1]]
                if options[-1]:
                    picked = (*picked, (size, options[-1]))
                    left -= options[-1] * size
            del usable, counts, reached
            yield Counter(dict(picked))

    small, must = 0, 0  # with this much room left, these lengths would all have to be used up
    for target in range(tables()[2][-1].bit_length() - 1, -1, -1):
        usable, counts, reached = tables()
        while small < len(usable) and target + usable[small] <= room:
            must += usable[small] * counts[usable[small]]
            small += 1
        if must > target:
            return
        there = reached[-1] >> target & 1
        del usable, counts, reached
        if there:
            for chosen in sets(target):
                if not spend():
                    return
                if undominated(chosen, tables()[1], tables()[0], room):
                    yield tuple(sorted(chosen.elements(), reverse=True))


def fillings(sizes: list[int], counts: dict[int, int], room: int, width: int = 3) -> list[tuple[int, ...]]:
    """The first undominated fillings, up to width of them."""
    return [x for _, x in zip(range(width), _fillings(_Tables(lambda: (sizes, counts), room), lambda: True), strict=False)]


class Search:
    """Depth-first branch and bound over the fillings around the largest length left."""

    def __init__(self, counts: dict[int, int], capacity: int, nodes: int):
        self.capacity, self.nodes = capacity, nodes
        self.left = {k: n for k, n in counts.items() if n}
        self.sizes = sorted(self.left)
        self.total = sum(k * n for k, n in self.left.items())

    def _spend(self) -> bool:
        self.nodes -= 1
        return self.nodes >= 0

    def _move(self, pattern: Counter, times: int) -> None:
        """Take pieces out, or put them back where times is below zero."""
        for k, n in pattern.items():
            before = self.left.get(k, 0)
            now = before - n * times
            if not before:
                insort(self.sizes, k)
            if now:
                self.left[k] = now
            else:
                del self.left[k]
                del self.sizes[bisect_left(self.sizes, k)]

    def _open(self, swerves: int) -> list:
        """A node: its branches, how many were taken, swerves on the way here, and the tables its branches are read from."""
        largest = self.sizes[-1]

        def now() -> tuple[list[int], dict[int, int]]:
            rest = dict(self.left)
            rest[largest] -= 1
            return self.sizes[:] if rest[largest] else self.sizes[:-1], rest

        tables = _Tables(now, self.capacity - largest)
        return [self._branches(largest, tables), 0, swerves, tables]

    def _branches(self, largest: int, tables: _Tables) -> Iterator[tuple[Counter, int]]:
        """Sequences around the largest length, and how often: as often as the lengths last, then once."""
        once = []
        for chosen in _fillings(tables, self._spend):
            pattern = Counter((largest, *chosen))
            times = min(self.left[k] // n for k, n in pattern.items())
            yield pattern, times
            if times > 1:
                once.append(pattern)
        tables.drop()
        for pattern in once:
            if not self._spend():
                return
            yield pattern, 1

    def best(self, most: int, least: int) -> list[tuple[tuple[int, ...], int]] | None:
        """A plan of fewer than most sequences, the best that the nodes find; None where they find none."""
        found, swerves = None, 0
        while self.sizes and most > least and self.nodes > 0:
            better, cut = self._round(most, least, swerves)
            if better is not None:
                found, most = better, sum(n for _, n in better)
            if not cut:
                break  # every branch was gone through
            swerves = 2 * swerves or 1
        return found

    def _round(self, most: int, least: int, swerves: int) -> tuple[list | None, bool]:
        """All branches that depart from the first filling at up to swerves places; and whether others were left out."""
        found, cut, waste = None, False, 0
        path: list[tuple[Counter, int]] = []  # what has been taken, one entry for each open node but the first
        open_ = [self._open(0)]
        while open_:
            node = open_[-1]
            branch = None
            if node[1] and node[2] >= swerves:
                cut = True
            elif self.nodes >= 0:
                branch = next(node[0], None)
            if branch is None:
                open_.pop()
                if path and open_:
                    pattern, times = path.pop()
                    self._move(pattern, -times)
                    waste -= times * (self.capacity - sum(k * n for k, n in pattern.items()))
                continue
            pattern, times = branch
            swerved, node[1] = node[2] + bool(node[1]), node[1] + 1
            more = times * (self.capacity - sum(k * n for k, n in pattern.items()))
            if waste + more > (most - 1) * self.capacity - self.total:
                continue
            self._move(pattern, times)
            if not self.sizes:
                found = [(tuple(sorted(p.elements(), reverse=True)), n) for p, n in (*path, branch)]
                most = sum(n for _, n in found)
                self._move(pattern, -times)
                if most <= least:
                    break
                continue
            waste += more
            path.append(branch)
            node[3].drop()
            open_.append(self._open(swerved))
        while path:
            pattern, times = path.pop()
            self._move(pattern, -times)
        return found, cut or self.nodes < 0


def complete(counts: dict[int, int], capacity: int = CAPACITY, swerve: int = -1, most: int = 2**62, nodes: int = NODES) -> list[tuple[tuple[int, ...], int]] | None:
    """Bin completion alone, without an incumbent: the first descent (swerve < 0), or the best with up to 2 ** swerve departures.

    None where it finds no plan of fewer than most sequences."""
    search = Search(counts, capacity, nodes if swerve >= 0 else 2**62)
    found = None
    for k in range(-1, swerve + 1):
        better, cut = search._round(most, lower_bound(counts, capacity), 0 if k < 0 else 2**k)
        if better is not None:
            found, most = better, sum(n for _, n in better)
        if not cut:
            break
    return found


def pack(counts: dict[int, int], capacity: int = CAPACITY, nodes: int = NODES) -> list[tuple[tuple[int, ...], int]]:
    """The plan: (lengths of a sequence, number of such sequences), as few as the search finds."""
    counts = {k: n for k, n in counts.items() if n}
    if not counts:
        return []
    least = lower_bound(counts, capacity)
    plan = best_fit(counts, capacity)
    return Search(counts, capacity, nodes).best(sum(n for _, n in plan), least) or plan


def places(plan: list[tuple[tuple[int, ...], int]]) -> dict[int, np.ndarray]:
    """For each length, rows (first number, first sequence, pieces of the length in a sequence, first offset)."""
    out: dict[int, list] = {}
    taken, sequence = Counter(), 0
    for pattern, times in plan:
        offset = 0
        for size, n in sorted(Counter(pattern).items(), reverse=True):
            out.setdefault(size, []).append((taken[size], sequence, n, offset))
            taken[size] += n * times
            offset += n * size
        sequence += times
    return {k: np.array(v, np.int64) for k, v in out.items()}


def _placed(where):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = where.value
        for batch in batches:
            length, number = batch.column("length").to_numpy(), batch.column("number").to_numpy()
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for size in np.unique(length):
                rows, at = table[int(size)], np.flatnonzero(length == size)
                slot = rows[np.searchsorted(rows[:, 0], number[at], side="right") - 1]
                inside = number[at] - slot[:, 0]
                sequence[at] = slot[:, 1] + inside // slot[:, 2]
                offset[at] = slot[:, 3] + inside % slot[:, 2] * size
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(sequence), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def packed(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    spark = docs.sparkSession
    made = docs.select("doc_id", "text").mapInArrow(_pieces(capacity, tokenizer), "doc_id long, piece int, start long, length long, ids_crc32 long, part int, local long")
    pieces = shelve(made, "pieces")
    sums = shelve(pieces.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n")), "piece-sums")
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    counts = {r["length"]: r["n"] for r in sums.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most capacity rows
    where = spark.sparkContext.broadcast(places(pack(counts, capacity)))
    # a row for each part and length grows with the parts, so it is never broadcast
    numbered = pieces.join(starts.hint("merge"), ["part", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("first") + F.col("local")).alias("number"))
    return numbered.mapInArrow(_placed(where), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
