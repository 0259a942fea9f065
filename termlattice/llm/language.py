"""Language by cross-parsing: how few phrases of a labelled text a document needs.

For each language a suffix automaton of a bounded sample of labelled rows is built: whole texts in hash order, those of
at most REFERENCE / 8 characters first, as long as they have fewer than REFERENCE characters in all, and at most SAMPLE of
them. So a language's automaton is of REFERENCE characters and one text at most. Letters are taken in lower case,
everything between them is one separator, and the automaton's symbols are their UTF-8 bytes, so that no letter of any
script is merged with another. A document is parsed from left to right into longest matches against each automaton; a
phrase ends where the match does. Cross entropy is phrases * log2(letters of the reference) / letters; the language with
the lowest wins, ties by code point.

All transitions of all automata are one table, each language with columns for the bytes that its reference has, so a step of
many documents and languages at once is one gather. Long texts are parsed in blocks of BLOCK bytes side by side; then each
block is gone through again from the state in which the one before ends, as far as that makes a difference, which gives
the parse of the whole text. Memory: the table, and slices of CHUNK characters (a longer text is a slice).

Edge cases: null texts and texts without a letter are "und" with score 0; without any labelled text every text is
"und"; with one language only, it is predicted with score 1; repeated rows and null ids are predicted like others. Columns beside doc_id, text and lang, whatever their names,
aren't read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import shelve

REFERENCE, SAMPLE = 32768, 256
BLOCK, CHUNK = 2048, 2_000_000


def held_out():
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _folded() -> np.ndarray:
    """Code point -> its lower-case letter, 0 where there's no letter (ASCII digits, signs, spaces)."""
    table = np.zeros(0x10000, np.int64)
    for cp in range(0x10000):
        ch = chr(cp)
        if ch.isalpha():
            low = ch.lower()
            table[cp] = ord(low) if len(low) == 1 and ord(low) < 0x10000 else cp
    return table


def automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton; state 0 is the start."""
    following, link, length = [{}], [-1], [0]
    last = 0
    for s in symbols:
        here = len(following)
        following.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p != -1 and s not in following[p]:
            following[p][s] = here
            p = link[p]
        if p != -1:
            q = following[p][s]
            if length[p] + 1 == length[q]:
                link[here] = q
            else:
                clone = len(following)
                following.append(dict(following[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p != -1 and following[p].get(s) == q:
                    following[p][s] = clone
                    p = link[p]
                link[q] = link[here] = clone
        last = here
    return following


class Parser:
    """The automata of all languages as one transition table."""

    def __init__(self, references: dict[str, str]):
        self.folded = _folded()
        self.languages = sorted(references)
        self.columns = np.zeros((len(self.languages), 256), np.int64)
        self.offsets, self.lengths, tables, base = [], [], [np.zeros(1, np.int64)], 1
        for j, language in enumerate(self.languages):
            letters, _ = self.symbols(references[language])
            stream = _utf8(letters)
            known = np.unique(stream)
            width = len(known) + 1  # the last column is for bytes that the reference lacks
            self.columns[j] = width - 1
            self.columns[j, known] = np.arange(width - 1)
            states = automaton(self.columns[j, stream].tolist())
            table = np.zeros((len(states) + 1, width), np.int64)
            for i, row in enumerate(states):
                for s, to in row.items():
                    table[i, s] = base + to * width
            # the last state stands between phrases: before the first, and after a byte that the reference lacks
            between = base + len(states) * width
            restart = np.where(table[0] > 0, table[0], between)
            tables.append(np.where(table > 0, table, -restart).ravel())  # below zero: a phrase begins here, and where it goes on
            self.offsets.append(between)
            self.lengths.append(max(2, len(letters)))
            base += table.size
        self.table = np.concatenate(tables).astype(np.int32 if base < 2**31 else np.int64)

    def symbols(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Code points of the letters in lower case, 0 for what is between them; and which characters these stand for."""
        codes = _codes(text)
        out = self.folded[np.minimum(codes, 0xFFFF)]
        astral = np.flatnonzero(codes > 0xFFFF)
        if len(astral):
            out[astral] = [ord(low) if (ch := chr(c)).isalpha() and len(low := ch.lower()) == 1 else c if ch.isalpha() else 0 for c in codes[astral].tolist()]
        keep = np.ones(len(out), bool)
        keep[1:] = (out[1:] != 0) | (out[:-1] != 0)
        return out[keep], keep

    def costs(self, texts: list[str]) -> np.ndarray:
        """Bits a letter for each text and language; texts without a symbol cost infinity."""
        lengths = np.array([len(t) for t in texts], np.int64)
        letters, keep = self.symbols("".join(texts))
        edges = np.concatenate([[0], np.cumsum(keep)])[np.concatenate([[0], np.cumsum(lengths)])]
        stream, counts = _utf8(letters), np.diff(edges)
        ends = np.concatenate([[0], np.cumsum(1 + (letters > 0x7F) + (letters > 0x7FF) + (letters > 0xFFFF))])[edges]
        starts, sizes = ends[:-1], np.diff(ends)
        blocks = -(-sizes // BLOCK)
        owner = np.repeat(np.arange(len(texts)), blocks)
        within = np.arange(len(owner)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        begin = starts[owner] + within * BLOCK
        size = np.minimum(sizes[owner] - within * BLOCK, BLOCK)
        m = len(self.languages)
        entry = np.repeat(np.array(self.offsets, np.int64)[:, None], len(owner), axis=1)
        phrases, leave = self._first_pass(stream, begin, size, entry)
        later = np.flatnonzero(within > 0)
        while True:  # blocks begin where those before them end; a change seldom reaches a block's end
            wanted = leave[:, later - 1]
            j, k = np.nonzero(wanted != entry[:, later])
            if not len(j):
                break
            self._again(stream, begin, size, j, later[k], entry, wanted[j, k], phrases, leave)
        total = np.zeros((len(texts), m))
        for j in range(m):
            np.add.at(total[:, j], owner, phrases[j])
        bits = total * np.log2(np.array(self.lengths, float))[None, :]
        return np.where(counts[:, None] > 0, bits / np.maximum(counts, 1)[:, None], np.inf)

    def _first_pass(self, stream: np.ndarray, begin: np.ndarray, size: np.ndarray, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Phrases that begin in each block, and the state at its end, by language and block."""
        order = np.argsort(-size, kind="stable")
        begin, size, state = begin[order], size[order], entry[:, order]
        phrases = np.zeros(state.shape, np.int64)
        active = np.searchsorted(-size, -np.arange(size[0] if len(size) else 0), side="left")  # blocks longer than t
        for t in range(len(active)):
            k = active[t]
            step = self.table[state[:, :k] + self.columns[:, stream[begin[:k] + t]]]
            phrases[:, :k] += step < 0
            state[:, :k] = np.abs(step)
        back = np.argsort(order, kind="stable")
        return phrases[:, back], state[:, back]

    def _again(self, stream, begin, size, j, k, entry, wanted, phrases, leave) -> None:
        """Blocks k in languages j from other states: what changes until both runs are in the same state."""
        old, new = entry[j, k], wanted.copy()
        entry[j, k] = wanted
        t = 0
        while len(j):
            column = self.columns[j, stream[begin[k] + t]]
            was, now = self.table[old + column], self.table[new + column]
            phrases[j, k] += (now < 0).astype(np.int64) - (was < 0)
            old, new = np.abs(was), np.abs(now)
            t += 1
            ended = size[k] == t
            leave[j[ended], k[ended]] = new[ended]
            go = ~ended & (old != new)
            j, k, old, new = j[go], k[go], old[go], new[go]

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        names, scores = ["und"] * len(texts), [0.0] * len(texts)
        at = [i for i, t in enumerate(texts) if t and any(map(str.isalpha, t))] if self.languages else []
        start = 0
        while start < len(at):
            end, chars = start, 0
            while end < len(at) and (end == start or chars + len(texts[at[end]]) <= CHUNK):
                chars += len(texts[at[end]])
                end += 1
            costs = self.costs([texts[i] for i in at[start:end]])
            best = np.argmin(costs, axis=1)
            ranked = np.sort(costs, axis=1)
            score = 1 - ranked[:, 0] / ranked[:, 1] if costs.shape[1] > 1 else np.ones(len(costs))
            for k, i in enumerate(at[start:end]):
                names[i], scores[i] = self.languages[best[k]], float(score[k])
            start = end
        return names, scores


def _codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")


def _utf8(codes: np.ndarray) -> np.ndarray:
    return np.frombuffer(codes.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass").encode("utf-8", "surrogatepass"), np.uint8)


def references(docs: DataFrame) -> dict[str, str]:
    """For each language the whole texts its automaton is built from; only rows that aren't held out.

    Of rows in hash order only a share that holds SAMPLE of them four times over is ordered, so no task orders a language."""
    key = F.xxhash64("doc_id", "text")
    rows = docs.filter(F.col("lang").isNotNull() & ~held_out() & F.col("text").rlike(r"\p{L}"))
    rows = shelve(rows.select("doc_id", "lang", key.alias("_key"), F.length("text").alias("_n")).withColumn("_long", F.col("_n") > REFERENCE // 8), "language-rows")
    counts = rows.groupBy("lang", "_long").agg(F.count(F.lit(1)).alias("_rows"))
    first = rows.join(counts, ["lang", "_long"]).filter(F.col("_key") / 2.0**64 + 0.5 < 4.0 * SAMPLE / F.col("_rows"))
    order = Window.partitionBy("lang").orderBy("_long", "_key", "doc_id")
    chosen = first.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= SAMPLE)
    before = F.coalesce(F.sum("_n").over(Window.partitionBy("lang").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    chosen = chosen.withColumn("_before", before).filter(F.col("_before") < REFERENCE)
    chosen = shelve(chosen.select(F.col("doc_id").alias("_d"), F.col("lang").alias("_l"), "_key", "place"), "language-sample")
    texts = docs.select("doc_id", "lang", "text").join(chosen, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("lang") == F.col("_l")) & (key == F.col("_key")))
    found: dict[str, dict] = {}
    for r in texts.select("lang", "place", "text").dropDuplicates(["lang", "place"]).collect():  # at most SAMPLE rows for each language
        found.setdefault(r["lang"], {})[r["place"]] = r["text"]
    return {k: " ".join(v[p] for p in sorted(v)) for k, v in found.items()}


def _predictions(parser):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, scores = parser.value.predict(batch.column(2).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return run


def predict(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score."""
    parser = docs.sparkSession.sparkContext.broadcast(Parser(references(docs)))
    return docs.select("doc_id", held_out().alias("held_out"), "text").mapInArrow(_predictions(parser), "doc_id long, held_out boolean, lang_pred string, score double")
