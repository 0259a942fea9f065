"""Toxicity by a classifier chain: low quality first, then toxic, each a linear model.

Each link of the chain is a logistic regression on the words of a document and the beginnings of its words (insults take
endings); the first one also on a few shares of characters, later ones on the probabilities of all earlier links, out of
fold in training, so that they learn from predictions as they will see them. The models are fitted on the driver on a
bounded sample of labelled rows (SAMPLE documents in hash order of those that are in the table), of whose whole texts the
executors make the features; prediction reads whole texts too. A link is fitted on the rows that have its own label. The chain is
given by TARGETS: a condition over the labels for each link.

Words are numbered by hash (BUCKETS), so that memory is bounded; a link keeps the FEATURES that differ most between its
classes. A document is rejected when the last link's probability reaches its threshold, the best F1 out of fold but at
least 0.3.

Edge cases: null is the empty text; without labels, or with one class only, a link gives the rate of its class (0
without labels) and nothing is rejected for lack of evidence; labels of one doc_id that contradict each other for a link
count as none for it; of the texts of a repeated doc_id the one with the smallest hash is learnt from; repeated rows get the
same probabilities; rows with a null doc_id are judged, not learnt from; very long texts are read whole; columns beside
doc_id and text, whatever their names, aren't read, and survivors() returns them unchanged.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import shelve

TARGETS = {"low_quality": "quality = 0", "toxic": "toxic = 1"}
CHAIN = tuple(TARGETS)
SAMPLE, FEATURES, FOLDS = 6000, 800, 4
BEGINNINGS, BUCKETS = (4, 5, 6), 2**20
_EDGE = b".,;:!?\"'()[]{}<>|*%$&#-_/\\`~+="


def features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct numbers (below BUCKETS) of words in lower case and beginnings of words; shares of capitals, signs, digits and
    repeated lines, and log of the length."""
    text = text or ""
    raw = text.encode("utf-8", "surrogatepass")
    words = {w.strip(_EDGE) for w in set(text.lower().encode("utf-8", "surrogatepass").split())}
    words.discard(b"")
    out = set(words)
    for k in BEGINNINGS:
        out.update(w[:k] + b"*" for w in words if len(w) >= k)
    numbers = np.unique(np.fromiter(map(xxhash.xxh32_intdigest, out), np.int64, len(out)) % BUCKETS)
    n = max(1, len(text))
    codes = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    lines = [x for x in text.split("\n") if x]
    dense = np.array(
        [codes[65:91].sum() / n, (codes[33:48].sum() + codes[58:65].sum() + codes[91:97].sum() + codes[123:127].sum()) / n, codes[48:58].sum() / n, 1 - len(set(lines)) / max(1, len(lines)), np.log1p(n) / 10]
    )
    return numbers.astype(np.int32), dense


def _flat(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Row and feature of every entry."""
    rows = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    return rows, np.concatenate(sets) if sets else np.empty(0, np.int32)


class Linear:
    """Logistic regression on chosen sparse features and standardised dense ones."""

    def __init__(self, sets: list[np.ndarray], dense: np.ndarray, y: np.ndarray):
        self.rate = float(y.mean()) if len(y) else 0.0
        self.index: np.ndarray | None = None
        if not 0 < self.rate < 1:
            return
        rows, cols = _flat(sets)
        n, k = np.bincount(cols, minlength=BUCKETS).astype(float), np.bincount(cols, weights=y[rows], minlength=BUCKETS)
        seen = np.flatnonzero(n >= 4)
        n, k = n[seen], k[seen]
        expected = n * self.rate
        gain = k * np.log(np.maximum(k, 0.5) / expected) + (n - k) * np.log(np.maximum(n - k, 0.5) / (n - expected))
        best = seen[np.lexsort((seen, -gain))[:FEATURES]]
        self.index = np.full(BUCKETS, -1, np.int32)
        self.index[best] = np.arange(len(best))
        self.mean, self.scale = dense.mean(axis=0), np.maximum(dense.std(axis=0), 0.01)
        rows, cols = self._sparse(rows, cols)
        z = self._standard(dense)
        w, v, b = np.zeros(len(best)), np.zeros(z.shape[1]), float(np.log(self.rate / (1 - self.rate)))
        # gradients scaled by their running size; a penalty keeps rare features small
        g2, h2, c2 = np.zeros_like(w), np.zeros_like(v), 0.0
        for _ in range(200):
            p = 1 / (1 + np.exp(-np.clip(self._sum(rows, cols, w, len(y)) + z @ v + b, -30, 30)))
            d = (p - y) / len(y)
            gw = np.bincount(cols, weights=d[rows], minlength=len(w)) + 5e-5 * w
            gv, gb = z.T @ d + 2e-2 * v, d.sum()
            g2, h2, c2 = g2 + gw**2, h2 + gv**2, c2 + gb**2
            w, v, b = w - 0.3 * gw / np.sqrt(g2 + 1e-12), v - 0.2 * gv / np.sqrt(h2 + 1e-12), b - 0.2 * gb / np.sqrt(c2 + 1e-12)
        self.w, self.v, self.b = w, v, b

    def _sparse(self, rows: np.ndarray, cols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = self.index[cols]
        return rows[at >= 0], at[at >= 0]

    def _standard(self, dense: np.ndarray) -> np.ndarray:
        """Texts far from all training texts count as those at the edge."""
        return np.clip((dense - self.mean) / self.scale, -4, 4)

    @staticmethod
    def _sum(rows: np.ndarray, cols: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
        return np.bincount(rows, weights=w[cols], minlength=n) if len(rows) else np.zeros(n)

    def odds(self, sets: list[np.ndarray], dense: np.ndarray) -> np.ndarray:
        if self.index is None:
            return np.full(len(sets), np.log(max(self.rate, 1e-6) / max(1 - self.rate, 1e-6)))
        rows, cols = self._sparse(*_flat(sets))
        return np.clip(self._sum(rows, cols, self.w, len(sets)) + self._standard(dense) @ self.v + self.b, -30, 30)


class Chain:
    """The fitted chain: one model for each category, and the threshold of the last."""

    def __init__(self, texts: list, targets: dict[str, np.ndarray]):
        """texts, or their features; targets by link, NaN for rows without its label."""
        parts = [t if isinstance(t, tuple) else features(t) for t in texts]
        sets, dense = [w for w, _ in parts], np.array([d for _, d in parts]).reshape(len(parts), 5)
        fold = np.arange(len(texts)) % FOLDS
        self.models, self.threshold, earlier = [], 1.1, []
        for last, (name, target) in enumerate(targets.items(), 1 - len(targets)):
            y = np.asarray(target, float)
            labelled = ~np.isnan(y)
            model = self._link(sets, dense, y, labelled)
            apart = model.odds(sets, dense)  # rows without a label aren't in any fold
            for f in range(FOLDS):
                test = np.flatnonzero(labelled & (fold == f))
                apart[test] = self._link(sets, dense, y, labelled & (fold != f)).odds([sets[i] for i in test], dense[test])
            self.models.append(model)
            p = 1 / (1 + np.exp(-apart))
            dense = np.column_stack([*earlier, p])
            earlier.append(p)
            if not last and model.index is not None:
                y, p = y[labelled], p[labelled]
                steps = np.arange(0.3, 0.96, 0.05)
                f1 = [2 * (y * (p >= t)).sum() / max(1.0, y.sum() + (p >= t).sum()) for t in steps]
                self.threshold, self.f1 = float(steps[int(np.argmax(f1))]), float(max(f1))

    @staticmethod
    def _link(sets: list[np.ndarray], dense: np.ndarray, y: np.ndarray, which: np.ndarray) -> Linear:
        at = np.flatnonzero(which)
        return Linear([sets[i] for i in at], dense[at], y[at])

    def odds(self, texts: list[str | None]) -> np.ndarray:
        sets, dense = [], []
        for t in texts:
            words, d = features(t)
            sets.append(words)
            dense.append(d)
        dense = np.array(dense).reshape(len(texts), 5)
        out = []
        for model in self.models:
            out.append(model.odds(sets, dense))
            dense = np.column_stack([1 / (1 + np.exp(-o)) for o in out])
        return np.array(out)


def _featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        made = [features(t.as_py()) for t in batch.column(1)]
        words = pa.array([w.tobytes() for w, _ in made], pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), words, pa.array([d.tolist() for _, d in made], pa.list_(pa.float64()))], ["doc_id", "words", "dense"])


def fit(docs: DataFrame, labels: DataFrame, targets: dict[str, str] = TARGETS) -> Chain:
    """labels(doc_id, and what targets speak of); rows without a label aren't used."""
    truth = {c: F.expr(t).cast("int") for c, t in targets.items()}
    agreed = [F.when(F.min(c) == F.max(c), F.max(c)).alias(c) for c in targets]
    known = labels.filter("doc_id is not null").select(F.col("doc_id").alias("_d"), *[v.alias(c) for c, v in truth.items()]).groupBy("_d").agg(*agreed)
    known = known.filter(F.coalesce(*targets).isNotNull())
    keyed = docs.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("_key"))
    there = keyed.join(known, F.col("doc_id") == F.col("_d")).groupBy("_d", *targets).agg(F.min("_key").alias("_k"))
    sample = shelve(there.orderBy(F.xxhash64("_d"), "_d").limit(SAMPLE), "toxic-sample")
    wanted = sample.select("_d", "_k")
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(wanted, (F.col("doc_id") == F.col("_d")) & (F.xxhash64("text") == F.col("_k"))).select("doc_id", "text").dropDuplicates(["doc_id"])
    made = texts.mapInArrow(_featured, "doc_id long, words binary, dense array<double>")
    rows = sorted(made.join(sample, F.col("doc_id") == F.col("_d")).select("doc_id", "words", "dense", *targets).collect(), key=lambda r: r["doc_id"])  # at most SAMPLE rows
    parts = [(np.frombuffer(r["words"], np.int32), np.array(r["dense"])) for r in rows]
    return Chain(parts, {c: np.array([np.nan if r[c] is None else r[c] for r in rows], float) for c in targets})


def _scored(chain, names: tuple[str, ...]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1)
            odds = np.concatenate([chain.value.odds(texts.slice(i, 256).to_pylist()) for i in range(0, len(texts), 256)], axis=1) if len(texts) else np.zeros((len(names), 0))
            p = 1 / (1 + np.exp(-odds))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x) for x in p), pa.array(p[-1] >= chain.value.threshold)], ["doc_id", *names, "rejected"])

    return run


def scores(docs: DataFrame, labels: DataFrame, targets: dict[str, str] = TARGETS) -> DataFrame:
    """doc_id, p_<link> for each link (p_low_quality, p_toxic), rejected, for every row."""
    chain = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, targets))
    names = tuple(f"p_{c}" for c in targets)
    return docs.select("doc_id", "text").mapInArrow(_scored(chain, names), ", ".join(["doc_id long", *(f"{c} double" for c in names), "rejected boolean"]))


def survivors(docs: DataFrame, labels: DataFrame, targets: dict[str, str] = TARGETS) -> DataFrame:
    """docs without the rows that the chain rejects, its columns unchanged; a row at a time, nothing is joined."""
    chain = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, targets))
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(at)
            odds = np.concatenate([chain.value.odds(texts.slice(i, 256).to_pylist())[-1] for i in range(0, len(texts), 256)]) if len(texts) else np.zeros(0)
            yield batch.filter(pa.array(1 / (1 + np.exp(-odds)) < chain.value.threshold))

    return docs.mapInArrow(run, docs.schema)
