"""The one-pass combination cube in four physical forms.

Input: the keyword table (doc_id, term, v) of chosen documents and terms, v the frequency. Output: cells(combo, level, score,
n_docs). measure "min_sum" adds up the smallest frequency of the set in each document, "doc_count" counts documents whose smallest
frequency reaches min_freq. by: further columns of the input that stay apart (samples, languages). weight: a column by
which a document counts several times.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import settle
from . import correlation, lattice

ENGINES = ("array", "join", "mask", "grouping_sets")


def _sum_up(rows: DataFrame, level: int, measure: str, by: Sequence[str], weight: str | None, min_freq: int) -> DataFrame:
    """rows(by, combo, low): one for each set of a document."""
    times = F.col(weight) if weight else F.lit(1)
    rows = rows.filter(F.col("low") >= min_freq) if min_freq > 1 else rows
    score = F.sum(F.col("low") * times) if measure == "min_sum" else F.sum(times)
    return rows.groupBy(*by, "combo").agg(score.cast("double").alias("score"), F.sum(times).cast("long").alias("n_docs")).select(*by, "combo", F.lit(level).alias("level"), "score", "n_docs")


def _enumerated(vtab: DataFrame, level: int, by, weight, pairs: DataFrame | None) -> DataFrame:
    """Sets of each document from its sorted array, term by term; pairs that aren't valid end a set at once."""
    extra = [*by, *([weight] if weight else [])]
    docs = vtab.groupBy("doc_id", *extra).agg(F.sort_array(F.collect_list(F.struct("term", "v"))).alias("t"))
    rows = docs.select(*extra, F.lit(0).alias("i"), "t", F.array().cast("array<string>").alias("combo"), F.lit(None).cast("long").alias("low"))
    for step in range(level):
        rest = F.slice("t", F.col("i") + 1, F.size("t")) if step else F.col("t")
        spread = rows.select(*extra, "t", "combo", "low", F.col("i").alias("_from"), F.posexplode(rest).alias("_at", "x"))
        rows = spread.select(*extra, "t", (F.col("_from") + F.col("_at") + 1).alias("i"), F.concat("combo", F.array("x.term")).alias("combo"), F.least("low", F.col("x.v").cast("long")).alias("low"))
        if pairs is not None:
            for back in range(step):
                valid = pairs.select(F.col("term_a").alias("_a"), F.col("term_b").alias("_b"))
                rows = rows.join(valid, (F.element_at("combo", back + 1) == F.col("_a")) & (F.element_at("combo", step + 1) == F.col("_b")), "left_semi")
    return rows.select(*extra, "combo", "low")


def _joined(vtab: DataFrame, level: int, by, weight, pairs: DataFrame | None) -> DataFrame:
    """The same by self-joins on the document."""
    extra = [*by, *([weight] if weight else [])]
    rows = vtab.select("doc_id", *extra, F.array("term").alias("combo"), F.col("v").cast("long").alias("low"), F.col("term").alias("_last"))
    for step in range(1, level):
        other = vtab.select(F.col("doc_id").alias("_d"), *[F.col(c).alias(f"_{c}") for c in by], F.col("term").alias("_t"), F.col("v").cast("long").alias("_v"))
        on = (F.col("doc_id") == F.col("_d")) & (F.col("_last") < F.col("_t"))
        for c in by:
            on = on & (F.col(c) == F.col(f"_{c}"))
        rows = rows.join(other, on).select("doc_id", *extra, F.concat("combo", F.array("_t")).alias("combo"), F.least("low", "_v").alias("low"), F.col("_t").alias("_last"))
        if pairs is not None:
            for back in range(step):
                valid = pairs.select(F.col("term_a").alias("_a"), F.col("term_b").alias("_b"))
                rows = rows.join(valid, (F.element_at("combo", back + 1) == F.col("_a")) & (F.col("_last") == F.col("_b")), "left_semi")
    return rows.select(*extra, "combo", "low")


def _masked(vtab: DataFrame, level: int, measure: str, min_freq: int, by, weight) -> DataFrame:
    """Documents collapse to at most 2 ** k distinct sets of terms before anything is enumerated. min_sum: a document has a set
    for each of its at most k different frequencies."""
    names = sorted(r["term"] for r in vtab.select("term").distinct().collect())  # k keywords
    if len(names) > 62:
        raise ValueError("the mask engine holds at most 62 keywords")
    bit = F.element_at(F.create_map(*[x for i, t in enumerate(names) for x in (F.lit(t), F.lit(1 << i).cast("long"))]), F.col("term")) if names else F.lit(0).cast("long")
    extra = [*by, *([weight] if weight else [])]
    times = F.col(weight) if weight else F.lit(1)
    rows = vtab.filter(F.col("v") >= min_freq).select("doc_id", *extra, bit.alias("bit"), F.col("v").cast("long").alias("v"))
    if measure == "min_sum":
        # at each different frequency of a document the terms that reach it, counted by the step from the one below; the lowest
        # counts whole. A set adds up to its smallest frequency, and at the lowest its document counts once
        held = rows.groupBy("doc_id", *extra).agg(F.collect_list(F.struct("v", "bit")).alias("t"))
        held = held.withColumn("steps", F.array_sort(F.array_distinct(F.transform("t", lambda x: x["v"]))))
        reach = lambda j: F.aggregate(F.filter("t", lambda x: x["v"] >= j), F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(x["bit"]))
        below = lambda i: F.when(i == 0, F.lit(0).cast("long")).otherwise(F.get("steps", i - 1))
        step = lambda j, i: F.struct(reach(j).alias("mask"), (j - below(i)).alias("share"), (i == 0).cast("int").alias("first"))
        masks = held.select(*extra, F.inline(F.transform("steps", step)))
    else:
        masks = rows.groupBy("doc_id", *extra).agg(F.bit_or("bit").alias("mask")).withColumns({"share": F.lit(1), "first": F.lit(1)})
    counted = masks.groupBy(*by, "mask").agg(F.sum(F.col("share") * times).alias("amount"), F.sum(F.col("first") * times).alias("docs"))
    ordered = F.array(*[F.lit(t) for t in names]) if names else F.array().cast("array<string>")
    terms = F.filter(F.transform(ordered, lambda t: F.when(F.col("mask").bitwiseAND(F.element_at(F.create_map(*[x for i, n in enumerate(names) for x in (F.lit(n), F.lit(1 << i).cast("long"))]), t)) != 0, t)) if names else ordered, lambda t: t.isNotNull())
    cells = counted.select(*by, "amount", "docs", F.explode(lattice.combos(terms, level)).alias("combo"))
    return cells.groupBy(*by, "combo").agg(F.sum("amount").cast("double").alias("score"), F.sum("docs").cast("long").alias("n_docs")).select(*by, "combo", F.lit(level).alias("level"), "score", "n_docs")


def _grouping_sets(vtab: DataFrame, level: int, min_freq: int) -> DataFrame:
    """Spark's own grouping sets over one flag for each keyword; counts documents only."""
    names = sorted(r["term"] for r in vtab.select("term").distinct().collect())  # k keywords
    if len(names) < level:
        return vtab.select(F.array("term").alias("combo"), F.lit(level).alias("level"), F.lit(0.0).alias("score"), F.lit(0).cast("long").alias("n_docs")).limit(0)
    flags = vtab.groupBy("doc_id").agg(*[F.max(F.when((F.col("term") == t) & (F.col("v") >= min_freq), 1)).alias(f"k{i}") for i, t in enumerate(names)])
    sets = [[F.col(f"k{i}") for i in c] for c in combinations(range(len(names)), level)]
    grouped = flags.groupingSets(sets, *[F.col(f"k{i}") for i in range(len(names))]).agg(F.count(F.lit(1)).alias("n_docs"))
    present = F.filter(F.array(*[F.when(F.col(f"k{i}") == 1, F.lit(t)) for i, t in enumerate(names)]), lambda t: t.isNotNull())
    return grouped.select(present.alias("combo"), "n_docs").filter(F.size("combo") == level).select("combo", F.lit(level).alias("level"), F.col("n_docs").cast("double").alias("score"), "n_docs")


def level(vtab: DataFrame, level: int, measure: str = "min_sum", min_freq: int = 1, corr_rule: str = "none", rho: DataFrame | None = None, min_rho: float = 0.0, engine: str = "array", filter_at: str = "enumerate", by: Sequence[str] = (), weight: str | None = None) -> DataFrame:
    """Cells of one level. rho: correlation table for corr_rule; filter_at: "enumerate" drops invalid sets inside the pass
    (possible for all_pairs), "after" drops their cells."""
    if corr_rule != "none" and rho is None:
        raise ValueError("a correlation rule needs the correlation table")
    inside = corr_rule == "all_pairs" and filter_at == "enumerate" and level > 1 and engine in ("array", "join")
    pairs = correlation.valid_pairs(rho, min_rho) if inside else None
    if engine == "mask":
        found = _masked(vtab, level, measure, min_freq, by, weight)
    elif engine == "grouping_sets":
        if measure != "doc_count" or by or weight:
            raise ValueError("grouping sets count documents only")
        found = _grouping_sets(vtab, level, min_freq)
    elif engine in ("array", "join"):
        rows = (_enumerated if engine == "array" else _joined)(vtab, level, by, weight, pairs)
        found = _sum_up(rows, level, measure, by, weight, min_freq)
    else:
        raise ValueError(f"unknown engine {engine}")
    if corr_rule == "none" or inside or level == 1:
        return found
    return correlation.valid_sets(found, rho, corr_rule, min_rho)


def lattice_levels(vtab: DataFrame, levels: Sequence[int], direction: str = "bottom_up", min_score: float = 0.0, prune: bool = False, **options) -> DataFrame:
    """Cells of several levels. bottom_up takes the levels in ascending order, top_down in descending; both give the same cells.

    top_down: what an accepted cell contains passes every test that can only get easier for smaller sets, the score threshold
    and all_pairs; such cells skip the correlation test. prune (bottom_up): a set is only kept if its prefix of the level below
    was; off by default, as the cube counts every cell."""
    out, before = None, None
    skipping = direction == "top_down" and options.get("corr_rule") == "all_pairs"
    for n in sorted(levels, reverse=direction == "top_down"):
        if skipping and before is not None:
            every = settle(level(vtab, n, **options | {"corr_rule": "none"}).filter(F.col("score") >= min_score), f"cube-every-{n}")
            known = before.select(F.explode(lattice.combos(F.col("combo"), n)).alias("combo")).distinct()
            tested = correlation.valid_sets(every.join(known, "combo", "left_anti").select(*every.columns), options["rho"], "all_pairs", options.get("min_rho", 0.0))
            cells = every.join(known, "combo", "left_semi").select(*every.columns).unionByName(tested)
        else:
            cells = level(vtab, n, **options).filter(F.col("score") >= min_score)
        if direction == "bottom_up" and prune and before is not None:
            prefix = before.select(F.col("combo").alias("_p"))
            cells = cells.join(prefix, F.slice("combo", 1, n - 1) == F.col("_p"), "left_semi")
        if skipping or prune:
            cells = settle(cells, f"cube-level-{n}")  # the next level reads it again
        before = cells
        out = cells if out is None else out.unionByName(cells)
    return out


def rollup(vtab: DataFrame, dims: Sequence[str], level: int, measure: str = "min_sum", every: bool = False) -> DataFrame:
    """(dims, combo, level, score, n_docs, grouping_level): cells by document attributes and their subtotals; every: all combinations of dims."""
    rows = _enumerated(vtab, level, dims, None, None)
    score = F.sum("low") if measure == "min_sum" else F.count(F.lit(1))
    chosen = [c for n in range(len(dims), -1, -1) for c in combinations(dims, n)] if every else [tuple(dims[:n]) for n in range(len(dims), -1, -1)]
    grouped = rows.groupingSets([[F.col(c) for c in (*some, "combo")] for some in chosen], *[F.col(c) for c in (*dims, "combo")])
    flags = F.grouping_id(*dims, "combo")
    return grouped.agg(score.cast("double").alias("score"), F.count(F.lit(1)).alias("n_docs"), flags.alias("_g")).select(*dims, "combo", F.lit(level).alias("level"), "score", "n_docs", (F.col("_g") / 2).cast("long").alias("grouping_level"))
