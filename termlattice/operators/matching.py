"""Three ways to rank keyword combinations: frequency, distance, correlation with the query."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import correlation as corr
from . import cube


def keyword_table(technique: str, frame: DataFrame, kw: DataFrame, rho: DataFrame | None = None, query: Iterable[str] | None = None) -> DataFrame:
    """(doc_id, term, v): v is the frequency (single), the position (distance) or the mean correlation with the query."""
    kept = frame.join(kw.select("term"), "term", "left_semi")
    if technique == "single":
        return kept.select("doc_id", "term", F.col("f").alias("v"))
    if technique == "distance":
        return kept.select("doc_id", "term", F.col("pos").alias("v"))
    if technique == "correlation":
        return kept.join(corr.affinity(query, rho, kw), "term").select("doc_id", "term", "v")
    raise ValueError(f"unknown technique {technique}")


def single(tf_hat: DataFrame, kw: DataFrame, level: int, min_freq: int = 1, measure: str = "min_sum", min_score: float = 0.0, **options) -> DataFrame:
    """Cells by the smallest frequency of the set in each document."""
    return cube.level(keyword_table("single", tf_hat, kw), level, measure, min_freq, **options).filter(F.col("score") >= min_score)


def _tuples(pos: DataFrame, level: int, delta: int, span: str, by, weight, bucketed: bool) -> DataFrame:
    """(by, doc_id, combo, lo, hi): one position for each term, as near as span and delta ask.

    range: largest minus smallest at most delta. gaps: neighbours in the text at most delta apart; the whole then spans at
    most (level - 1) * delta, by which partial tuples are cut until all places are known."""
    extra = [*by, *([weight] if weight else [])]
    reach = delta if span == "range" else delta * (level - 1)
    rows = pos.select("doc_id", *extra, F.array("term").alias("combo"), F.array("v").alias("at"), F.col("v").alias("lo"), F.col("v").alias("hi"), F.col("term").alias("_last"))
    for _ in range(1, level):
        other = pos.select(F.col("doc_id").alias("_d"), *[F.col(c).alias(f"_{c}") for c in by], F.col("term").alias("_t"), F.col("v").alias("_v"))
        near = (F.greatest("hi", "_v") - F.least("lo", "_v")) <= reach
        on = (F.col("doc_id") == F.col("_d")) & (F.col("_last") < F.col("_t"))
        for c in by:
            on = on & (F.col(c) == F.col(f"_{c}"))
        left = rows
        if bucketed:
            # a band join: places in cells of width reach, the neighbour cells beside; long lists then meet near places only
            width = max(reach, 1)
            left = rows.withColumn("_cell", F.explode(F.array(*[(F.floor(F.col("lo") / width) + k).cast("long") for k in (-1, 0, 1)])))
            other = other.withColumn("_c", F.floor(F.col("_v") / width).cast("long"))
            on = on & (F.col("_cell") == F.col("_c"))
        rows = left.join(other, on & near).select("doc_id", *extra, F.concat("combo", F.array("_t")).alias("combo"), F.concat("at", F.array("_v")).alias("at"), F.least("lo", "_v").alias("lo"), F.greatest("hi", "_v").alias("hi"), F.col("_t").alias("_last"))
    if span == "gaps" and level > 2:
        placed = F.sort_array("at")
        rows = rows.filter(F.forall(F.zip_with(F.slice(placed, 1, level - 1), F.slice(placed, 2, level - 1), lambda a, b: b - a), lambda g: g <= delta))
    return rows


def distance(post_hat: DataFrame, kw: DataFrame, level: int, delta: int, unit: str = "tuples", span: str = "range", min_score: float = 0.0, corr_rule: str = "none", rho: DataFrame | None = None, min_rho: float = 0.0, by: Sequence[str] = (), weight: str | None = None, bucketed: bool = True) -> DataFrame:
    """Cells by how often the set stands within delta. unit: "tuples" of places, "docs" with one, "anchor": places of the set's
    rarest term in the document that see every other term, "windows": minimal windows that don't overlap."""
    vtab = keyword_table("distance", post_hat, kw)
    if by or weight:
        extra = [*by, *([weight] if weight else [])]
        vtab = post_hat.join(kw.select("term", *[c for c in by if c in kw.columns]), ["term", *[c for c in by if c in kw.columns]], "left_semi").select("doc_id", "term", F.col("pos").alias("v"), *extra)
    times = F.col(weight) if weight else F.lit(1)
    if unit in ("tuples", "docs"):
        rows = _tuples(vtab, level, delta, span, by, weight, bucketed)
        extra = [*by, *([weight] if weight else [])]
        per_doc = rows.groupBy("doc_id", *extra, "combo").agg(F.count(F.lit(1)).alias("hits"))
        score = F.sum(F.col("hits") * times) if unit == "tuples" else F.sum(times)
        found = per_doc.groupBy(*by, "combo").agg(score.cast("double").alias("score"), F.sum(times).cast("long").alias("n_docs"))
    elif unit == "anchor":
        found = _anchored(vtab, level, delta)
    elif unit == "windows":
        found = _windows(vtab, level, delta)
    else:
        raise ValueError(f"unknown unit {unit}")
    cells = found.select(*by, "combo", F.lit(level).alias("level"), "score", "n_docs").filter(F.col("score") >= min_score)
    return cells if corr_rule == "none" or level == 1 else corr.valid_sets(cells, rho, corr_rule, min_rho)


def _lists(vtab: DataFrame, level: int) -> DataFrame:
    """(doc_id, combo, lists): for each set of a document, the sorted places of each of its terms."""
    places = vtab.groupBy("doc_id", "term").agg(F.sort_array(F.collect_list("v")).alias("p"))
    rows = places.select("doc_id", F.array("term").alias("combo"), F.array("p").alias("lists"), F.col("term").alias("_last"))
    for _ in range(1, level):
        other = places.select(F.col("doc_id").alias("_d"), F.col("term").alias("_t"), F.col("p").alias("_p"))
        rows = rows.join(other, (F.col("doc_id") == F.col("_d")) & (F.col("_last") < F.col("_t"))).select("doc_id", F.concat("combo", F.array("_t")).alias("combo"), F.concat("lists", F.array("_p")).alias("lists"), F.col("_t").alias("_last"))
    return rows.select("doc_id", "combo", "lists")


def _anchored(vtab: DataFrame, level: int, delta: int) -> DataFrame:
    rows = _lists(vtab, level)
    rarest = F.array_min(F.transform("lists", lambda p, i: F.struct(F.size(p).alias("n"), i.alias("i"))))["i"]
    rows = rows.withColumn("_r", rarest)
    seen = F.filter(F.element_at("lists", F.col("_r") + 1), lambda x: F.forall("lists", lambda p: F.exists(p, lambda y: F.abs(x - y) <= delta)))
    hits = rows.select("combo", F.size(seen).alias("hits")).filter("hits > 0")
    return hits.groupBy("combo").agg(F.sum("hits").cast("double").alias("score"), F.count(F.lit(1)).alias("n_docs"))


def _windows(vtab: DataFrame, level: int, delta: int) -> DataFrame:
    """From left to right: at each place, the latest place so far of every term; a window ends where these lie within delta,
    and the next one begins after it."""
    rows = _lists(vtab, level)
    events = F.sort_array(F.flatten(F.transform("lists", lambda p, i: F.transform(p, lambda x: F.struct(x.alias("x"), i.alias("i"))))))
    kind = "struct<n:int,last:array<int>>"
    none = F.array(*[F.lit(None).cast("int")] * level)

    def step(acc, e):
        last = F.transform(acc["last"], lambda v, j: F.when(j == e["i"], e["x"].cast("int")).otherwise(v))
        whole = F.forall(last, lambda v: F.coalesce(v >= e["x"] - delta, F.lit(False)))
        return F.when(whole, F.struct((acc["n"] + 1).alias("n"), none.alias("last"))).otherwise(F.struct(acc["n"].alias("n"), last.alias("last"))).cast(kind)

    n = F.aggregate(events, F.struct(F.lit(0).alias("n"), none.alias("last")).cast(kind), step, lambda acc: acc["n"])
    hits = rows.select("combo", n.alias("hits")).filter("hits > 0")
    return hits.groupBy("combo").agg(F.sum("hits").cast("double").alias("score"), F.count(F.lit(1)).alias("n_docs"))


def correlation(combos: DataFrame, query: Iterable[str], rho: DataFrame, min_avg_rho: float | None = None, corr_rule: str = "all_pairs", min_rho: float = 0.0) -> DataFrame:
    """(combo, level, score): sets by their mean correlation with the query; no document is read."""
    valid = combos.select("combo", "level") if corr_rule == "none" else corr.valid_sets(combos.select("combo", "level"), rho, corr_rule, min_rho)
    found = corr.query_affinity(valid, query, rho).select("combo", "level", F.col("avg_rho").alias("score")).filter("score is not null")
    return found if min_avg_rho is None else found.filter(F.col("score") >= min_avg_rho)


def listed(cells: DataFrame, top: int | None, by: Sequence[str] = ()) -> DataFrame:
    """(by, rank, combo, combination, score): best first, ties by combination."""
    named = cells.select(*by, "combo", F.array_join("combo", ", ").alias("combination"), "score")
    order = [F.col("score").desc(), F.col("combination").asc()]
    if by:
        ranked = named.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order)))
        return (ranked.filter(F.col("rank") <= top) if top else ranked).select(*by, "rank", "combo", "combination", "score")
    best = named.orderBy(*order).limit(top) if top else named
    return best.withColumn("rank", F.row_number().over(Window.orderBy(*order))).select("rank", "combo", "combination", "score")
