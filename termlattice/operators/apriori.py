"""The level-wise baseline, association rules, and two independent checks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import settle
from . import correlation as corr


def _candidates(frequent: DataFrame, n: int, by: list, corr_rule: str, rho: DataFrame | None, min_rho: float) -> tuple[DataFrame, DataFrame]:
    """(generated, candidates): sets of n terms from two frequent ones with a common prefix; those whose subsets are all frequent
    and, if asked, whose pairs are all correlated."""
    if corr_rule not in ("none", "all_pairs"):
        raise ValueError("only all_pairs can prune between passes")
    a, b = frequent.alias("a"), frequent.alias("b")
    on = (F.slice("a.items", 1, n - 2) == F.slice("b.items", 1, n - 2)) & (F.element_at("a.items", -1) < F.element_at("b.items", -1))
    for c in by:
        on = on & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    generated = a.join(b, on).select(*[F.col(f"a.{c}").alias(c) for c in by], F.concat("a.items", F.array(F.element_at("b.items", -1))).alias("items"))
    candidates = generated
    if n > 2:
        subsets = generated.select(*by, F.col("items"), F.explode(F.transform("items", lambda x: F.array_remove(F.col("items"), x))).alias("sub"))
        known = frequent.select(*by, F.col("items").alias("sub"))
        lacking = subsets.join(known, [*by, "sub"], "left_anti").select(*by, "items").distinct()
        candidates = generated.join(lacking, [*by, "items"], "left_anti")
    if corr_rule == "all_pairs":
        candidates = corr.valid_sets(candidates.withColumnRenamed("items", "combo"), rho, corr_rule, min_rho).withColumnRenamed("combo", "items")
    return generated, settle(candidates, f"apriori-candidates-{n}")


def _grown(rows: DataFrame, base: DataFrame, frequent: DataFrame, candidates: DataFrame, by: list, near: Column | None = None) -> DataFrame:
    """Sets of a document in rows(doc_id, items, ..), extended by a later term of base(doc_id, term, v) to candidates."""
    kept = rows.join(frequent.select(*by, "items"), [*by, "items"], "left_semi")
    later = base.select(F.col("doc_id").alias("_d"), *[F.col(c).alias(f"_{c}") for c in by], F.col("term").alias("_t"), F.col("v").alias("_v"))
    on = (F.col("doc_id") == F.col("_d")) & (F.element_at("items", -1) < F.col("_t"))
    for c in by:
        on = on & (F.col(c) == F.col(f"_{c}"))
    grown = kept.join(later, on if near is None else on & near).withColumn("items", F.concat("items", F.array("_t")))
    return grown.join(candidates, [*by, "items"], "left_semi")


def frequent_sets(vtab: DataFrame, min_support: float, max_level: int, measure: str = "doc_count", corr_rule: str = "none", rho: DataFrame | None = None, min_rho: float = 0.0, by: tuple = (), weight: str | None = None, counters: list | None = None) -> DataFrame:
    """(by, items, level, support, pass_no): one pass over the restricted frequencies for each level.

    A pass extends the frequent sets of a document by a later term of it, keeps extensions that are candidates (joined from
    two frequent sets with a common prefix, every subset frequent, correlated if asked), and counts them. Both measures
    can only fall when a set grows, so nothing frequent is pruned; with a correlation rule only all_pairs is safe.
    counters, if given, gets a dict for each level: generated, pruned, kept."""
    if measure not in ("doc_count", "min_sum"):
        raise ValueError(f"unknown measure {measure}")
    by = list(by)
    extra = [*by, *([weight] if weight else [])]
    times = F.col(weight) if weight else F.lit(1)
    base = settle(vtab.select("doc_id", *extra, "term", F.col("v").cast("long").alias("v")), "apriori-rows")

    def counted(rows: DataFrame, n: int) -> DataFrame:
        score = F.sum(F.col("low") * times) if measure == "min_sum" else F.sum(times)
        return rows.groupBy(*by, "items").agg(score.cast("double").alias("support")).filter(F.col("support") >= min_support).select(*by, "items", F.lit(n).alias("level"), "support", F.lit(n).alias("pass_no"))

    rows = base.select("doc_id", *extra, F.array("term").alias("items"), F.col("v").alias("low"))
    frequent = settle(counted(rows, 1), "apriori-1")
    out = frequent
    for n in range(2, max_level + 1):
        generated, candidates = _candidates(frequent, n, by, corr_rule, rho, min_rho)
        if candidates.isEmpty():
            break
        rows = _grown(rows, base, frequent, candidates, by).select("doc_id", *extra, "items", F.least("low", "_v").alias("low"))
        if n < max_level:
            rows = settle(rows, f"apriori-rows-{n}")
        frequent = settle(counted(rows, n), f"apriori-{n}")
        if counters is not None:
            total, left, good = generated.count(), candidates.count(), frequent.count()
            counters.append({"level": n, "generated": total, "pruned": total - left, "kept": good})
        out = out.unionByName(frequent)
        if frequent.isEmpty():
            break
    return out


def near_sets(places: DataFrame, delta: int, min_support: float, max_level: int, corr_rule: str = "none", rho: DataFrame | None = None, min_rho: float = 0.0, by: tuple = (), weight: str | None = None) -> DataFrame:
    """(by, items, level, support, score, pass_no) of the distance technique: support is the documents in which the set stands
    within delta places, score how many tuples of places do.

    Pruned by documents, since a document that holds a set within delta holds its subsets so; tuples can grow with the
    set, and are only counted. places(by, doc_id, term, v, weight): v is a place of the term."""
    by = list(by)
    extra = [*by, *([weight] if weight else [])]
    times = F.col(weight) if weight else F.lit(1)
    base = settle(places.select("doc_id", *extra, "term", F.col("v").cast("long").alias("v")), "apriori-places")

    def counted(rows: DataFrame, n: int) -> DataFrame:
        per_doc = rows.groupBy("doc_id", *extra, "items").agg(F.count(F.lit(1)).alias("hits"))
        sums = per_doc.groupBy(*by, "items").agg(F.sum(times).cast("double").alias("support"), F.sum(F.col("hits") * times).cast("double").alias("score"))
        return sums.filter(F.col("support") >= min_support).select(*by, "items", F.lit(n).alias("level"), "support", "score", F.lit(n).alias("pass_no"))

    rows = base.select("doc_id", *extra, F.array("term").alias("items"), F.col("v").alias("lo"), F.col("v").alias("hi"))
    frequent = settle(counted(rows, 1), "apriori-near-1")
    out = frequent
    # places in cells as wide as delta: a later place lies in the cell of the lowest one or beside it
    width = max(delta, 1)
    for n in range(2, max_level + 1):
        _, candidates = _candidates(frequent, n, by, corr_rule, rho, min_rho)
        if candidates.isEmpty():
            break
        beside = rows.withColumn("_cell", F.explode(F.array(*[F.floor(F.col("lo") / width) + k for k in (-1, 0, 1)])))
        near = F.greatest("hi", "_v") - F.least("lo", "_v") <= delta
        rows = _grown(beside, base, frequent, candidates, by, near & (F.col("_cell") == F.floor(F.col("_v") / width)))
        rows = rows.select("doc_id", *extra, "items", F.least("lo", "_v").alias("lo"), F.greatest("hi", "_v").alias("hi"))
        if n < max_level:
            rows = settle(rows, f"apriori-near-rows-{n}")
        frequent = settle(counted(rows, n), f"apriori-near-{n}")
        out = out.unionByName(frequent)
        if frequent.isEmpty():
            break
    return out


def correlated_sets(vtab: DataFrame, query, rho: DataFrame, min_support: float, max_level: int, min_avg_rho: float | None = None, min_rho: float = 0.0, by: tuple = (), weight: str | None = None) -> DataFrame:
    """(by, items, level, support, score, pass_no) of the correlation technique, from level 2 on: pruned by documents and by
    all_pairs, which smaller sets pass more easily; the mean correlation with the query, which doesn't, is only the score."""
    sets = settle(frequent_sets(vtab, min_support, max_level, "doc_count", "all_pairs", rho, min_rho, by, weight).filter("level > 1"), "apriori-correlated")
    combos = sets.select(F.col("items").alias("combo"), "level").distinct()
    scored = corr.query_affinity(combos, query, rho).select(F.col("combo").alias("items"), F.col("avg_rho").alias("score")).filter("score is not null")
    scored = scored if min_avg_rho is None else scored.filter(F.col("score") >= min_avg_rho)
    return sets.join(scored, "items").select(*by, "items", "level", "support", "score", "pass_no")


def rules(sets: DataFrame, n: int) -> DataFrame:
    """(lhs, rhs, support, confidence, lift) from every split of a frequent set; n: number of transactions."""
    masks = F.sequence(F.lit(1), (F.call_function("shiftleft", F.lit(1), F.size("items")) - 2).cast("int"))
    split = sets.filter(F.size("items") > 1).select("items", "support", F.explode(masks).alias("m"))
    taken = lambda bit: F.filter("items", lambda _, i: F.call_function("shiftright", F.col("m"), i).bitwiseAND(F.lit(1)) == bit)
    parts = split.select("support", taken(1).alias("lhs"), taken(0).alias("rhs"))
    left, right = sets.select(F.col("items").alias("lhs"), F.col("support").alias("_l")), sets.select(F.col("items").alias("rhs"), F.col("support").alias("_r"))
    joined = parts.join(left, "lhs").join(right, "rhs")
    return joined.select("lhs", "rhs", "support", F.round(F.col("support") / F.col("_l"), 6).alias("confidence"), F.round(F.col("support") * n / (F.col("_l") * F.col("_r")), 6).alias("lift"))


def fpgrowth_check(term_sets: DataFrame, min_support: int, n: int, max_level: int) -> DataFrame:
    """(items, level, support) by MLlib's FP-growth; support is a number of documents."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="terms", minSupport=(min_support - 0.5) / max(n, 1), minConfidence=1.0).fit(term_sets)
    found = model.freqItemsets.select(F.sort_array("items").alias("items"), F.size("items").alias("level"), F.col("freq").cast("double").alias("support"))
    return found.filter(F.col("level") <= max_level)


def brute_force(cells: DataFrame, term_sets: DataFrame) -> DataFrame:
    """(items, level, support): every cell against every document; a test oracle for small inputs."""
    pairs = term_sets.join(F.broadcast(cells), F.forall("combo", lambda t: F.array_contains("terms", t)))
    return pairs.groupBy(F.col("combo").alias("items"), "level").agg(F.count(F.lit(1)).cast("double").alias("support"))
