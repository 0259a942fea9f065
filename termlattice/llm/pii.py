"""Personal data and what gives it away: patterns for identifiers, information theory for the words around them.

Base spans come from four patterns with checks. Then the corpus tells which words disclose a found identifier: of a
term t in the windows around identifier e, with k occurrences there, c in the whole corpus, N terms in all and K terms
in the windows of e, PMI(t, e) = log(k N / (c K)) and IC(e) = log(N / K). A term whose PMI reaches GENERALISE of IC, seen
in at least SUPPORT different windows (a copied passage counts once), is generalised; from REMOVE on it is removed.
Such terms become spans of kind "term" where they stand near that identifier; base spans are never changed.

That is the form the SQL states (reach "window"). With reach "text" the context of an identifier is every text that holds
it: k and K count the words of these texts, the PMI is log(k N / ((c + SMOOTH) K)) in place of the support, so that an
identifier that stands once is judged too, and a disclosing term is marked wherever it stands in such a text.

Edge cases: null is the empty text (no spans; the SHA-256 of nothing); repeated rows get the same spans; a null doc_id
is a row like others; very long texts are read whole; columns beside doc_id and text, whatever their names, are not read, and
sanitise() returns them unchanged. The patterns are possessive and start only where a run starts, so that long runs stay linear;
they find the same matches as the plain forms. Term counts are pre-aggregated before their shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import shelve, whole

#: Kinds in their order, and the patterns.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?+[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
BYTE = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
TERM = r"[\p{L}\p{N}]++"
WINDOW, SHORTEST, SUPPORT = 96, 3, 2
GENERALISE, REMOVE, SMOOTH = 0.8, 0.95, 1


def placed(text: Column, pattern: str) -> Column:
    """All matches with their places in code points: array of (start, end, value), end exclusive."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    kind = "struct<at:int,out:array<struct<start:int,end:int,value:string>>>"
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int,value:string>>").alias("out")).cast(kind)

    def add(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        end = start + F.length(x["hit"])
        return F.struct(end.alias("at"), F.array_append(acc["out"], F.struct(start.alias("start"), end.alias("end"), x["hit"].alias("value"))).alias("out")).cast(kind)

    pairs = F.zip_with(found, F.slice(gaps, F.lit(1), F.size(found)), lambda h, g: F.struct(g.alias("gap"), h.alias("hit")))
    return F.when(F.size(found) > 0, F.aggregate(pairs, zero, add, lambda acc: acc["out"])).otherwise(F.array().cast("array<struct<start:int,end:int,value:string>>"))


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(number: Column) -> Column:
    back = F.reverse(number)

    def weigh(acc: Column, i: Column) -> Column:
        d = F.substring(back, i, F.lit(1)).cast("int")
        twice = d * 2
        return acc + F.when(i % 2 == 1, d).otherwise(F.when(twice > 9, twice - 9).otherwise(twice))

    return F.aggregate(F.sequence(F.lit(1), F.length(number)), F.lit(0), weigh) % 10 == 0


def valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        return value.rlike(rf"^{BYTE}\.{BYTE}\.{BYTE}\.{BYTE}$")
    if kind == "card":
        return F.length(digits(value)).between(14, 19) & luhn(digits(value))
    if kind == "phone":
        return F.length(digits(value)).between(10, 15)
    return F.lit(True)


def base_spans(text: Column) -> Column:
    """By start, then kind: array of (start, rank, end, kind, value)."""
    return F.sort_array(F.concat(*[_of_kind(text, rank, kind) for rank, kind in enumerate(KINDS)]))


def _of_kind(text: Column, rank: int, kind: str) -> Column:
    found = F.filter(placed(text, PATTERNS[kind]), lambda s: valid(kind, s["value"]))
    shaped = F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.lit(rank).alias("rank"), s["end"].alias("end"), F.lit(kind).alias("kind"), s["value"].alias("value")))
    none = F.array().cast("array<struct<start:int,rank:int,end:int,kind:string,value:string>>")
    return F.when(F.contains(text, F.lit("@")), shaped).otherwise(none) if kind == "email" else shaped


def written(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def _window(text: Column, span: Column) -> Column:
    """The window around a span, cut at word ends: where it begins, and its text."""
    begin = F.greatest(span["start"] - WINDOW, F.lit(0))
    return F.struct(
        span["kind"].alias("kind"),
        F.when(span["kind"] == "email", F.lower(span["value"])).when(span["kind"] == "ip", span["value"]).otherwise(digits(span["value"])).alias("entity"),
        begin.alias("begin"),
        F.substring(text, begin + 1, span["end"] - begin + WINDOW).alias("around"),
    )


def _near(found: DataFrame) -> DataFrame:
    """Each term in a window: row, kind, entity, view (a hash of the window), term, start, end."""
    each = found.select("row", "base", F.explode("windows").alias("w"))
    each = each.select("row", "base", "w.kind", "w.entity", "w.begin", F.xxhash64("w.around").alias("view"), F.length("w.around").alias("n"), F.explode(placed(F.col("w.around"), TERM)).alias("t"))
    # a word at the window's edge may be cut
    each = each.filter("length(t.value) >= %d and (t.start > 0 or begin = 0) and t.end < n" % SHORTEST)
    each = each.select("row", "kind", "entity", "view", F.lower("t.value").alias("term"), (F.col("begin") + F.col("t.start")).alias("start"), (F.col("begin") + F.col("t.end")).alias("end"), "base")
    return each.filter(~F.exists("base", lambda b: (b["start"] < F.col("end")) & (F.col("start") < b["end"]))).drop("base")


def _corpus(docs: DataFrame) -> tuple[DataFrame, int]:
    """How often each term stands in all texts, and how many terms there are."""
    terms = docs.select(F.explode(F.regexp_extract_all(F.lower(whole()), F.lit(TERM), F.lit(0))).alias("term"))
    total = docs.select(F.regexp_count(whole(), F.lit(TERM)).alias("n")).agg(F.sum("n")).first()[0] or 0
    return terms.groupBy("term").agg(F.count(F.lit(1)).alias("c")), total


def disclosing(near: DataFrame, docs: DataFrame) -> DataFrame:
    """(kind, entity, term, share): terms whose PMI with an identifier is at least GENERALISE of its information."""
    views = near.groupBy("kind", "entity", "term", "view").agg(F.count(F.lit(1)).alias("k"))
    pairs = views.groupBy("kind", "entity", "term").agg(F.sum("k").alias("k"), F.count(F.lit(1)).alias("views"))
    of_entity = near.groupBy("kind", "entity").agg(F.count(F.lit(1)).alias("of_entity"))
    counts, total = _corpus(docs)
    information = F.log(F.lit(float(total)) / F.col("of_entity"))
    pmi = F.log(F.col("k") * float(total) / (F.col("c") * F.col("of_entity")))
    joined = pairs.filter(F.col("views") >= SUPPORT).join(counts, "term").join(of_entity, ["kind", "entity"])
    return joined.withColumn("share", F.when(information > 0, pmi / information)).filter(F.col("share") >= GENERALISE).select("kind", "entity", "term", "share")


def _throughout(found: DataFrame) -> DataFrame:
    """Each word outside the identifiers of a text that holds any: row, term, start, end."""
    hits = F.regexp_extract_all("held", F.lit(TERM), F.lit(0))
    pairs = F.zip_with(hits, F.slice(F.split("held", TERM, -1), F.lit(1), F.size(hits)), lambda h, g: F.struct(h.alias("hit"), F.length(g).alias("gap")))
    holding = found.filter(F.size("base") > 0)
    each = holding.select("row", F.posexplode(pairs).alias("i", "w")).select("row", "i", "w.hit", F.length("w.hit").alias("n"), "w.gap")
    each = each.withColumn("end", F.sum(F.col("gap") + F.col("n")).over(Window.partitionBy("row").orderBy("i")))
    words = each.filter(F.col("n") >= SHORTEST).select("row", F.lower("hit").alias("term"), (F.col("end") - F.col("n")).alias("start"), "end", F.col("end").alias("at"))
    taken = holding.select("row", F.explode("base").alias("b")).select("row", F.lit(None).cast("string").alias("term"), F.col("b.start").cast("long").alias("start"), F.col("b.end").cast("long").alias("end"), (F.col("b.start") + 1).cast("long").alias("at"))
    # how far the identifiers reach that begin before the word's end
    before = Window.partitionBy("row").orderBy("at").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    covered = words.unionByName(taken).withColumn("cover", F.max(F.when(F.col("term").isNull(), F.col("end"))).over(before))
    return covered.filter(F.col("term").isNotNull() & (F.coalesce("cover", F.lit(0)) <= F.col("start"))).select("row", "term", "start", "end")


def disclosing_throughout(words: DataFrame, entities: DataFrame, docs: DataFrame) -> DataFrame:
    """As disclosing, over all words of the texts that hold an identifier, with the smoothed PMI."""
    per_row = shelve(words.groupBy("row", "term").agg(F.count(F.lit(1)).alias("n")), "pii-row-terms")
    pairs = entities.join(per_row, "row").groupBy("kind", "entity", "term").agg(F.sum("n").alias("k"))
    of_entity = entities.join(per_row.groupBy("row").agg(F.sum("n").alias("n")), "row").groupBy("kind", "entity").agg(F.sum("n").alias("of_entity"))
    counts, total = _corpus(docs)
    information = F.log(F.lit(float(total)) / F.col("of_entity"))
    pmi = F.log(F.col("k") * float(total) / ((F.col("c") + SMOOTH) * F.col("of_entity")))
    joined = pairs.join(counts, "term").join(of_entity, ["kind", "entity"])
    return joined.withColumn("share", F.when(information > 0, pmi / information)).filter(F.col("share") >= GENERALISE).select("kind", "entity", "term", "share")


def spans(docs: DataFrame, reach: str = "window") -> DataFrame:
    """row, doc_id, key (hash of the text), base, terms: array of (start, rank, end, kind, value), value the action."""
    if reach not in ("window", "text"):
        raise ValueError(f"reach must be window or text, not {reach}")
    text = whole()
    found = docs.select("doc_id", text.alias("text")).withColumn("base", base_spans(F.col("text")))
    held = [F.when(F.size("base") > 0, F.col("text")).alias("held")] if reach == "text" else []
    found = found.select("doc_id", F.xxhash64("text").alias("key"), "base", F.transform("base", lambda s: _window(F.col("text"), s)).alias("windows"), *held)
    found = shelve(found.withColumn("row", F.monotonically_increasing_id()), "pii-found")
    if reach == "text":
        words = shelve(_throughout(found), "pii-words")
        entities = shelve(found.select("row", F.explode(F.array_distinct(F.transform("windows", lambda w: F.struct(w["kind"].alias("kind"), w["entity"].alias("entity"))))).alias("e")).select("row", "e.kind", "e.entity"), "pii-entities")
        told = shelve(disclosing_throughout(words, entities, docs), "pii-terms")
        of_row = told.join(entities, ["kind", "entity"]).groupBy("row", "term").agg(F.max("share").alias("share"))
        marked = words.join(of_row, ["row", "term"]).select("row", F.col("start").cast("int").alias("start"), F.col("end").cast("int").alias("end"), "share")
    else:
        near = shelve(_near(found), "pii-near")
        told = shelve(disclosing(near, docs), "pii-terms")
        marked = near.join(told, ["kind", "entity", "term"]).groupBy("row", "start", "end").agg(F.max("share").alias("share"))
    action = F.when(F.col("share") >= REMOVE, "remove").otherwise("generalise")
    per_row = marked.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("start", F.lit(len(KINDS)).alias("rank"), "end", F.lit("term").alias("kind"), action.alias("value")))).alias("terms"))
    return found.drop("windows", "held").join(per_row, "row", "left").withColumn("terms", F.coalesce("terms", F.filter("base", lambda s: F.lit(False))))


def _count(kind: str) -> Column:
    return F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")


def report(docs: DataFrame, reach: str = "window") -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans."""
    all_spans = F.sort_array(F.concat("base", "terms"))
    counted = [_count(k).alias(f"n_{k}") for k in KINDS]
    return spans(docs, reach).select("doc_id", *counted, F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(all_spans).alias("spans"))


def mask(text: Column, sorted_spans: Column) -> Column:
    """The text with each span replaced: identifiers by their kind, terms by a class of word or by nothing."""
    kind = "struct<at:int,out:string>"
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out")).cast(kind)

    def add(acc: Column, s: Column) -> Column:
        inside = F.substring(text, s["start"] + 1, s["end"] - s["start"])
        general = F.when(inside.rlike("^[0-9]+$"), "[number]").when(inside.rlike(r"^\p{Lu}"), "[name]").otherwise("[word]")
        shown = F.when(s["kind"] != "term", F.concat(F.lit("["), s["kind"], F.lit("]"))).when(s["value"] == "remove", "").otherwise(general)
        fresh = F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.concat(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), shown).alias("out"))
        return F.when(s["start"] >= acc["at"], fresh).otherwise(F.struct(F.greatest(acc["at"], s["end"]).alias("at"), acc["out"].alias("out"))).cast(kind)

    return F.aggregate(sorted_spans, zero, add, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text) - acc["at"])))


def sanitise(docs: DataFrame, reach: str = "window") -> DataFrame:
    """docs with masked texts; null texts stay null. Term spans come by a join on doc_id and text hash."""
    terms = spans(docs, reach).filter(F.size("terms") > 0).select(F.col("doc_id").alias("_tl_id"), F.col("key").alias("_tl_key"), F.col("terms").alias("_tl_terms")).dropDuplicates(["_tl_id", "_tl_key"])
    joined = docs.join(terms, docs["doc_id"].eqNullSafe(F.col("_tl_id")) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == F.col("_tl_key")), "left")
    base = base_spans(F.coalesce(docs["text"], F.lit("")))
    both = F.sort_array(F.concat(base, F.coalesce("_tl_terms", F.filter(base, lambda s: F.lit(False)))))
    return joined.select(*[F.when(docs["text"].isNotNull(), mask(docs["text"], both)).alias("text") if c == "text" else docs[c] for c in docs.columns])
