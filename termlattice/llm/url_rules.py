"""URL filters: stated host rules first, association rules mined by FP-growth for the rest.

A stated rule fits a host and its subdomains where the path starts with the rule's; the longest wins. Pages that a
rule judges are the labelled transactions: their URL tokens with the verdict as one more item. FP-growth finds the
frequent combinations; rules "tokens -> verdict" of at least CONFIDENCE and SUPPORT are kept and indexed by their rarest
token, and a page without a stated rule takes the verdict of the most confident rule all of whose tokens it has (then
support, then more tokens, then allow before block); none: allow.

Tokens that stand on the same labelled pages (told by their number and 128 bits of hash) are one item for FP-growth, since
any choice of them has the same support and confidence; a page has the item if it has one of its tokens, and each that it
has counts as a token. So a path of many steps that pages share is one item, and every rule over its steps is kept. The
number of frequent items has a bound by the support that doesn't grow with the table; the number of rules can grow
exponentially with the items that often stand together on different sets of pages. The join with the index is broadcast
only if Spark finds it small.

Edge cases: null or no "://": host and path are empty, no rule fits, no token, allow. Very long urls are read whole. Repeated
rows are judged alike. Without labelled pages nothing is mined. Columns beside page_id and url, whatever their names,
aren't read.
"""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import lower_ascii, shelve

#: Verdict and rule.
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
SUPPORT, CONFIDENCE = 0.005, 0.8
PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    return lower_ascii(F.coalesce(F.regexp_extract(url, PARTS, 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, PARTS, 2), F.lit(""))


def stated(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(verdict, rule) of the longest rule that fits; null where none does. rules: a short list from configuration."""
    verdict, name = F.lit(None).cast("string"), F.lit(None).cast("string")
    for action, rule in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        domain, _, rest = rule.partition("/")
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith("/" + rest)
        verdict, name = F.when(fits, action).otherwise(verdict), F.when(fits, rule).otherwise(name)
    return verdict, name


def tokens(host: Column, path: Column) -> Column:
    """Distinct tokens: host labels (h:), their hyphenated parts (w:), words of the path (p:); numbers of the path don't count."""
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    words = F.filter(F.split(host, r"[.-]"), lambda x: x != "")
    steps = F.filter(F.split(lower_ascii(path), r"[/.]"), lambda x: (x != "") & ~x.rlike("^[0-9]+$"))
    mark = lambda a, m: F.transform(a, lambda x: F.concat(F.lit(m), x))
    return F.array_distinct(F.concat(mark(labels, "h:"), mark(F.array_except(words, labels), "w:"), mark(steps, "p:")))


def items_of(labelled: DataFrame, least: int) -> DataFrame:
    """labelled(row, tokens) -> (token, item) for tokens of at least so many pages; item stands for all with the same pages."""
    each = labelled.select("row", F.explode("tokens").alias("token"))
    pages = each.groupBy("token").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("row")).alias("x"), F.bit_xor(F.xxhash64(F.lit(1), "row")).alias("y"))
    alike = Window.partitionBy("n", "x", "y")
    return shelve(pages.filter(F.col("n") >= least).select("token", F.min("token").over(alike).alias("item")), "url-items")


def mined(labelled: DataFrame, support: float = SUPPORT, confidence: float = CONFIDENCE) -> tuple[DataFrame, DataFrame]:
    """labelled(row, tokens, verdict) -> the items of tokens, and (item, antecedent, verdict, confidence, support); item is
    the rarest of the antecedent."""
    items = items_of(labelled, max(1, math.ceil(support * labelled.count())))
    held = labelled.select("row", F.explode("tokens").alias("token")).join(items, "token").groupBy("row").agg(F.collect_set("item").alias("held"))
    none = F.array().cast("array<string>")
    baskets = labelled.join(held, "row", "left").select(F.array_append(F.coalesce("held", none), F.concat(F.lit("="), F.col("verdict"))).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence).fit(shelve(baskets, "url-baskets"))
    to_verdict = F.col("consequent")[0].startswith("=") & ~F.exists("antecedent", lambda x: x.startswith("="))
    rules = model.associationRules.filter(to_verdict).select(F.sort_array("antecedent").alias("antecedent"), F.substring(F.col("consequent")[0], 2, 99).alias("verdict"), "confidence", "support")
    rules = shelve(rules, "url-rules")
    common = shelve(model.freqItemsets.filter(F.size("items") == 1).select(F.col("items")[0].alias("item"), "freq"), "url-tokens")
    rarest = rules.select("*", F.explode("antecedent").alias("item")).join(common, "item").groupBy("antecedent", "verdict").agg(F.min(F.struct("freq", "item"))["item"].alias("item"))
    return items, shelve(rules.join(rarest, ["antecedent", "verdict"]), "url-index")


def judge(pages: DataFrame, rules=RULES, support: float = SUPPORT, confidence: float = CONFIDENCE) -> DataFrame:
    """page_id, host, path, rule, verdict, and the confidence of the mined rule that decided (null: none)."""
    parts = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    verdict, name = stated(F.col("host"), F.col("path"), rules)
    parts = parts.select("*", verdict.alias("stated"), name.alias("rule"), tokens(F.col("host"), F.col("path")).alias("tokens"), F.monotonically_increasing_id().alias("row"))
    parts = shelve(parts, "url-parts")
    items, index = mined(parts.filter("stated is not null").select("row", "tokens", F.col("stated").alias("verdict")), support, confidence)
    each = parts.filter("stated is null").select("row", F.explode("tokens").alias("token")).join(items, "token").groupBy("row", "item").agg(F.count(F.lit(1)).alias("k"))
    open_pages = each.groupBy("row").agg(F.collect_list(F.struct("item", "k")).alias("held")).select("row", "held", F.explode("held.item").alias("item"))
    used = F.filter("held", lambda h: F.array_contains("antecedent", h["item"]))
    hits = open_pages.join(index, "item").withColumn("used", used).filter(F.size("used") == F.size("antecedent"))
    n = F.aggregate("used", F.lit(0).cast("long"), lambda acc, h: acc + h["k"])
    best = hits.groupBy("row").agg(F.max(F.struct("confidence", "support", n.alias("n"), (F.col("verdict") == "allow").alias("allow"))).alias("best"))
    judged = parts.join(best, "row", "left")
    learned = F.when(F.col("best.allow"), "allow").when(F.col("best").isNotNull(), "block").otherwise("allow")
    return judged.select("page_id", "host", "path", "rule", F.coalesce("stated", learned).alias("verdict"), F.col("best.confidence").alias("confidence"))
