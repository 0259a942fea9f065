"""Licence scan: sparse TF-IDF cosine of headers and licence files to templates, then inheritance along directories.

Templates are whole licence texts (the folder templates) and short statements and notices. Of each file with a licence word
these units are compared: the whole text; its header (a leading comment); its blocks between empty lines; and its lines, long
ones in pieces. Equal units are scored once, however often they stand in the corpus. Term weights are tf * ln((1 + N) / (1 +
df)) + tf, with df over all distinct units and templates. A unit takes the template of the highest cosine (ties: by name) of
at least FULL for licence texts and LEAST for statements; a statement counts only where the unit has the terms that decide
(the name, the version) and none that speak of another licence. A file takes its SPDX identifier, else its best unit.

A licence file is one named so, or one that as a whole is a licence text, at any length. A file without a licence of its own
inherits from the nearest directory above it that has one: distinct directories are joined with their ancestors by path,
so the join grows with directories, not with files.

Edge cases: null and empty texts have no unit; a null path has no directory; lines longer than 1,000 characters are
taken in pieces at sentence ends, else of 1,000 characters; very long texts are read whole; repeated rows get the same
result; several SPDX identifiers: the first; columns beside doc_id, path and text, whatever their names, aren't read.
"""

from __future__ import annotations

from importlib.resources import files as resources

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import shelve, whole

#: Names of the licence texts, and the wording of common notices and statements.
TEXTS = ("0BSD", "Apache-2.0", "BSD-2-Clause", "BSD-3-Clause", "CC0-1.0", "GPL-2.0", "GPL-3.0", "ISC", "LGPL-2.1", "LGPL-3.0", "MIT", "MPL-2.0", "Unlicense", "Zlib")
GNU = (("GPL-2.0", "", "2"), ("GPL-3.0", "", "3"), ("LGPL-2.1", "Lesser ", "2.1"), ("LGPL-3.0", "Lesser ", "3"), ("AGPL-3.0", "Affero ", "3"))
GNU_STATEMENT = "This work is licensed under the GNU {kind}General Public License, version {version}."
GNU_GRANT = "This program is free software: you can redistribute it and/or modify it under the terms of the GNU {kind}General Public License as published by the Free Software Foundation, either version {version} of the License, or (at your option) any later version."
GNU_WARRANTY = "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU {kind}General Public License for more details."
CREATIVE_COMMONS = {"NC": "NonCommercial", "ND": "NoDerivatives", "SA": "ShareAlike"}
APACHE = "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."
APACHE_TERMS = "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."
MOZILLA = "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."
#: Licence, wording, and the terms that decide: one of each group.
STATEMENTS = (
    ("MIT", "Released under the MIT License.", (("mit",),)),
    ("MIT", "Licensed under the MIT license. See the LICENSE file in the project root.", (("mit",),)),
    ("ISC", "Released under the ISC License.", (("isc",),)),
    ("BSD-2-Clause", "Licensed under the BSD 2-Clause License.", (("bsd",), ("2", "two"))),
    ("BSD-3-Clause", "Licensed under the BSD 3-Clause License.", (("bsd",), ("3", "three"))),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.", (("bsd",),)),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0.", (("apache",), ("2.0", "2"))),
    ("Apache-2.0", APACHE, (("apache",), ("2.0", "2"))),
    ("Apache-2.0", f"{APACHE} {APACHE_TERMS}", (("apache",), ("2.0", "2"))),
    ("MPL-2.0", MOZILLA, (("mozilla", "mpl"), ("2.0", "2"))),
    ("MPL-2.0", f"{MOZILLA} If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.", (("mozilla", "mpl"), ("2.0", "2"))),
    ("CC0-1.0", "Released under CC0 1.0 Universal.", (("cc0",),)),
    ("Unlicense", "This is free and unencumbered software released into the public domain.", (("unencumbered",),)),
    ("proprietary", "All rights reserved.", (("rights",), ("reserved",))),
)
CUE = r"(?i)licen[sc]|copyright|all rights reserved|creative commons|\bcc[ -]?(?:by|0)|spdx|permission is hereby|permission to use|redistribution and use|unencumbered|free software"
SPDX = r"(?i:SPDX-License-Identifier:)[ \t]*\(?([A-Za-z0-9.+-]+(?:[ \t]+(?:AND|OR|WITH)[ \t]+[A-Za-z0-9.+-]+)*)"
HEADER = r"\A\s*((?:[ \t]*(?:#|//|/\*|\*|--|;|%|<!--)[^\n]*(?:\n|\z))+)"
LEAST, FULL = 0.6, 0.8
PIECES = r"[^\n]{1,999}[.!?](?=\s|\z)|[^\n]{1,1000}"
NAMED = r"(?i)^(licen[sc]e|copying|notice|copyright|terms)([.-].*)?$"


def templates() -> list[tuple]:
    """licence, wording, least score, groups of deciding terms, terms of other licences."""
    found = [(name, resources(__package__).joinpath("templates", f"{name}.txt").read_text("utf-8"), FULL, (), ()) for name in TEXTS]
    found += [(name, wording, LEAST, needs, ()) for name, wording, needs in STATEMENTS]
    for name, kind, version in GNU:
        own = (kind.strip().lower(),) if kind else ()
        needs = (("gnu",), (version, f"{version}.0", f"v{version}"), *([own] if own else []))
        others = tuple(x for x in ("lesser", "affero", "library") if x not in own)
        wordings = [x.format(kind=kind, version=version) for x in (GNU_STATEMENT, GNU_GRANT, f"{GNU_GRANT} {GNU_WARRANTY}")]
        found += [(name, x, LEAST, needs, others) for x in wordings]
    for parts in ((), ("NC",), ("ND",), ("SA",), ("NC", "ND"), ("NC", "SA")):
        name = "-".join(("BY", *parts))
        long = "-".join(("Attribution", *(CREATIVE_COMMONS[x] for x in parts)))
        needs = (("cc", "creative"), ("by", "attribution"), ("4.0", "4"), *((x.lower(), CREATIVE_COMMONS[x].lower()) for x in parts))
        others = tuple(y for x, word in CREATIVE_COMMONS.items() if x not in parts for y in (x.lower(), word.lower()))
        found += [(f"CC-{name}-4.0", f"Licensed under CC {name} 4.0.", LEAST, needs, others)]
        found += [(f"CC-{name}-4.0", f"This work is licensed under a Creative Commons {long} 4.0 International License.", LEAST, needs, others)]
    return found


def terms(line: Column) -> Column:
    return F.regexp_extract_all(F.lower(line), F.lit(r"[\p{L}\p{N}]+(?:\.[0-9]+)*"), F.lit(0))


def candidate_lines(text: Column) -> Column:
    """Distinct trimmed lines with a licence word; long lines in pieces."""
    lines = F.filter(F.split(text, r"\n"), lambda x: x.rlike(CUE))
    pieces = F.flatten(F.transform(lines, lambda x: F.when(F.length(x) <= 1000, F.array(x)).otherwise(F.regexp_extract_all(x, F.lit(PIECES), F.lit(0)))))
    return F.array_distinct(F.filter(F.transform(pieces, F.trim), lambda x: x.rlike(CUE)))


def units(text: Column) -> Column:
    """Distinct (unit, whole): lines, blocks, the header and the whole text, those with a licence word."""
    part = lambda a: F.transform(a, lambda x: F.struct(F.trim(x).alias("unit"), F.lit(False).alias("whole")))
    blocks = F.filter(F.split(text, r"\n[ \t\r]*\n"), lambda x: x.rlike(CUE) & F.contains(x, F.lit("\n")))
    header = F.filter(F.array(F.regexp_extract(text, HEADER, 1)), lambda x: x.rlike(CUE))
    every = F.array(F.struct(F.trim(text).alias("unit"), F.lit(True).alias("whole")))
    none = F.array().cast("array<struct<unit:string,whole:boolean>>")
    return F.when(text.rlike(CUE), F.array_distinct(F.concat(part(candidate_lines(text)), part(blocks), part(header), every))).otherwise(none)


def matched(found: DataFrame) -> DataFrame:
    """found(id, bag), distinct units with their terms -> (id, licence, score, full) of those that match a template."""
    spark: SparkSession = found.sparkSession
    stated = spark.createDataFrame([(i, *t) for i, t in enumerate(templates())], "template int, licence string, wording string, least double, needs array<array<string>>, others array<string>")
    tf = shelve(found.select("id", F.explode("bag").alias("term")).groupBy("id", "term").agg(F.count(F.lit(1)).alias("tf")), "licence-tf")
    known = shelve(stated.select("template", F.explode(terms(F.col("wording"))).alias("term")).groupBy("template", "term").agg(F.count(F.lit(1)).alias("tf")), "licence-templates")
    n = found.count() + len(templates())
    df = tf.select("term").unionByName(known.select("term")).groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    weigh = lambda tf: tf * (F.log(F.lit(1.0 + n) / (1.0 + F.col("df"))) + 1.0)
    weighted = shelve(tf.join(df, "term").select("id", "term", weigh(F.col("tf")).alias("w")), "licence-weights")
    patterns = known.join(df, "term").select("template", "term", weigh(F.col("tf")).alias("v"))
    norms = weighted.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("nw"))
    lengths = patterns.groupBy("template").agg(F.sqrt(F.sum(F.col("v") * F.col("v"))).alias("nv"))
    # templates are a fixed list
    dots = weighted.join(F.broadcast(patterns), "term").groupBy("id", "template").agg(F.sum(F.col("w") * F.col("v")).alias("dot"))
    scored = dots.join(norms, "id").join(F.broadcast(lengths), "template").join(F.broadcast(stated.drop("wording")), "template")
    scored = scored.withColumn("score", F.round(F.col("dot") / (F.col("nw") * F.col("nv")), 6)).filter(F.col("score") >= F.col("least"))
    decided = F.forall("needs", lambda g: F.arrays_overlap(g, F.col("bag"))) & ~F.arrays_overlap("others", "bag")
    best = scored.join(found, "id").filter(decided).groupBy("id").agg(F.min(F.struct((-F.col("score")).alias("s"), "licence", (F.size("needs") == 0).alias("full"))).alias("b"))
    return best.select("id", F.col("b.licence").alias("licence"), (-F.col("b.s")).alias("score"), F.col("b.full").alias("full"))


def ancestors(directory: Column) -> Column:
    """The directory itself and all above it, the nearest first; the root is the empty path."""
    parts = F.filter(F.split(directory, "/"), lambda x: x != "")
    return F.transform(F.sequence(F.size(parts), F.lit(0)), lambda i: F.array_join(F.slice(parts, F.lit(1), i), "/"))


def page_text(html: Column) -> Column:
    """Text of a page with its paragraphs as lines."""
    bare = F.regexp_replace(html, r"(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->", " ")
    bare = F.regexp_replace(bare, r"(?i)</?(?:p|br|div|li|ul|ol|h[1-6]|tr|td|th|table|article|section|header|footer|nav|title|pre|blockquote)\b[^>]*>", "\n")
    bare = F.regexp_replace(bare, r"(?s)<[^>]*>", " ")
    for name, sign in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(name), F.lit(sign))
    return bare


def scan(files: DataFrame, is_licence_file: Column | None = None) -> DataFrame:
    """files(doc_id, path, text) -> doc_id, path, licence, score, how (own, inherited; null: none), from_dir.

    is_licence_file: over doc_id, path, text; by default the file is named so. Whole licence texts are licence files anyhow."""
    named = F.element_at(F.split("path", "/"), -1).rlike(NAMED)
    is_file = F.coalesce(named if is_licence_file is None else is_licence_file, F.lit(False))
    folder = F.regexp_replace(F.regexp_replace(F.regexp_replace("path", "/*[^/]*$", ""), "^/+", ""), "//+", "/")
    spdx = F.nullif(F.regexp_extract(whole(), SPDX, 1), F.lit(""))
    rows = files.select("doc_id", "path", folder.alias("dir"), is_file.alias("licence_file"), spdx.alias("spdx"), units(whole()).alias("units"))
    rows = shelve(rows.withColumn("row", F.monotonically_increasing_id()), "licence-rows")
    each = rows.filter(F.size("units") > 0).select("row", F.inline("units")).withColumn("id", F.unhex(F.md5(F.col("unit").cast("binary"))))
    found = matched(shelve(each.select("id", terms(F.col("unit")).alias("bag")).dropDuplicates(["id"]), "licence-units"))
    met = shelve(each.select("row", "id", "whole").join(shelve(found, "licence-found"), "id"), "licence-met")
    best = met.groupBy("row").agg(F.min(F.struct((-F.col("score")).alias("s"), "licence")).alias("b"), F.max(F.col("whole") & F.col("full")).alias("is_text"))
    best = rows.filter(F.size("units") > 0).select("row", "spdx").join(best, "row", "left")
    own = best.select("row", F.coalesce("spdx", "b.licence").alias("licence"), F.when(F.col("spdx").isNotNull(), 1.0).otherwise(-F.col("b.s")).alias("score"), F.coalesce("is_text", F.lit(False)).alias("is_text"))
    own = shelve(own.filter("licence is not null"), "licence-own")
    of_dir = rows.filter("dir is not null").select("row", "dir", "licence_file").join(own, "row").filter("licence_file or is_text").groupBy("dir").agg(F.min(F.struct((-F.col("score")).alias("s"), "licence")).alias("b"))
    of_dir = of_dir.select(F.col("dir").alias("above"), F.col("b.licence").alias("dir_licence"))
    dirs = rows.filter("dir is not null").select("dir").distinct().select("dir", F.posexplode(ancestors(F.col("dir"))).alias("up", "above"))
    nearest = dirs.join(of_dir, "above").groupBy("dir").agg(F.min(F.struct("up", "above", "dir_licence")).alias("n"))
    nearest = shelve(nearest.select("dir", F.col("n.above").alias("from_dir"), F.col("n.dir_licence").alias("dir_licence")), "licence-dirs")
    out = rows.select("row", "doc_id", "path", "dir").join(own.drop("is_text"), "row", "left").join(nearest, "dir", "left")
    is_own = F.col("licence").isNotNull()
    how = F.when(is_own, "own").when(F.col("dir_licence").isNotNull(), "inherited")
    return out.select("doc_id", "path", F.coalesce("licence", "dir_licence").alias("licence"), "score", how.alias("how"), F.when(~is_own, F.col("from_dir")).alias("from_dir"))


def scan_pages(pages: DataFrame) -> DataFrame:
    """pages(page_id, url, html): the tree is that of hosts and their paths. page_id, path, licence, score, how, from_dir.

    A url without host has no path."""
    from .url_rules import host_of, path_of

    host = host_of(F.col("url"))
    path = F.when(host != "", F.concat(host, F.when(path_of(F.col("url")) == "", "/").otherwise(path_of(F.col("url")))))
    files = pages.select(F.col("page_id").alias("doc_id"), path.alias("path"), page_text(F.col("html")).alias("text"))
    return scan(files).withColumnRenamed("doc_id", "page_id")
