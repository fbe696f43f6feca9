"""License scans: sparse TF-IDF cosine of word windows to licence templates, then inheritance from the nearest ancestor directory; DataFrame functions only.

A text is its lower-case runs of letters and digits, whatever its lines. A template (a notice, a tag, a title or a whole licence) is compared with the windows of its scale: runs of
that many words whose starts are a quarter of the scale apart (one word for short ones). Terms are words and pairs of neighbours; a window's cosine is the sum of shared products over both norms.

Retrieval is by the templates' terms, rarest first, and loses nothing: a window that reaches the least cosine with a template holds words with that squared share of the template's weight,
among them one of its ``anchors``. Texts without any anchor, and texts whose words weigh too little in every template, are left where they are; so are (text, template) and then
(window, template) pairs.

A file decides for its directory if it has a licence and its name says so, or a matching window (but for a mere tag) holds half of its words, or it begins with a licence's title. Files
without a licence take the one of the nearest ancestor directory with a deciding file.

Weights of terms come from the templates (a bounded list), with the same smoothing for every term and less for the commonest words; a term that no template has counts with the largest
weight, so foreign text lowers the cosine. A term that recurs counts with one plus the logarithm of its number. Template tables are broadcast: their number of terms is bounded by ``TERMS``.

Hot directories: deciding files are reduced to one row for each directory before the join, which is salted.

Defined results: null and empty texts have no licence of their own; ties go to the licence that comes first by name; files without a path neither give nor inherit; files at the root
have the root directory as their only ancestor; of several deciding files in a directory the best cosine wins, then the licence's name; rows are told apart by file, path and text,
null or not, and repeated rows give repeated rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import if_few, stage_table, table

# Texts by which public licences are named or given in files.
MIT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights "
    "to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this "
    "permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF "
    "MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, "
    "ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
BSD_HEAD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of "
    "conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
)
BSD_NAMES = "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
BSD_TAIL = (
    "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE "
    "DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR "
    "SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE "
    "OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
ISC = (
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS "
    "PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR "
    "CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."
)
UNLICENSE = (
    "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, "
    "commercial or non-commercial, and by any means."
)
APACHE_NOTICE = (
    "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by "
    "applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language "
    "governing permissions and limitations under the License."
)
GNU_NOTICE = (
    "This program is free software: you can redistribute it and/or modify it under the terms of the {name} as published by the Free Software Foundation, either version {version} of the License, or (at your option) any later version. "
    "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the {name} for more details."
)
MPL_NOTICE = "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."
GNU = (("gpl-2.0", "GNU General Public License", "2", "June 1991"), ("gpl-3.0", "GNU General Public License", "3", "29 June 2007"), ("lgpl-3.0", "GNU Lesser General Public License", "3", "29 June 2007"), ("agpl-3.0", "GNU Affero General Public License", "3", "19 November 2007"))
TAGS = ("MIT", "Apache-2.0", "BSD-2-Clause", "BSD-3-Clause", "ISC", "MPL-2.0", "GPL-2.0-only", "GPL-2.0-or-later", "GPL-3.0-only", "GPL-3.0-or-later", "LGPL-3.0-or-later", "AGPL-3.0-or-later", "Unlicense", "CC0-1.0", "CC-BY-4.0", "CC-BY-SA-4.0", "CC-BY-NC-4.0")
#: (licence, kind, text): what a window is compared with. Of these kinds a title opens a whole licence, a tag must match exactly.
TEMPLATES = (
    ("apache-2.0", "notice", "Licensed under the Apache License, Version 2.0"),
    ("apache-2.0", "notice", APACHE_NOTICE),
    ("apache-2.0", "title", "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/ TERMS AND CONDITIONS FOR USE, REPRODUCTION, AND DISTRIBUTION"),
    ("bsd-2-clause", "text", f"{BSD_HEAD} {BSD_TAIL}"),
    ("bsd-3-clause", "text", f"{BSD_HEAD} {BSD_NAMES} {BSD_TAIL}"),
    ("bsd-3-clause", "notice", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file"),
    ("cc-by-nc-4.0", "notice", "Licensed under CC BY-NC 4.0"),
    ("cc-by-nc-4.0", "notice", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    ("cc-by-4.0", "notice", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("cc-by-sa-4.0", "notice", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"),
    ("gpl-3.0", "notice", "This work is licensed under the GNU General Public License, version 3"),
    ("isc", "text", ISC),
    ("mit", "notice", "Released under the MIT License"),
    ("mit", "notice", "Licensed under the MIT License"),
    ("mit", "text", MIT),
    ("mpl-2.0", "notice", MPL_NOTICE),
    ("mpl-2.0", "title", "Mozilla Public License Version 2.0 1. Definitions"),
    ("unlicense", "text", UNLICENSE),
    *((key, "notice", GNU_NOTICE.format(name=name, version=version)) for key, name, version, _ in GNU),
    *((key, "title", f"{name} Version {version}, {date} Copyright (C) {date[-4:]} Free Software Foundation, Inc. Everyone is permitted to copy and distribute verbatim copies of this license document, but changing it is not allowed") for key, name, version, date in GNU),
    *((tag.lower().removesuffix("-only").removesuffix("-or-later"), "tag", f"SPDX-License-Identifier: {tag}") for tag in TAGS),
)
# Words that any English text has.
COMMON = "a all an and any are as at be by can for from if in into is it its may no not of on one or other such that the this to under use used which with without you your".split()
LIGHT = 0.15  # weight of a common word, or of two neighbours that both are, against that of others
LEAST_COSINE = 0.6
EXACT = 0.99
LICENCE_FILE = 0.5  # share of a file's words in a matching window from which it is a licence file
TITLE_WITHIN = 16  # words that may stand before the title of a licence file
LICENCE_NAME = "(?i)^(un)?(licen[sc]e|copying)([-._].*)?$"
#: Words of a window. A template belongs to the smallest scale that holds it.
SCALES = (4, 5, 6, 8, 11, 16, 24, 36, 54, 81, 120, 180, 270)
SALTS = 16
TERMS = 20_000


def _words(text: str) -> list[str]:
    return re.findall(r"[a-z0-9]+", text.lower())


def _terms(words: list[str]) -> list[str]:
    return words + [f"{a} {b}" for a, b in zip(words, words[1:], strict=False)]


def step_of(scale: int) -> int:
    """Words between the starts of windows: a quarter of the scale; short texts, which must match nearly word by word, are tried at every word."""
    return scale // 4 if scale > 11 else 1


@cache
def template_weights(templates=TEMPLATES) -> tuple[list[tuple], dict[str, float], float]:
    """([(licence, kind, scale, term: weight over the template's norm)], term: inverse frequency, inverse frequency of foreign terms)."""
    kept = [(name, kind, terms, len(words)) for name, kind, text in templates if (terms := _terms(words := _words(text)))]
    n = len(kept)
    seen = Counter(t for _, _, terms, _ in kept for t in set(terms))
    light = lambda t: LIGHT if all(w in COMMON for w in t.split(" ")) else 1.0
    idf = {t: light(t) * (math.log((n + 1) / (seen[t] + 1)) + 1) for t in sorted({*seen, *COMMON})}
    if len(idf) > TERMS:
        raise ValueError(f"the templates have more than {TERMS} terms")
    out = []
    for name, kind, terms, size in kept:
        bag = {t: (1 + math.log(c)) * idf[t] for t, c in Counter(terms).items()}
        norm = math.sqrt(sum(x * x for x in bag.values()))
        if size > SCALES[-1]:
            raise ValueError(f"a template of {size} words is longer than the largest scale")
        out.append((name, kind, next(s for s in SCALES if s >= size), {t: x / norm for t, x in bag.items()}))
    return out, idf, math.log(n + 1) + 1


def word_masses(weights: dict[str, float]) -> dict[str, float]:
    """Squared weight of a template by word; a pair counts half for either of its words, so the words of a window bound what its terms may share."""
    out: dict[str, float] = {}
    for term, w in weights.items():
        for word in (parts := term.split(" ")):
            out[word] = out.get(word, 0.0) + w * w / len(parts)
    return out


def anchors(weights: dict[str, float]) -> list[str]:
    """Words of which every window that reaches the least cosine has one: what is left of the template without them weighs too little."""
    left, out = dict(weights), []
    while sum(w * w for w in left.values()) >= LEAST_COSINE**2 - 1e-9:
        gain: dict[str, float] = {}
        for term, w in left.items():
            for word in set(term.split(" ")):
                gain[word] = gain.get(word, 0.0) + w * w
        best = min(gain, key=lambda x: (x in COMMON, -round(gain[x], 12), -len(x), x))
        out.append(best)
        left = {t: w for t, w in left.items() if best not in t.split(" ")}
    return out


def text_words(text: Column) -> Column:
    """Lower-case runs of letters and digits."""
    return F.filter(F.split(F.regexp_replace(F.lower(text), "[^a-z0-9]+", " "), " "), lambda w: w != "")


def able_words(words: Column, templates=TEMPLATES) -> Column:
    """The words of a text if they can hold any template at all, else null; by anchors first, then by what the text's words weigh in each template, with all common words taken for granted."""
    weights = template_weights(templates)[0]
    masses = [word_masses(own) for *_, own in weights]
    keys = sorted({w for *_, own in weights for w in anchors(own)})
    known = sorted({w for own in masses for w in own if w not in COMMON})
    rows = F.array(*(F.struct(F.lit(sum(m for w, m in own.items() if w in COMMON)).alias("given"), F.array(*(F.struct(F.lit(w).alias("word"), F.lit(m).alias("mass")) for w, m in own.items() if w not in COMMON)).alias("words")) for own in masses))
    gated = F.filter(F.array(words), lambda w: F.exists(w, lambda x: x.isin(*keys)))
    met = F.transform(gated, lambda w: F.struct(w.alias("words"), F.array_distinct(F.filter(w, lambda x: x.isin(*known))).alias("hits")))

    def holds(x: Column) -> Column:
        weigh = lambda t: F.aggregate(F.filter(t["words"], lambda w: F.array_contains(x["hits"], w["word"])), t["given"], lambda a, w: a + w["mass"])
        return F.exists(rows, lambda t: weigh(t) >= LEAST_COSINE**2 - 1e-9)

    return F.get(F.filter(met, holds), F.lit(0))["words"]


def window_scores(texts: DataFrame, templates=TEMPLATES) -> DataFrame:
    """(key, at, size, licence, kind, cosine, n_words): every window with its best template, if that is near enough; ``texts`` has (key, words)."""
    spark = texts.sparkSession
    weights, idf, foreign = template_weights(templates)
    known = F.broadcast(spark.createDataFrame([(w, k, scale, step_of(scale), m) for k, (_, _, scale, own) in enumerate(weights) for w, m in word_masses(own).items()], "word string, template int, scale int, step int, mass double"))
    least = LEAST_COSINE**2 - 1e-9
    # Which templates a text may hold at all, by its distinct words.
    present = texts.select("key", F.explode(F.array_distinct("words")).alias("word")).join(known, "word")
    able = stage_table(spark, present.groupBy("key", "template").agg(F.sum("mass").alias("mass")).where(F.col("mass") >= least).select("key", "template"), "able")
    # Which windows: the words of such templates, each in all windows that cover it.
    spots = texts.select("key", F.posexplode("words").alias("pos", "word")).join(known, "word").join(if_few(able), ["key", "template"])
    low = F.ceil(F.greatest(F.col("pos") - F.col("scale") + 1, F.lit(0)) / F.col("step")).cast("int") * F.col("step")
    high = F.floor(F.col("pos") / F.col("step")).cast("int") * F.col("step")
    covering = spots.select("key", "template", "scale", "word", "mass", F.explode(F.sequence(low, high, F.col("step"))).alias("at")).distinct()
    windows = stage_table(spark, covering.groupBy("key", "template", "scale", "at").agg(F.sum("mass").alias("mass")).where(F.col("mass") >= least).select("key", "scale", "at").distinct(), "windows")
    cut = texts.join(if_few(windows), "key").select("key", "at", "scale", F.size("words").alias("n_words"), F.slice("words", F.col("at") + 1, F.col("scale")).alias("w"))
    pairs = F.zip_with(F.slice("w", 1, F.greatest(F.size("w") - 1, F.lit(0))), F.slice("w", 2, F.size("w")), lambda a, b: F.concat_ws(" ", a, b))
    terms = cut.select("key", "at", "scale", "n_words", F.explode(F.concat("w", pairs)).alias("term"))
    counted = terms.groupBy("key", "at", "scale", "term").agg(F.count("*").alias("tf"), F.max("n_words").alias("n_words"))
    frequency = F.broadcast(spark.createDataFrame(list(idf.items()), "term string, idf double"))
    products = F.broadcast(spark.createDataFrame([(t, k, scale, name, kind, w) for k, (name, kind, scale, own) in enumerate(weights) for t, w in own.items()], "term string, template int, scale int, licence string, kind string, w double"))
    weighted = counted.join(frequency, "term", "left").withColumn("x", (1 + F.log("tf")) * F.coalesce("idf", F.lit(foreign)))
    dots = weighted.join(products, ["term", "scale"]).groupBy("key", "at", "scale", "template", "licence", "kind").agg(F.sum(F.col("x") * F.col("w")).alias("dot"))
    norms = weighted.groupBy("key", "at", "scale").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"), F.max("n_words").alias("n_words"))
    scored = dots.join(norms, ["key", "at", "scale"]).withColumn("cosine", F.round(F.col("dot") / F.col("norm"), 9)).withColumn("size", F.least(F.col("scale"), F.col("n_words") - F.col("at")))
    return scored.where(F.col("cosine") >= F.when(F.col("kind") == "tag", F.lit(EXACT)).otherwise(F.lit(LEAST_COSINE))).select("key", "at", "size", "licence", "kind", "cosine", "n_words")


def text_scores(texts: DataFrame, templates=TEMPLATES) -> DataFrame:
    """(key, licence, cosine, whole): each text's best licence, and whether the text is a licence; ``texts`` has (key, words)."""
    matched = window_scores(texts, templates)
    opens = (F.col("kind") == "title") & (F.col("at") <= TITLE_WITHIN)
    best = matched.groupBy("key").agg(F.min(F.struct((-F.col("cosine")).alias("less"), "licence")).alias("b"), F.max(opens | ((F.col("kind") != "tag") & (F.col("size") >= LICENCE_FILE * F.col("n_words")))).alias("whole"))
    return best.select("key", F.col("b.licence").alias("licence"), (-F.col("b.less")).alias("cosine"), "whole")


def parent(path: Column) -> Column:
    """The directory of a path; '' is the root."""
    return F.when(path.contains("/"), F.regexp_extract(path, "(?s)^(.*)/[^/]*$", 1)).when(path.isNotNull(), F.lit(""))


def upward(directory: Column) -> Column:
    """A directory and all directories above it, nearest first, the root last."""
    parts = F.split(directory, "/")
    above = F.transform(F.sequence(F.size(parts), F.lit(1), F.lit(-1)), lambda k: F.array_join(F.slice(parts, F.lit(1), k), "/"))
    return F.when(directory == "", F.array(F.lit(""))).otherwise(F.concat(above, F.array(F.lit(""))))


def scan_licences(files: DataFrame, templates=TEMPLATES) -> DataFrame:
    """(file, path, licence, cosine, origin, directory): origin is own, inherited or none; ``files`` has (file, path, text)."""
    spark = files.sparkSession
    # The words of a text stay with it only if it may hold a template; the others are never looked at again.
    gated = files.select("file", "path", "text", able_words(text_words(F.col("text")), templates).alias("words"))
    keyed = gated.select("file", "path", "words", F.when(F.col("words").isNotNull(), F.unhex(F.md5(F.concat_ws("\n", F.to_json(F.struct("file", "path")), "text")))).alias("key"))
    rows = stage_table(spark, keyed, "files")
    asked = rows.where("key is not null")
    # Equal rows are scored once; where there are none, no text moves.
    twice = stage_table(spark, asked.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key"), "twice")
    texts = asked.select("key", "words")
    if not twice.isEmpty():
        texts = texts.join(if_few(twice), "key", "left_anti").union(texts.join(if_few(twice), "key", "left_semi").dropDuplicates(["key"]))
    scored = stage_table(spark, text_scores(texts, templates), "licences")
    nothing = rows.where("key is null").select("file", "path", F.lit(None).cast("string").alias("licence"), F.lit(None).cast("double").alias("cosine"), F.lit(None).cast("boolean").alias("whole"))
    own = asked.join(scored, "key", "left").select("file", "path", "licence", "cosine", "whole").union(nothing).withColumn("home", parent(F.col("path")))
    deciding = own.where(F.col("licence").isNotNull() & F.col("home").isNotNull()).where(F.col("whole") | F.regexp_extract("path", "([^/]*)$", 1).rlike(LICENCE_NAME))
    given = deciding.groupBy(F.col("home").alias("directory")).agg(F.min(F.struct((-F.col("cosine")).alias("less"), "licence")).alias("d"))
    given = stage_table(spark, given.select("directory", F.col("d.licence").alias("given"), (-F.col("d.less")).alias("given_cosine")), "directories")
    # Directories, not files, look for their nearest ancestor: one row for each directory that holds files without a licence.
    bare = own.where("licence is null and home is not null").select("home").distinct()
    climbing = bare.select("home", F.pmod(F.xxhash64("home"), F.lit(SALTS)).cast("int").alias("salt"), F.posexplode(upward(F.col("home"))).alias("up", "directory"))
    salted = given.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    nearest = climbing.join(salted, ["directory", "salt"]).groupBy("home").agg(F.min(F.struct("up", "directory", "given", "given_cosine")).alias("n"))
    found = own.join(nearest, "home", "left")
    inherited = F.col("licence").isNull() & F.col("n").isNotNull()
    return found.select("file", "path", F.when(inherited, F.col("n.given")).otherwise(F.col("licence")).alias("licence"), F.when(inherited, F.col("n.given_cosine")).otherwise(F.col("cosine")).alias("cosine"), F.when(F.col("licence").isNotNull(), "own").when(inherited, "inherited").otherwise("none").alias("origin"), F.when(inherited, F.col("n.directory")).alias("directory"))


def document_path(source: Column, doc_id: Column) -> Column:
    """``documents`` as a file tree: the source, then directories of a thousand and of ten ids."""
    return F.concat_ws("/", F.coalesce(source, F.lit("unknown")), F.floor(doc_id / 1000).cast("string"), F.floor(doc_id / 10).cast("string"), F.concat(F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(".txt")))


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence of every whole text of ``documents``, own or inherited."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("file"), document_path(F.col("source"), F.col("doc_id")).alias("path"), "text")
    return scan_licences(docs).select(F.col("file").alias("doc_id"), "path", "licence", F.round("cosine", 6).alias("cosine"), "origin")


def oracle_sql() -> str:
    """The same in DuckDB SQL, with every window of every text that has a word of a template's anchors scored outright."""
    weights, idf, foreign = template_weights()
    keys = ", ".join(f"'{w}'" for w in sorted({w for _, _, _, own in weights for w in anchors(own)}))
    idf_rows = ", ".join(f"('{t}', {v!r}::DOUBLE)" for t, v in idf.items())
    w_rows = ", ".join(f"('{t}', {k}, {scale}, '{name}', '{kind}', {w!r}::DOUBLE)" for k, (name, kind, scale, own) in enumerate(weights) for t, w in own.items())
    scales = ", ".join(f"({s}, {step_of(s)})" for s in sorted({scale for _, _, scale, _ in weights}))
    words = "list_filter(string_split(regexp_replace(lower(text), '[^a-z0-9]+', ' ', 'g'), ' '), lambda x: x <> '')"
    return f"""
WITH files AS (SELECT doc_id AS file, concat_ws('/', coalesce(source, 'unknown'), CAST(CAST(floor(doc_id / 1000.0) AS BIGINT) AS VARCHAR), CAST(CAST(floor(doc_id / 10.0) AS BIGINT) AS VARCHAR), coalesce(CAST(doc_id AS VARCHAR), 'null') || '.txt') AS path, {words} AS words FROM documents),
idf(term, idf) AS (VALUES {idf_rows}),
wt(term, template, scale, licence, kind, w) AS (VALUES {w_rows}),
scales(scale, step) AS (VALUES {scales}),
asked AS (SELECT file, words, len(words) AS n_words FROM files WHERE list_has_any(words, [{keys}])),
cut AS (SELECT file, n_words, scale, a AS ws, words[a + 1:least(a + scale, n_words)] AS w FROM (SELECT *, unnest(range(0, n_words, step)) AS a FROM asked, scales)),
terms AS (SELECT file, n_words, scale, ws, len(w) AS size, unnest(list_concat(w, list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]))) AS term FROM cut),
counted AS (SELECT file, scale, ws, term, count(*) AS tf, max(size) AS size, max(n_words) AS n_words FROM terms GROUP BY ALL),
weighted AS (SELECT c.*, (1 + ln(tf)) * coalesce(idf, {foreign!r}::DOUBLE) AS x FROM counted c LEFT JOIN idf USING (term)),
dots AS (SELECT file, scale, ws, template, licence, kind, sum(x * w) AS dot FROM weighted JOIN wt USING (term, scale) GROUP BY ALL),
norms AS (SELECT file, scale, ws, sqrt(sum(x * x)) AS norm, max(size) AS size, max(n_words) AS n_words FROM weighted GROUP BY ALL),
scored AS (SELECT file, ws, size, n_words, licence, kind, round(dot / norm, 9) AS cosine FROM dots JOIN norms USING (file, scale, ws)),
matched AS (SELECT * FROM scored WHERE cosine >= CASE WHEN kind = 'tag' THEN {EXACT} ELSE {LEAST_COSINE} END),
per_file AS (SELECT file, bool_or((kind = 'title' AND ws <= {TITLE_WITHIN}) OR (kind <> 'tag' AND size >= {LICENCE_FILE} * n_words)) AS entire FROM matched GROUP BY file),
best AS (SELECT file, licence, cosine FROM (SELECT *, row_number() OVER (PARTITION BY file ORDER BY cosine DESC, licence) AS q FROM matched) WHERE q = 1),
own AS (SELECT f.file, f.path, regexp_extract(f.path, '^(.*)/[^/]*$', 1) AS home, b.licence, b.cosine, p.entire FROM files f LEFT JOIN best b USING (file) LEFT JOIN per_file p USING (file)),
deciding AS (SELECT home AS directory, licence AS given, cosine AS given_cosine FROM (SELECT *, row_number() OVER (PARTITION BY home ORDER BY cosine DESC, licence) AS q FROM own WHERE licence IS NOT NULL AND (entire OR regexp_matches(regexp_extract(path, '([^/]*)$', 1), '{LICENCE_NAME}'))) WHERE q = 1),
found AS (SELECT o.*, d.given, d.given_cosine, row_number() OVER (PARTITION BY o.file, o.path ORDER BY len(d.directory) DESC NULLS LAST) AS q FROM own o LEFT JOIN deciding d ON o.licence IS NULL AND (d.directory = '' OR d.directory = o.home OR starts_with(o.home, d.directory || '/')))
SELECT file AS doc_id, path, coalesce(licence, given) AS licence, round(coalesce(cosine, given_cosine), 6) AS cosine, CASE WHEN licence IS NOT NULL THEN 'own' WHEN given IS NOT NULL THEN 'inherited' ELSE 'none' END AS origin FROM found WHERE q = 1"""
