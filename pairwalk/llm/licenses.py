"""Licence scans: sparse TF-IDF cosine of headers and licence files to templates, then inheritance from the nearest ancestor directory; DataFrame functions only.

Templates are usual notices and short licences as a whole. A text's candidates are every one of its lines, every block of up to ``LINES`` following lines
that have words (``WORDS`` at most in all), so that wrapped headers count, and, for files named as licence files, the
whole text. Each candidate's term counts, stop words left out, are weighed by
the inverse document frequency over the templates (a term of none weighs most) and compared
with every template by cosine; the best template at ``least`` or above is the candidate's licence,
and the best candidate is the text's (ties: template name).

Nothing is left out by guess: a vector without a template's terms of most weight cannot reach
``least``. So texts with none of the terms that make up 1 - ``least`` squared of each template's squared
weights, and then lines, blocks and texts whose terms hold under ``least`` squared of every template's, are not weighed.

A file without a licence of its own takes that of the licence file in its own or
the nearest higher directory that has one (ties: the smallest doc_id). Null or empty texts have no lines of their own and can inherit; a null path has no ancestors.
Repeated rows get equal results, rows of one id with different texts their own. Extra columns are
left out. An empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of, written

# Usual notices and short texts of public licences.
TEMPLATES = {
    "AGPL-3.0": ["This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."],
    "Apache-2.0": [
        "Licensed under the Apache License, Version 2.0",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
        "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ],
    "BSD-2-Clause": ["Licensed under the BSD 2-Clause License"],
    "BSD-3-Clause": [
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "Licensed under the BSD 3-Clause License",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"],
    "GPL-3.0": [
        "This work is licensed under the GNU General Public License, version 3",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
        "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    ],
    "ISC": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."],
    "MIT": [
        "Released under the MIT License",
        "Licensed under the MIT License",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/"],
    "Proprietary": ["All rights reserved", "Copyright all rights reserved, no license is granted"],
    "Unlicense": ["This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means."],
    "Zlib": ["This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions"],
}
STOP = "a an and any are as at be but by can do for from if in is it may no not of on or so such that the this to under was where which will with you your".split()
#: Words of much other text, which decide last whether a text is looked at; results do not hang on them.
COMMON = "1 2 3 2.0 4.0 all one free other more work use version released into even law means must required list later including event language source files general".split()
TOKEN = r"[a-z0-9]+(?:\.[a-z0-9]+)*"
LEAST = 0.6
LINES, WORDS = 8, 60  # of a block


def _tokens(text: str) -> list[str]:
    return [t for t in re.findall(TOKEN, text.lower()) if t not in STOP]


def weights() -> tuple[list[tuple[str, str, float]], dict[str, float], float]:
    """Unit vectors of the templates as (template, term, weight), the terms' inverse frequencies, and that of unknown terms."""
    texts = [(f"{name}#{i}", _tokens(t)) for name, found in TEMPLATES.items() for i, t in enumerate(found)]
    df = Counter(term for _, tokens in texts for term in set(tokens))
    idf = {t: round(math.log((1 + len(texts)) / (1 + n)) + 1, 9) for t, n in df.items()}
    rows = []
    for name, tokens in texts:
        vector = {t: n * idf[t] for t, n in Counter(tokens).items()}
        norm = math.sqrt(sum(w * w for w in vector.values()))
        rows += [(name, t, round(w / norm, 9)) for t, w in sorted(vector.items())]
    return rows, idf, round(math.log(1 + len(texts)) + 1, 9)


def _by_template(vectors: list[tuple[str, str, float]]) -> list[list[tuple[float, str]]]:
    """Each template's (squared weight, term), the largest first."""
    found: dict[str, list] = {}
    for name, t, w in vectors:
        found.setdefault(name, []).append((w * w, t))
    return [sorted(f, key=lambda x: (-x[0], x[1])) for f in found.values()]


def needed_terms(vectors: list[tuple[str, str, float]], least: float) -> list[str]:
    """Terms of which every vector that reaches ``least`` holds one: without them no template has ``least`` squared of its squared weights left."""
    out: set[str] = set()
    for of in _by_template(vectors):
        left = sum(w for w, _ in of)
        for w, t in sorted(of, key=lambda x: x[1] in COMMON):
            if left < least * least - 1e-6:
                break
            out.add(t)
            left -= w
    return sorted(out)


def _possible(terms: Column, vectors: list[tuple[str, str, float]], least: float) -> Column:
    """Whether distinct terms can reach ``least``: no vector without other terms is nearer than the root of its terms' squared weights."""
    bar = least * least - 1e-6

    def adding(squares: Column):
        return lambda x, t: x + squares[t]

    def reach(held: Column) -> Column:
        enough = F.lit(False)
        for of in _by_template(vectors):
            total, n = 0.0, 0
            for w, _ in of:
                if total >= bar:
                    break
                total, n = total + w, n + 1
            names = F.array(*[F.lit(t) for _, t in of])
            weight = F.aggregate(F.array_intersect(held, names), F.lit(0.0), adding(F.map_from_arrays(names, F.array(*[F.lit(w) for w, _ in of]))))
            enough = enough | ((F.size(F.array_intersect(held, names)) >= n) & (weight >= bar))
        return enough

    return F.exists(F.array(terms), reach)  # so that the terms are found once


def _terms(text: Column) -> Column:
    return F.filter(F.regexp_extract_all(F.lower(text), F.lit(TOKEN), 0), lambda t: ~t.isin(STOP))


def candidates(files: DataFrame, vectors: list[tuple[str, str, float]], least: float = LEAST) -> DataFrame:
    """(row, at, terms) of lines, blocks and whole licence files that can reach ``least``, from (row, text, is_license_file)."""
    vocabulary = F.array(*[F.lit(t) for t in sorted({t for _, t, _ in vectors})])
    can = lambda terms: _possible(F.array_intersect(terms, vocabulary), vectors, least)
    word = "(?<![a-z0-9])(?:" + "|".join(re.escape(t) for t in needed_terms(vectors, least)) + ")(?![a-z0-9])"
    able = files.filter(F.lower("text").rlike(word)).filter(can(_terms(F.col("text"))))
    able = written(able.select("row", "is_license_file", F.filter(F.transform(F.split("text", "\n"), _terms), lambda x: F.size(x) > 0).alias("lines")), "license-lines")
    # a first line without a template's term only takes from the block's score
    starts = able.select("row", F.posexplode(F.transform("lines", lambda _, i: F.slice(F.col("lines"), i + 1, LINES))).alias("at", "near")).filter(F.arrays_overlap(F.col("near")[0], vocabulary))
    starts = starts.filter(can(F.flatten("near")))
    ends = starts.select("row", "at", "near", F.explode(F.sequence(F.lit(1), F.size("near"))).alias("n"))
    blocks = ends.select("row", F.concat_ws("+", "at", "n").alias("at"), "n", F.flatten(F.slice("near", F.lit(1), F.col("n"))).alias("terms")).filter((F.col("n") == 1) | (F.size("terms") <= WORDS))
    whole = able.filter("is_license_file").select("row", F.lit("whole").alias("at"), F.flatten("lines").alias("terms"))
    return blocks.filter(can(F.col("terms"))).drop("n").unionByName(whole)


def own_licenses(files: DataFrame, least: float = LEAST) -> DataFrame:
    """(row, license, score) of rows with a licence line, block or text, from (row, text, is_license_file)."""
    spark = files.sparkSession
    rows, idf, unknown = weights()
    vectors = spark.createDataFrame([(name, t, w) for name, t, w in rows], "template string, term string, weight double")
    known = spark.createDataFrame(list(idf.items()), "term string, idf double")
    terms = candidates(files, rows, least).select("row", "at", F.explode("terms").alias("term")).groupBy("row", "at", "term").agg(F.count("*").alias("n"))
    terms = terms.join(F.broadcast(known), "term", "left").select("row", "at", "term", (F.col("n") * F.coalesce("idf", F.lit(unknown))).alias("x"))
    terms = written(terms, "license-terms")
    parts = terms.join(F.broadcast(vectors), "term").select("row", "at", "template", (F.col("x") * F.col("weight")).alias("dot"))
    length = terms.groupBy("row", "at").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("length"))
    scored = parts.groupBy("row", "at", "template").agg(F.sum("dot").alias("dot")).join(length, ["row", "at"])
    best = scored.select("row", F.substring_index("template", "#", 1).alias("license"), F.round(F.col("dot") / F.col("length") + 1e-9, 6).alias("score")).filter(F.col("score") >= least)
    return best.groupBy("row").agg(F.min(F.struct((-F.col("score")).alias("s"), "license")).alias("b")).select("row", F.col("b.license").alias("license"), (-F.col("b.s")).alias("score"))


def _ancestors(directory: Column) -> Column:
    """All ancestors of a directory, itself included, as (depth, path)."""
    parts = F.split(directory, "/")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.struct(i.alias("depth"), F.array_join(F.slice(parts, 1, i), "/").alias("directory")))


def license_scan(files: DataFrame, least: float = LEAST) -> DataFrame:
    """doc_id, path, license, score, origin (own, inherited or none) and from_doc of every row of (doc_id, path, text, is_license_file)."""
    rows = files.select("doc_id", "path", F.coalesce("is_license_file", F.lit(False)).alias("is_license_file"), F.unhex(F.md5(F.concat_ws("\n", "doc_id", "path", "text"))).alias("row"), text_of().alias("text"))
    own = own_licenses(rows.select("row", "text", "is_license_file"), least)
    slim = rows.select("doc_id", "path", "is_license_file", "row", F.regexp_replace("path", "/?[^/]*$", "").alias("directory"))
    known = slim.join(own, "row", "left")
    given = known.filter(F.col("is_license_file") & F.col("license").isNotNull()).groupBy("directory").agg(F.min(F.struct("doc_id", "license", "score")).alias("given"))
    wanted = slim.select("directory").filter(F.col("directory").isNotNull()).distinct().select("directory", F.explode(_ancestors(F.col("directory"))).alias("above"))
    near = wanted.join(given.withColumnRenamed("directory", "at"), F.col("above.directory") == F.col("at")).groupBy("directory").agg(F.max(F.struct("above.depth", "given")).alias("n")).select("directory", "n.given")
    out = known.join(near, "directory", "left")
    has = F.col("license").isNotNull()
    return out.select(
        "doc_id",
        "path",
        F.coalesce("license", "given.license").alias("license"),
        F.coalesce("score", "given.score").alias("score"),
        F.when(has, "own").when(F.col("given").isNotNull(), "inherited").otherwise("none").alias("origin"),
        F.when(has, F.col("doc_id")).otherwise(F.col("given.doc_id")).alias("from_doc"),
    )


def documents_as_files(docs: DataFrame) -> DataFrame:
    """Documents as files of directories by source and by thousands and hundreds of ids; ids divisible by 50 are named as licence files."""
    hundred, thousand = F.expr("doc_id div 100"), F.expr("doc_id div 1000")
    named = (F.col("doc_id") % 50 == 0) & F.col("doc_id").isNotNull()
    directory = F.when((F.col("doc_id") % 1000 == 0), F.concat_ws("/", "source", thousand)).otherwise(F.concat_ws("/", "source", thousand, hundred))
    return docs.select("doc_id", F.concat(directory, F.when(named, F.concat(F.lit("/LICENSE."), "doc_id")).otherwise(F.concat(F.lit("/"), "doc_id"))).alias("path"), named.alias("is_license_file"), "text")


def oracle(least: float = LEAST) -> str:
    """The same rows in SQL, with every line, block and licence file weighed of texts that hold a needed term."""
    rows, idf, unknown = weights()
    word = "(^|[^a-z0-9])(" + "|".join(re.escape(t) for t in needed_terms(rows, least)) + ")([^a-z0-9]|$)"
    stop = "[" + ", ".join(f"'{t}'" for t in STOP) + "]"
    return f"""
WITH vectors(template, term, weight) AS (VALUES {", ".join(f"('{n}', '{t}', {w!r}::DOUBLE)" for n, t, w in rows)}),
known(term, idf) AS (VALUES {", ".join(f"('{t}', {w!r}::DOUBLE)" for t, w in idf.items())}),
files AS (SELECT doc_id, coalesce(text, '') AS text, doc_id % 50 = 0 AS named,
  concat_ws('/', source, (doc_id // 1000)::VARCHAR) || CASE WHEN doc_id % 1000 = 0 THEN '' ELSE '/' || (doc_id // 100)::VARCHAR END AS directory FROM documents),
lines AS (SELECT doc_id, named, list_filter(list_transform(string_split(lower(text), chr(10)), lambda l: list_filter(regexp_extract_all(l, '{TOKEN}'), lambda t: NOT list_contains({stop}, t))), lambda x: len(x) > 0) AS lines
  FROM files WHERE regexp_matches(lower(text), '{word}')),
starts AS (SELECT doc_id, lines, unnest(range(1, len(lines) + 1)) AS i FROM lines),
blocks AS (SELECT doc_id, i::VARCHAR || '+' || n::VARCHAR AS line, n, flatten(list_slice(lines, i, i + n - 1)) AS terms FROM (SELECT *, unnest(range(1, least({LINES}, len(lines) - i + 1) + 1)) AS n FROM starts)),
terms AS (SELECT doc_id, line, term, count(*) AS n FROM (SELECT doc_id, line, unnest(terms) AS term FROM blocks WHERE n = 1 OR len(terms) <= {WORDS}
  UNION ALL SELECT doc_id, 'whole', unnest(flatten(lines)) FROM lines WHERE named) GROUP BY ALL),
weighed AS (SELECT doc_id, line, t.term, n * coalesce(idf, {unknown!r}::DOUBLE) AS x FROM terms t LEFT JOIN known k ON k.term = t.term),
lengths AS (SELECT doc_id, line, sqrt(sum(x * x)) AS length FROM weighed GROUP BY ALL),
dots AS (SELECT doc_id, line, template, sum(x * weight) AS dot FROM weighed JOIN vectors USING (term) GROUP BY ALL),
own AS (SELECT doc_id, split_part(template, '#', 1) AS license, round(dot / length + 1e-9, 6) AS score FROM dots JOIN lengths USING (doc_id, line)
  WHERE round(dot / length + 1e-9, 6) >= {least} QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY round(dot / length + 1e-9, 6) DESC, split_part(template, '#', 1)) = 1),
given AS (SELECT f.directory, f.doc_id, o.license, o.score FROM files f JOIN own o USING (doc_id) WHERE f.named QUALIFY row_number() OVER (PARTITION BY f.directory ORDER BY f.doc_id) = 1),
near AS (SELECT f.doc_id, g.doc_id AS from_doc, g.license, g.score FROM files f JOIN given g ON g.directory = f.directory OR starts_with(f.directory, g.directory || '/')
  QUALIFY row_number() OVER (PARTITION BY f.doc_id ORDER BY length(g.directory) DESC) = 1)
SELECT f.doc_id, f.directory || CASE WHEN f.named THEN '/LICENSE.' ELSE '/' END || f.doc_id::VARCHAR AS path, coalesce(o.license, n.license) AS license, coalesce(o.score, n.score) AS score,
  CASE WHEN o.license IS NOT NULL THEN 'own' WHEN n.license IS NOT NULL THEN 'inherited' ELSE 'none' END AS origin, CASE WHEN o.license IS NOT NULL THEN f.doc_id ELSE n.from_doc END AS from_doc
FROM files f LEFT JOIN own o USING (doc_id) LEFT JOIN near n USING (doc_id)
"""
