"""Licence scans: sparse TF-IDF cosine of headers and licence files to templates, then inheritance down the tree."""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import col, cut, fresh, read

# Names of licences and the notice that announces each.
NOTICES = {
    "Apache-2.0": "licensed under the apache license version 2.0",
    "BSD-3-Clause": "redistribution and use in source and binary forms under the bsd 3-clause license",
    "CC-BY-4.0": "licensed under cc by 4.0 creative commons attribution",
    "CC-BY-NC-4.0": "licensed under cc by-nc 4.0",
    "GPL-2.0": "this work is licensed under the gnu general public license version 2",
    "GPL-3.0": "this work is licensed under the gnu general public license version 3",
    "LGPL-2.1": "licensed under the gnu lesser general public license version 2.1",
    "LGPL-3.0": "licensed under the gnu lesser general public license version 3",
    "MIT": "released under the mit license",
    "MPL-2.0": "subject to the terms of the mozilla public license v. 2.0",
}

# Titles of licence files, headers of source files and a paragraph that tells a licence from its kin.
BODIES = {
    "Apache-2.0": [
        "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at',
        'Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. '
        "See the License for the specific language governing permissions and limitations under the License.",
    ],
    "BSD-3-Clause": [
        "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ],
    "CC-BY-4.0": [
        "This work is licensed under the Creative Commons Attribution 4.0 International License. To view a copy of this license, visit http://creativecommons.org/licenses/by/4.0/",
    ],
    "CC-BY-NC-4.0": [
        "This work is licensed under the Creative Commons Attribution-NonCommercial 4.0 International License. To view a copy of this license, visit http://creativecommons.org/licenses/by-nc/4.0/",
    ],
    "GPL-2.0": [
        "GNU GENERAL PUBLIC LICENSE Version 2, June 1991",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; "
        "either version 2 of the License, or (at your option) any later version.",
    ],
    "GPL-3.0": [
        "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, "
        "either version 3 of the License, or (at your option) any later version.",
    ],
    "LGPL-2.1": [
        "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999",
        "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; "
        "either version 2.1 of the License, or (at your option) any later version.",
    ],
    "LGPL-3.0": [
        "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007",
        "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, "
        "either version 3 of the License, or (at your option) any later version.",
    ],
    "MIT": [
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, '
        "including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, "
        "subject to the following conditions:",
    ],
    "MPL-2.0": [
        "Mozilla Public License Version 2.0",
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    ],
}


def tags(name: str) -> list[str]:
    """Identifier lines of a licence; those of the GPL family also say whether later versions apply."""
    forms = [name, *[f"{name}-{x}" for x in ("only", "or-later") if "GPL" in name]]
    return [f"SPDX-License-Identifier: {f}" for f in forms]


#: Each line of a text is a template of its own.
TEMPLATES = {name: "\n".join([notice, *tags(name), *BODIES[name]]) for name, notice in NOTICES.items()}
CUE = "(?i)licen[cs]e|copyright|spdx"
#: What lies between two paragraphs: lines without a letter or digit, such as an empty line of a comment.
GAP = "\n[^A-Za-z0-9]*\n"
TERM = "[a-z0-9]+(?:[.-][a-z0-9]+)*"
LICENCE_FILE = "(?i)^(?:licen[cs]e|copying|notice)(?:\\..*)?$"
LEAST_COSINE = 0.6


def postings(templates: dict[str, str]) -> tuple[list[tuple[str, str, int, float]], dict[str, float], float]:
    """(term, licence, number of the template, weight in a unit vector), idf per term, and idf of a term that no template has."""
    lines = [(name, Counter(re.findall(TERM, line.lower()))) for name, text in templates.items() for line in text.split("\n")]
    df = Counter(t for _, c in lines for t in c)
    idf = {t: math.log((1 + len(lines)) / (1 + n)) + 1 for t, n in df.items()}
    rows = []
    for i, (name, c) in enumerate(lines):
        norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in c.items()))
        rows += [(t, name, i, n * idf[t] / norm) for t, n in sorted(c.items())]
    return rows, idf, math.log(1 + len(lines)) + 1


def scan_headers(df: DataFrame, key: str, text: str, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """(key, licence, score) for rows of unique key that hold a line or paragraph like a template: the best one's best licence.

    Lines with a cue, and paragraphs of several lines with one, are cut into terms and meet the postings of the
    templates by a join on the term; the postings are a constant table of a few hundred rows.
    """
    spark = df.sparkSession
    rows, idf, unknown = postings(templates)
    weights = F.broadcast(spark.createDataFrame(rows, "term string, licence string, part int, weight double"))
    scale = F.broadcast(spark.createDataFrame(list(idf.items()), "term string, idf double"))
    whole = F.coalesce(col(text), F.lit(""))
    paragraphs = F.filter(F.split(whole, GAP), lambda x: F.contains(x, F.lit("\n")))
    lines = F.filter(F.concat(F.split(whole, "\n"), paragraphs), lambda x: F.rlike(x, F.lit(CUE)))
    cued = df.filter(F.rlike(whole, F.lit(CUE))).select(col(key).alias("k"), F.posexplode(lines).alias("line", "s"))
    counts = cued.select("k", "line", F.explode(F.regexp_extract_all(F.lower("s"), F.lit(f"({TERM})"), F.lit(1))).alias("term")).groupBy("k", "line", "term").agg(F.count(F.lit(1)).alias("n"))
    terms = counts.join(scale, "term", "left").withColumn("w", F.col("n") * F.coalesce("idf", F.lit(unknown)))
    norms = terms.groupBy("k", "line").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    dots = terms.join(weights, "term").groupBy("k", "line", "licence", "part").agg(F.sum(F.col("w") * F.col("weight")).alias("dot"))
    scored = dots.join(norms, ["k", "line"]).select("k", "licence", F.round(F.col("dot") / F.col("norm"), 6).alias("score")).filter(F.col("score") >= LEAST_COSINE)
    best = scored.groupBy("k").agg(F.min(F.struct((-F.col("score")).alias("s"), "licence")).alias("b"))
    return best.select(F.col("k").alias(key), F.col("b.licence").alias("licence"), (-F.col("b.s")).alias("score"))


def _parent(path: Column) -> Column:
    return F.when(F.contains(path, F.lit("/")), F.regexp_replace(path, "/[^/]*$", "")).otherwise("")


def scan_tree(df: DataFrame, path: str, text: str, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """Per row of df its columns and own_licence, own_score, licence, via ('header', 'directory' or null).

    A file with a line or paragraph like a template has that licence. Others inherit from the nearest directory above them that
    holds a licence file (by name) with a licence; of several, the most frequent, then the first by name. A null
    path lies in the root directory. Null and empty texts have no licence of their own. Repeated rows each stay; an empty
    table stays empty. Where df has a column of such a name, the new one ends in an underscore.
    """
    row, folder = fresh(df, "_row", "_folder")
    given = fresh(df.drop(text), "own_licence", "own_score", "licence", "via")
    p = F.coalesce(col(path), F.lit(""))
    placed = df.withColumn(row, F.monotonically_increasing_id()).withColumn(folder, _parent(p))
    cues = cut(placed.filter(F.rlike(F.coalesce(col(text), F.lit("")), F.lit(CUE))).select(row, col(path).alias("path"), F.col(folder).alias("folder"), col(text).alias("text")))
    found = cut(scan_headers(cues, row, "text", templates))
    files = cues.filter(F.rlike(F.regexp_replace(F.coalesce("path", F.lit("")), "^.*/", ""), F.lit(LICENCE_FILE))).join(found, row)
    by_folder = files.groupBy("folder", "licence").agg(F.count(F.lit(1)).alias("n")).groupBy("folder").agg(F.min(F.struct((-F.col("n")).alias("n"), "licence"))["licence"].alias("given"))
    steps = F.split("folder", "/")
    above = F.transform(F.sequence(F.lit(0), F.when(F.col("folder") == "", 0).otherwise(F.size(steps))), lambda i: F.array_join(F.slice(steps, 1, i), "/"))
    ways = placed.select(F.col(folder).alias("folder")).distinct().select("folder", F.posexplode(above).alias("depth", "above"))
    inherited = ways.join(by_folder.withColumnRenamed("folder", "above"), "above").groupBy("folder").agg(F.max(F.struct("depth", "given"))["given"].alias("inherited"))
    r2, f2, inherited_name, *own_names = fresh(placed, "_r2", "_f2", "_inherited", "_own_licence", "_own_score")
    own = found.select(F.col(row).alias(r2), F.col("licence").alias(own_names[0]), F.col("score").alias(own_names[1]))
    slim = placed.drop(text).join(own, F.col(row) == F.col(r2), "left").join(inherited.select(F.col("folder").alias(f2), F.col("inherited").alias(inherited_name)), F.col(folder) == F.col(f2), "left")
    via = F.when(F.col(own_names[0]).isNotNull(), "header").when(F.col(inherited_name).isNotNull(), "directory")
    keep = [col(c) for c in df.columns if c != text]
    found_here, score = own_names
    return slim.select(*keep, F.col(found_here).alias(given[0]), F.col(score).alias(given[1]), F.coalesce(found_here, inherited_name).alias(given[2]), via.alias(given[3]))


def op6_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents as a tree source/lang/file: short ones with a licence line are the licence files of their folder."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang", "n_chars")
    short = (F.col("n_chars") < 600) & F.rlike("text", F.lit("(?i)licen[cs]ed? "))
    name = F.when(short, F.concat(F.lit("LICENSE."), F.col("doc_id").cast("string"))).otherwise(F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    tree = docs.select("doc_id", F.concat_ws("/", "source", "lang", name).alias("path"), "text")
    return scan_tree(tree, "path", "text")


def _oracle() -> str:
    rows, idf, unknown = postings(TEMPLATES)
    weights = ", ".join(f"('{t}', '{n}', {i}, {w!r}::DOUBLE)" for t, n, i, w in rows)
    scale = ", ".join(f"('{t}', {w!r}::DOUBLE)" for t, w in idf.items())
    return f"""
WITH weights(term, licence, part, weight) AS (VALUES {weights}), scale(term, idf) AS (VALUES {scale}),
tree AS (
  SELECT doc_id, coalesce(text, '') AS text, source || '/' || lang AS folder,
    CASE WHEN coalesce(n_chars < 600 AND regexp_matches(text, '(?i)licen[cs]ed? '), false) THEN 'LICENSE.' || doc_id ELSE doc_id || '.txt' END AS name
  FROM documents),
units AS (SELECT doc_id, list_concat(string_split(text, chr(10)), list_filter(string_split_regex(text, '{GAP}'), lambda x: contains(x, chr(10)))) AS u FROM tree WHERE regexp_matches(text, '{CUE}')),
lines AS (SELECT doc_id, unnest(u) AS s, generate_subscripts(u, 1) AS line FROM units),
terms AS (SELECT doc_id, line, unnest(regexp_extract_all(lower(s), '{TERM}')) AS term FROM lines WHERE regexp_matches(s, '{CUE}')),
counted AS (SELECT doc_id, line, term, count(*) AS n FROM terms GROUP BY ALL),
weighed AS (SELECT c.doc_id, c.line, c.term, c.n * coalesce(s.idf, {unknown!r}) AS w FROM counted c LEFT JOIN scale s USING (term)),
norms AS (SELECT doc_id, line, sqrt(sum(w * w)) AS norm FROM weighed GROUP BY ALL),
dots AS (SELECT doc_id, line, licence, part, sum(w * weight) AS dot FROM weighed JOIN weights USING (term) GROUP BY ALL),
scored AS (SELECT doc_id, licence, round(dot / norm, 6) AS score FROM dots JOIN norms USING (doc_id, line)),
own AS (SELECT doc_id, licence AS own_licence, score AS own_score FROM scored WHERE score >= {LEAST_COSINE} QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY score DESC, licence) = 1),
given AS (
  SELECT folder, own_licence AS given FROM (SELECT folder, own_licence, count(*) AS n FROM tree JOIN own USING (doc_id) WHERE name LIKE 'LICENSE.%' GROUP BY ALL)
  QUALIFY row_number() OVER (PARTITION BY folder ORDER BY n DESC, own_licence) = 1)
SELECT doc_id, folder || '/' || name AS path, own_licence, own_score, coalesce(own_licence, given) AS licence,
  CASE WHEN own_licence IS NOT NULL THEN 'header' WHEN given IS NOT NULL THEN 'directory' END AS via
FROM tree LEFT JOIN own USING (doc_id) LEFT JOIN given USING (folder)
"""


ORACLE = _oracle()
