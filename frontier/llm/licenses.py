"""Licence scan: sparse TF-IDF cosine to templates, then nearest-ancestor inheritance.

Templates are notice lines, file headers, titles and whole licence texts. A template of n words is compared
with stretches of n words of a file by the cosine of TF-IDF vectors, wherever in the file they stand and however
their lines are wrapped; idf comes from the scanned files. Stretches are those that align a word of the template's
anchors with the same word of the file: the anchors are its heaviest words, so many that by Cauchy and Schwarz no
stretch without one of them can reach the threshold. Files that cannot reach it with any template are passed over
before anything is laid out by position.

Licence files (by name, or files of which a notice is at least half) license their directory; a file
without a notice of its own takes the licence of the nearest directory above it.
DataFrame functions only.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.llm.kit import materialize

#: Identifier of files that reserve all rights.
PROPRIETARY = "LicenseRef-Proprietary"

#: Notice lines and titles as they stand in files, by SPDX identifier.
NOTICES = [
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Apache License Version 2.0, January 2004"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("GPL-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"),
    ("LGPL-2.1", "Licensed under the GNU Lesser General Public License, version 2.1."),
    ("LGPL-2.1", "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999"),
    ("AGPL-3.0", "Licensed under the GNU Affero General Public License, version 3."),
    ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("BSD-3-Clause", "Redistributions of source code must retain the above copyright notice"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted"),
    ("MPL-2.0", "Mozilla Public License Version 2.0"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC0-1.0", "Released into the public domain under CC0 1.0."),
    # no licence at all: such a file inherits none either
    (PROPRIETARY, "All rights reserved."),
]

#: File headers and whole licence texts, without holders and years.
TEXTS = [
    ("MIT", """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"""),
    ("MIT", """Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
SOFTWARE."""),
    ("ISC", """Permission to use, copy, modify, and/or distribute this software for any
purpose with or without fee is hereby granted, provided that the above
copyright notice and this permission notice appear in all copies."""),
    ("Apache-2.0", """Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS,
WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
See the License for the specific language governing permissions and
limitations under the License."""),
    ("Apache-2.0", """Licensed to the Apache Software Foundation (ASF) under one or more
contributor license agreements. See the NOTICE file distributed with
this work for additional information regarding copyright ownership.
The ASF licenses this file to You under the Apache License, Version 2.0"""),
    ("BSD-3-Clause", """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice,
this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice,
this list of conditions and the following disclaimer in the documentation
and/or other materials provided with the distribution.
3. Neither the name of the copyright holder nor the names of its
contributors may be used to endorse or promote products derived from
this software without specific prior written permission."""),
    ("GPL-3.0", """This program is free software: you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation, either version 3 of the License, or
(at your option) any later version."""),
    ("GPL-2.0", """This program is free software; you can redistribute it and/or modify
it under the terms of the GNU General Public License as published by
the Free Software Foundation; either version 2 of the License, or
(at your option) any later version."""),
    ("LGPL-2.1", """This library is free software; you can redistribute it and/or
modify it under the terms of the GNU Lesser General Public
License as published by the Free Software Foundation; either
version 2.1 of the License, or (at your option) any later version."""),
    ("AGPL-3.0", """This program is free software: you can redistribute it and/or modify
it under the terms of the GNU Affero General Public License as
published by the Free Software Foundation, either version 3 of the
License, or (at your option) any later version."""),
    ("MPL-2.0", """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."""),
    ("MPL-2.0", """This Source Code Form is subject to the terms of the Mozilla Public
License, v. 2.0. If a copy of the MPL was not distributed with this
file, You can obtain one at https://mozilla.org/MPL/2.0/."""),
    ("Unlicense", """This is free and unencumbered software released into the public domain.
Anyone is free to copy, modify, publish, use, compile, sell, or
distribute this software, either in source code form or as a compiled
binary, for any purpose, commercial or non-commercial, and by any means."""),
]
IDS = list(dict.fromkeys(licence for licence, _ in NOTICES + TEXTS if licence != PROPRIETARY))
TEMPLATES = [*NOTICES, *TEXTS, *((licence, f"SPDX-License-Identifier: {licence}") for licence in IDS)]
TERM = r"[a-z0-9]+(?:[.+-][a-z0-9]+)*"
LICENCE_NAMES = r"(?i)(^|/)(licen[cs]e|copying|notice|unlicense)[^/]*$"
WORDS = [re.findall(TERM, text.lower()) for _, text in TEMPLATES]
VOCABULARY = sorted({t for words in WORDS for t in words})


def weights(files: int, held: dict[str, int], threshold: float):
    """(idf of each template term, idf of any other, grid, anchors) from the number of files and of those that hold each term.

    grid: (term, template, weight in the unit vector); anchors: (term, template, place in the template).
    """
    idf = {t: math.log((1 + files) / (1 + held.get(t, 0))) + 1 for t in VOCABULARY}
    grid, anchors = [], []
    for k, words in enumerate(WORDS):
        count = Counter(words)
        norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in count.items()))
        unit = {t: n * idf[t] / norm for t, n in count.items()}
        grid += [(t, k, w) for t, w in unit.items()]
        rest, chosen = 0.0, set()
        for t in sorted(unit, key=lambda t: (unit[t], t)):
            rest += unit[t] ** 2
            if rest >= threshold**2 - 1e-9:
                chosen.add(t)
        anchors += [(t, k, at) for at, t in enumerate(words) if t in chosen]
    return idf, sum(idf.values()) / len(idf), grid, anchors


def once(column):
    """A value used many times comes out of a generator, so that it is not worked out again for every use."""
    return F.explode(F.array(column))


def notices(files: DataFrame, threshold: float) -> DataFrame:
    """(path, licence, score, share) of the best stretch of each file with a notice; share is its part of the file's words."""
    spark = files.sparkSession
    words = F.regexp_extract_all(F.lower("text"), F.lit(f"({TERM})"), 1)
    given = files.select("path", F.xxhash64("text").alias("body"), "text")
    known = F.array(*map(F.lit, VOCABULARY))
    held = given.select("path", once(F.array_intersect(words, known)).alias("kept"))
    counts = held.select("path", F.explode_outer("kept").alias("term")).distinct().groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    # at most as many rows as the templates have terms, and one for files without any
    found = {r.term: r.n for r in counts.collect()}
    total = given.select("path").distinct().count()
    idf, other, grid, anchors = weights(total, found, threshold)
    floor = threshold**2 - 1e-9

    # by Cauchy and Schwarz a stretch scores at most the root of the squared weights of the template's terms it holds
    heads = sorted({t for t, _, _ in anchors})
    by_template = [sorted((t, w * w) for t, k, w in grid if k == n) for n in range(len(TEMPLATES))]
    squares = "array(" + ", ".join(f"struct({k} AS k, array(" + ", ".join(f"struct('{t}' AS t, {w!r}D AS w)" for t, w in terms) + ") AS v)" for k, terms in enumerate(by_template)) + ")"
    close = f"transform(filter({squares}, x -> aggregate(x.v, 0D, (a, y) -> a + if(array_contains(kept, y.t), y.w, 0D)) >= {floor!r}D), x -> x.k)"
    likely = given.select("path", "body", once(words).alias("words")).select("path", "body", "words", once(F.array_intersect("words", known)).alias("kept"))
    likely = likely.where(F.arrays_overlap("kept", F.array(*map(F.lit, heads)))).select("path", "body", "words", once(F.expr(close)).alias("templates")).where(F.size("templates") > 0)
    likely = materialize(likely, "licence-likely")

    # tables fixed by TEMPLATES, a few thousand rows
    places = spark.createDataFrame(anchors, "term string, template int, at int")
    sizes = spark.createDataFrame([(k, len(w)) for k, w in enumerate(WORDS)], "template int, size int")
    terms = likely.select("path", "body", F.posexplode("words").alias("pos", "term"))
    wanted = likely.select("path", "body", F.explode("templates").alias("template"))
    hits = terms.join(F.broadcast(places), "term").join(wanted, ["path", "body", "template"])
    starts = hits.select("path", "body", "template", F.greatest(F.lit(0), F.col("pos") - F.col("at")).alias("start")).distinct()
    spread = starts.join(F.broadcast(sizes), "template").withColumn("pos", F.explode(F.expr("sequence(start, start + size - 1)")))
    stretch = ["path", "body", "template", "start"]
    counted = spread.join(terms, ["path", "body", "pos"]).groupBy(*stretch, "term").agg(F.count(F.lit(1)).alias("tf"))
    idfs = spark.createDataFrame(sorted(idf.items()), "term string, idf double")
    units = spark.createDataFrame(grid, "term string, template int, weight double")
    weighed = counted.join(F.broadcast(idfs), "term", "left").withColumn("w", F.col("tf") * F.coalesce("idf", F.lit(other)))
    weighed = weighed.join(F.broadcast(units), ["term", "template"], "left")
    scored = weighed.groupBy(*stretch).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"), F.sum(F.col("w") * F.coalesce("weight", F.lit(0.0))).alias("dot"))
    scored = scored.withColumn("score", F.round(F.col("dot") / F.col("norm"), 6)).where(F.col("score") >= threshold)
    names = spark.createDataFrame([(k, licence, licence == PROPRIETARY, len(WORDS[k])) for k, (licence, _) in enumerate(TEMPLATES)], "template int, licence string, reserved boolean, size int")
    lengths = likely.select("path", "body", F.size("words").alias("length"))
    told = scored.join(F.broadcast(names), "template").join(lengths, ["path", "body"]).withColumn("share", F.least(F.lit(1.0), F.col("size") / F.col("length")))
    best = told.groupBy("path").agg(F.min(F.struct("reserved", (-F.col("score")).alias("less"), "licence", (-F.col("share")).alias("part"))).alias("best"))
    return best.select("path", F.col("best.licence").alias("licence"), (-F.col("best.less")).alias("score"), (-F.col("best.part")).alias("share"))


def scan_licences(files: DataFrame, threshold: float = 0.75) -> DataFrame:
    """path, licence, via, score, licence_path of every row of `files` (path, text).

    via: `notice` (its own), `inherited` (from licence_path, in the nearest directory above) or
    `none`. Licence files are files named so, and files of which a notice is at least half of the words;
    a directory with several takes the best score, then the smallest path.

    A file that reserves all rights, and carries no licence, comes back as PROPRIETARY.

    Defined cases: null or empty text carries no notice; a null path is returned with its via `none`;
    rows repeating a path are one file whose best notice counts, each is returned; ties in score go
    to the identifier that sorts first; an empty table gives no rows; further columns are ignored.
    """
    given = files.select(F.col("path").cast("string").alias("path"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    own = materialize(notices(given.where("path is not null"), threshold), "licence-notices")
    directory = F.regexp_replace("path", "/?[^/]*$", "")
    granted = own.where((F.col("share") >= 0.5) | F.col("path").rlike(LICENCE_NAMES))
    dirs = granted.withColumn("dir", directory).groupBy("dir").agg(F.min(F.struct((-F.col("score")).alias("less"), "path", "licence")).alias("best"))
    dirs = materialize(dirs.select("dir", F.col("best.path").alias("licence_path"), F.col("best.licence").alias("licence"), (-F.col("best.less")).alias("score")), "licence-dirs")
    # every directory and those above it, the root last; resolved once per directory, not per file
    shape = given.select("path")
    homes = shape.where("path is not null").select(directory.alias("home")).distinct()
    steps = F.split("home", "/")
    above = F.transform(F.sequence(F.lit(0), F.size(steps)), lambda k: F.array_join(F.slice(steps, F.lit(1), k), "/"))
    chain = homes.select("home", F.posexplode(above).alias("depth", "dir"))
    nearest = chain.join(dirs, "dir").groupBy("home").agg(F.max(F.struct("depth", "licence_path", "licence", "score")).alias("found"))
    own = own.select("path", F.col("licence").alias("own_licence"), F.col("score").alias("own_score"))
    out = shape.select("path", directory.alias("home")).join(own, "path", "left").join(nearest, "home", "left")
    has = F.col("own_licence").isNotNull()
    return out.select(
        "path",
        F.coalesce("own_licence", F.col("found.licence")).alias("licence"),
        F.when(has, "notice").when(F.col("found.licence").isNotNull(), "inherited").otherwise("none").alias("via"),
        F.when(has, F.col("own_score")).otherwise(F.col("found.score")).alias("score"),
        F.when(has, F.col("path")).otherwise(F.col("found.licence_path")).alias("licence_path"),
    )


def documents_as_files(docs: DataFrame) -> DataFrame:
    """(doc_id, path, text): documents laid out as files, by source, hundreds and tens of the id.

    A null source is the directory `unknown`; a null doc_id has a null path.
    """
    path = F.concat_ws("/", F.coalesce("source", F.lit("unknown")), F.expr("doc_id div 100"), F.expr("doc_id div 10"), F.col("doc_id"))
    return docs.select("doc_id", F.when(F.col("doc_id").isNotNull(), path).alias("path"), "text")


def licence_sql(threshold: float = 0.75) -> str:
    """The scan of documents_as_files(documents) in DuckDB SQL, with the templates inlined: every aligned stretch of every file."""
    templates = ", ".join(f"({k}, '{licence}', {str(licence == PROPRIETARY).lower()}, {len(WORDS[k])})" for k, (licence, _) in enumerate(TEMPLATES))
    words = ", ".join(f"({k}, {at}, '{t}')" for k, ws in enumerate(WORDS) for at, t in enumerate(ws))
    return rf"""
WITH templates(template, licence, reserved, size) AS (VALUES {templates}),
words(template, place, term) AS (VALUES {words}),
f AS (SELECT doc_id, concat_ws('/', coalesce(source, 'unknown'), doc_id // 100, doc_id // 10, doc_id) AS path,
  concat_ws('/', coalesce(source, 'unknown'), doc_id // 100, doc_id // 10) AS home, regexp_extract_all(lower(coalesce(text, '')), '{TERM}') AS w FROM documents),
t AS MATERIALIZED (SELECT path, unnest(range(len(w))) AS pos, unnest(w) AS term, len(w) AS length FROM f),
total AS (SELECT count(*) AS n FROM f),
idf AS MATERIALIZED (SELECT v.term, ln((1.0 + (SELECT n FROM total)) / (1 + coalesce(h.n, 0))) + 1 AS idf FROM (SELECT DISTINCT term FROM words) v LEFT JOIN (SELECT term, count(DISTINCT path) AS n FROM t GROUP BY term) h USING (term)),
raw AS (SELECT template, term, count(*) * any_value(idf) AS w FROM words JOIN idf USING (term) GROUP BY ALL),
unit AS MATERIALIZED (SELECT template, term, w / sqrt(sum(w * w) OVER (PARTITION BY template)) AS weight FROM raw),
anchor AS (SELECT template, term FROM (SELECT *, sum(weight * weight) OVER (PARTITION BY template ORDER BY weight, term ROWS UNBOUNDED PRECEDING) AS s FROM unit) WHERE s >= {threshold**2 - 1e-9!r}),
starts AS MATERIALIZED (SELECT DISTINCT path, words.template, greatest(0, pos - place) AS start FROM t JOIN words USING (term) JOIN anchor ON anchor.template = words.template AND anchor.term = words.term),
counted AS (SELECT s.path, s.template, s.start, t.term, count(*) AS tf FROM starts s JOIN templates m USING (template) JOIN t ON t.path = s.path AND t.pos >= s.start AND t.pos < s.start + m.size GROUP BY ALL),
weighed AS (SELECT c.*, tf * coalesce(idf, (SELECT avg(idf) FROM idf)) AS w, coalesce(weight, 0) AS weight FROM counted c LEFT JOIN idf USING (term) LEFT JOIN unit USING (template, term)),
scored AS (SELECT path, template, start, round(sum(w * weight) / sqrt(sum(w * w)), 6) AS score FROM weighed GROUP BY ALL),
own AS MATERIALIZED (SELECT path, licence, score, least(1.0, size / length) AS share FROM scored JOIN templates USING (template) JOIN (SELECT DISTINCT path, length FROM t) USING (path)
  WHERE score >= {threshold} QUALIFY row_number() OVER (PARTITION BY path ORDER BY reserved, score DESC, licence, size / length DESC) = 1),
dirs AS (SELECT home AS dir, path AS licence_path, licence, score FROM own JOIN f USING (path)
  WHERE share >= 0.5 QUALIFY row_number() OVER (PARTITION BY home ORDER BY score DESC, path) = 1),
nearest AS (SELECT home, licence_path, dirs.licence, dirs.score FROM (SELECT DISTINCT home FROM f) JOIN dirs ON home = dir OR starts_with(home, dir || '/')
  QUALIFY row_number() OVER (PARTITION BY home ORDER BY length(dir) DESC) = 1)
SELECT doc_id, f.path, coalesce(own.licence, nearest.licence) AS licence,
  CASE WHEN own.licence IS NOT NULL THEN 'notice' WHEN nearest.licence IS NOT NULL THEN 'inherited' ELSE 'none' END AS via,
  CASE WHEN own.licence IS NOT NULL THEN own.score ELSE nearest.score END AS score,
  CASE WHEN own.licence IS NOT NULL THEN f.path ELSE nearest.licence_path END AS licence_path
FROM f LEFT JOIN own USING (path) LEFT JOIN nearest USING (home)
"""
