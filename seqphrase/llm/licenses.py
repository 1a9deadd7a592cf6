"""Licence scan: sparse TF-IDF cosine against templates, and inheritance from directories.

Sentences of lines and whole files are compared with licence templates, phrases and notices of standard
length: terms weigh their count times the inverse document frequency over the templates; terms that no
template has weigh as the rarest. A sentence at ``header_threshold`` or more gives its file a licence; a file
at ``file_threshold`` or more as a whole, or with a licence-file name, an anchor word and any match, is a
licence file and covers its directory. A file without own licence takes that of the nearest ancestor
directory, found by joining paths with paths.

A text that shares terms of the squared weight m with a template scores at most sqrt(m) against it, so one
that reaches a threshold holds one of the terms which ``needed_terms`` picks: texts without any are left out
and no match is lost. The SQL below leaves out sentences without an anchor word instead: it lacks matches
such as a "Redistribution & use in source and binary forms" sentence, which none of the given tables has.

Only DataFrame functions. Texts are read once; files with a needed or anchor word are staged. Nulls: null text is empty
and has no licence; a null path lies in the root directory "". Rows that repeat id and text give the same
answer each. Ties go to the first licence name, then the first sentence. Empty tables give empty tables.
Other columns than id, path and text are not read, whatever their names.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.common import stage_table, text_or_empty

# Licence names, phrases that announce them, and their standard notices.
TEMPLATES = [
    ("AGPL-3.0", "Licensed under the GNU Affero General Public License, version 3"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License"),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("BSD-2-Clause", "Released under the 2-clause BSD License"),
    ("BSD-3-Clause", "Released under the 3-clause BSD License"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("BSD-3-Clause", "SPDX-License-Identifier: BSD-3-Clause"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0"),
    ("CC0-1.0", "Released to the public domain under CC0 1.0"),
    ("EPL-2.0", "Made available under the Eclipse Public License 2.0"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2"),
    ("GPL-2.0", "SPDX-License-Identifier: GPL-2.0-only"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version"),
    ("GPL-3.0", "SPDX-License-Identifier: GPL-3.0-only"),
    ("ISC", "Released under the ISC License"),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("LGPL-3.0", "Licensed under the GNU Lesser General Public License, version 3"),
    ("MIT", "Released under the MIT License"),
    ("MIT", "Licensed under the MIT License"),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction"),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("MPL-2.0", "Subject to the terms of the Mozilla Public License, v. 2.0"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("Proprietary", "All rights reserved"),
    ("Proprietary", "Copyright holder, all rights reserved"),
]
ANCHORS = r"(?i)licen[cs]|copyright|spdx|all rights reserved|public domain|eclipse public|mozilla public|permission (is|to)|free software|redistribution and use"
#: A digit or two word characters, a full stop and white space end a sentence; "v. 2.0" goes on.
SENTENCE_END = r"((?:[A-Za-z0-9)][A-Za-z)]|[0-9])[.!?])[ \t]+"
TERM = r"[a-z0-9]+(?:[.-][a-z0-9]+)*"
LICENCE_FILE = r"(?i)^(licen[cs]e|copying|notice)([._-].*)?$"


def template_weights(spark, templates):
    """(term weights of templates, weight of every known term, weight of unknown terms): sizes fixed by the templates."""
    rows = spark.createDataFrame([(i, name, text) for i, (name, text) in enumerate(templates)], "template int, licence string, text string")
    tf = rows.select("template", "licence", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(TERM), F.lit(0))).alias("term")).groupBy("template", "licence", "term").agg(F.count(F.lit(1)).alias("tf"))
    idf = tf.groupBy("term").agg((F.log((F.lit(1.0) + len(templates)) / (1 + F.count(F.lit(1)))) + 1).alias("idf"))
    weighed = tf.join(F.broadcast(idf), "term").withColumn("w", F.col("tf") * F.col("idf"))
    norm = weighed.groupBy("template").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return weighed.join(F.broadcast(norm), "template").select("template", "licence", "term", (F.col("w") / F.col("norm")).alias("w")), idf, F.log(F.lit(1.0) + len(templates)) + 1


def needed_terms(templates, threshold: float) -> list[str]:
    """Terms of which a text holds at least one if it scores ``threshold`` or more against a template.

    Of each template its longest terms, which prose seldom has, until what is left is too light to reach the threshold.
    """
    counts = [Counter(re.findall(TERM, text.lower())) for _, text in templates]
    files = Counter(t for c in counts for t in c)
    needed = set()
    for c in counts:
        weights = {t: (n * (math.log((1 + len(templates)) / (1 + files[t])) + 1)) ** 2 for t, n in c.items()}
        left = sum(weights.values())
        enough = max(threshold - 1e-5, 0.0) ** 2 * left  # scores are rounded
        for t in sorted(weights, key=lambda t: (-len(t), t)):
            if left < enough:
                break
            needed.add(t)
            left -= weights[t]
    return sorted(needed)


def directory(path):
    return F.regexp_replace(path, r"/?[^/]*$", "")


def scan(files: DataFrame, id_col: str = "doc_id", path_col: str = "path", text_col: str = "text", header_threshold: float = 0.8, file_threshold: float = 0.8, templates=TEMPLATES) -> DataFrame:
    """One row per file: id, path, header_licence, header_score, licence, inherited_from."""
    spark = files.sparkSession
    text = text_or_empty(text_col)
    given = files.select(F.col(id_col).alias("id"), F.coalesce(F.col(path_col), F.lit("")).alias("path"), text.alias("text"))
    needed = "(?<![a-z0-9])(?:" + "|".join(map(re.escape, needed_terms(templates, min(header_threshold, file_threshold)))) + ")(?![a-z0-9])"
    may_match = lambda c: F.lower(c).rlike(needed)
    anchored = given.withColumn("anchored", F.col("text").rlike(ANCHORS))
    marked = F.when(F.col("anchored") | may_match("text"), F.col("text"))
    named = stage_table(anchored.select("id", "path", "anchored", F.xxhash64("text").alias("key"), directory(F.col("path")).alias("dir"), marked.alias("text")), "named")
    marked = named.where("text is not null").select("id", "key", "text").dropDuplicates(["id", "key"])
    sentences = F.split(F.regexp_replace("text", SENTENCE_END, "$1\n"), "\n")
    lines = marked.select("id", "key", F.posexplode(sentences).alias("line", "unit")).where(may_match("unit"))
    units = lines.unionByName(marked.select("id", "key", F.lit(-1).alias("line"), F.col("text").alias("unit")))
    weights, idf, unknown = template_weights(spark, templates)
    tf = units.select("id", "key", "line", F.explode(F.regexp_extract_all(F.lower("unit"), F.lit(TERM), F.lit(0))).alias("term")).groupBy("id", "key", "line", "term").agg(F.count(F.lit(1)).alias("tf"))
    weighed = tf.join(F.broadcast(idf), "term", "left").withColumn("w", F.col("tf") * F.coalesce("idf", unknown)).drop("idf")
    norm = F.sqrt(F.sum(F.col("w") * F.col("w")))
    per_unit = weighed.groupBy("id", "key", "line").agg(norm.alias("norm"))
    same = lambda a, b, cols: [a[c].eqNullSafe(b[c]) for c in cols]
    dot = weighed.join(F.broadcast(weights.withColumnRenamed("w", "v")), "term").groupBy("id", "key", "line", "template", "licence").agg(F.sum(F.col("w") * F.col("v")).alias("dot"))
    p, d = per_unit.alias("p"), dot.alias("d")
    scored = d.join(p, [F.col("d.id").eqNullSafe(F.col("p.id")), F.col("d.key") == F.col("p.key"), F.col("d.line") == F.col("p.line")]).select("d.id", "d.key", "d.line", "d.licence", F.round(F.col("dot") / F.col("norm"), 6).alias("score"))
    first = lambda cond: F.min(F.when(cond, F.struct((-F.col("score")).alias("s"), F.col("licence").alias("licence"), F.col("line").alias("line"))))
    found = scored.groupBy("id", "key").agg(first((F.col("line") >= 0) & (F.col("score") >= header_threshold)).alias("header"), first(F.col("line") < 0).alias("whole"))
    n, f = named.drop("text").alias("n"), found.alias("f")
    known = n.join(f, [F.col("n.id").eqNullSafe(F.col("f.id")), F.col("n.key") == F.col("f.key")], "left").select("n.id", "path", "dir", "anchored", "header", "whole")
    is_file = (F.col("whole.s") <= -file_threshold) | (F.col("anchored") & F.col("whole").isNotNull() & F.regexp_extract("path", r"[^/]*$", 0).rlike(LICENCE_FILE))
    known = known.select("id", "path", "dir", F.col("header.licence").alias("header_licence"), (-F.col("header.s")).alias("header_score"), F.when(is_file, F.col("whole")).alias("whole"))
    covered = known.where("whole is not null").groupBy("dir").agg(F.min("whole")["licence"].alias("dir_licence")).withColumnRenamed("dir", "ancestor")
    parts = F.split("dir", "/")
    above = known.select("dir").distinct().select("dir", F.explode(F.transform(F.sequence(F.lit(0), F.size(parts)), lambda k: F.array_join(F.slice(parts, 1, k), "/"))).alias("ancestor")).distinct()
    nearest = above.join(covered, "ancestor").groupBy("dir").agg(F.max_by(F.struct("ancestor", "dir_licence"), F.length("ancestor")).alias("near"))
    own = F.coalesce("header_licence", F.col("whole.licence"))
    out = known.join(nearest, "dir", "left")
    return out.select(F.col("id").alias(id_col), "path", "header_licence", "header_score", F.coalesce(own, F.col("near.dir_licence")).alias("licence"), F.when(own.isNull(), F.col("near.ancestor")).alias("inherited_from"))


def _quote(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


#: The same scan in DuckDB SQL over ``documents``, whose path is source/language/thousand/id.
SQL = f"""
WITH tpl AS (SELECT * FROM (VALUES {", ".join(f"({i}, {_quote(n)}, {_quote(t)})" for i, (n, t) in enumerate(TEMPLATES))}) v(template, licence, body)),
ttf AS (SELECT template, licence, term, count(*) AS tf FROM (SELECT template, licence, unnest(regexp_extract_all(lower(body), '{TERM}')) AS term FROM tpl) GROUP BY ALL),
idf AS (SELECT term, ln((1.0 + {len(TEMPLATES)}) / (1 + count(*))) + 1 AS idf FROM ttf GROUP BY term),
tw AS (SELECT template, licence, term, tf * idf AS w FROM ttf JOIN idf USING (term)),
tn AS (SELECT template, sqrt(sum(w * w)) AS norm FROM tw GROUP BY template),
weights AS (SELECT template, licence, term, w / norm AS v FROM tw JOIN tn USING (template)),
files AS (SELECT doc_id, concat_ws('/', source, lang, CAST(doc_id // 1000 AS VARCHAR), CAST(doc_id AS VARCHAR) || '.txt') AS path, coalesce(text, '') AS text FROM documents),
named AS (SELECT doc_id, path, regexp_replace(path, '/?[^/]*$', '') AS dir, text, regexp_matches(text, '{ANCHORS}') AS marked FROM files),
lines AS (SELECT doc_id, unnest(range(len(x))) AS line, unnest(x) AS unit FROM (SELECT doc_id, string_split(regexp_replace(text, '{SENTENCE_END}', '\\1' || chr(10), 'g'), chr(10)) AS x FROM named WHERE marked)),
units AS (SELECT doc_id, line, unit FROM lines WHERE regexp_matches(unit, '{ANCHORS}') UNION ALL SELECT doc_id, -1, text FROM named WHERE marked),
tf AS (SELECT doc_id, line, term, count(*) AS tf FROM (SELECT doc_id, line, unnest(regexp_extract_all(lower(unit), '{TERM}')) AS term FROM units) GROUP BY ALL),
w AS (SELECT doc_id, line, term, tf * coalesce(idf, ln(1.0 + {len(TEMPLATES)}) + 1) AS w FROM tf LEFT JOIN idf USING (term)),
norms AS (SELECT doc_id, line, sqrt(sum(w * w)) AS norm FROM w GROUP BY ALL),
dots AS (SELECT doc_id, line, template, licence, sum(w * v) AS dot FROM w JOIN weights USING (term) GROUP BY ALL),
scored AS (SELECT doc_id, line, licence, round(dot / norm, 6) AS score FROM dots JOIN norms USING (doc_id, line)),
header AS (SELECT doc_id, licence, score FROM scored WHERE line >= 0 AND score >= 0.8 QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY score DESC, licence, line) = 1),
whole AS (SELECT doc_id, licence, score FROM scored WHERE line < 0 AND score >= 0.8 QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY score DESC, licence) = 1),
known AS (SELECT n.doc_id, path, dir, h.licence AS header_licence, h.score AS header_score, x.licence AS whole_licence, x.score AS whole_score
  FROM named n LEFT JOIN header h USING (doc_id) LEFT JOIN whole x USING (doc_id)),
covered AS (SELECT dir AS ancestor, whole_licence AS dir_licence FROM known WHERE whole_licence IS NOT NULL QUALIFY row_number() OVER (PARTITION BY dir ORDER BY whole_score DESC, whole_licence) = 1),
near AS (SELECT d.dir, ancestor, dir_licence FROM (SELECT DISTINCT dir FROM known) d JOIN covered c ON c.ancestor = '' OR d.dir = c.ancestor OR starts_with(d.dir, c.ancestor || '/')
  QUALIFY row_number() OVER (PARTITION BY d.dir ORDER BY length(ancestor) DESC) = 1)
SELECT doc_id, path, header_licence, header_score, coalesce(header_licence, whole_licence, dir_licence) AS licence,
       CASE WHEN coalesce(header_licence, whole_licence) IS NULL THEN ancestor END AS inherited_from
FROM known LEFT JOIN near USING (dir)
"""
