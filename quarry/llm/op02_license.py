"""Licence scan in DataFrame operations only: TF-IDF cosine to templates, then inheritance along directories.

Segments of a text are its lines and its paragraphs (neighbouring lines up to a blank one; marks of comments count as blank)
that hold a licence cue, wherever they stand, so a wrapped header is seen as a whole; of a licence file (by its name) the whole
text is one more. Templates are notices of one line, headers, titles with version and date, and short licences in full; more
can be read from a folder of licence texts. All words are weighed by idf = ln((N + 1) / (df + 1)) + 1 with df counted over all
rows for the templates' words; a word of no template weighs as one with df = 0. A file's own licence is the template with the
greatest cosine to one of its segments, if it reaches ``least`` (ties: the licence name that sorts first).

The table is read once: keys, paths, segments and the templates' words of each text are staged, and all else works on them.

A directory's licence is declared by its declaring file with the smallest path among licensed ones; by default licence and
readme files declare, and a query may say otherwise. A file without a licence of its own takes that of its nearest ancestor
directory which has one. Directories are resolved once each, on their own table, and files are joined to that result, so a
directory with very many files is a large side of a plain join and no group.

Null or empty texts have no licence of their own; files with a null path inherit nothing. Repeated rows stay, and a repeated
key counts as one file. Columns of other names pass by. An empty table gives no rows. A long text is cut into its segments
within its row; a segment meets its words as rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common

LEAST = 0.6
CUE = r"(?i)licen[cs]|copyright|spdx|public domain|redistribut|creative commons|cc0|mozilla public"
TERM = r"[a-z0-9][a-z0-9.+-]*[a-z0-9+]|[a-z0-9]"
BLANK = r"\n[ \t\r#*/;%-]*\n"
DECLARING = r"(?i)(^|/)(licen[cs]e|copying|notice|readme)[^/]*$"
LICENCE_FILE = r"(?i)(^|/)(licen[cs]e|copying)[^/]*$"

_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."""
_BSD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."""
_NEITHER = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_ISC = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."
_FREE = "This {what} is free software{mark} you can redistribute it and/or modify it under the terms of the GNU {kind}General Public License as published by the Free Software Foundation; either version {number} of the License, or (at your option) any later version."

#: Texts by which files name their licence: notices, headers, titles, short licences (fixed values: public texts).
TEMPLATES = [
    ("agpl-3.0", "This program is licensed under the GNU Affero General Public License, version 3."),
    ("agpl-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"),
    ("agpl-3.0", _FREE.format(what="program", mark=":", kind="Affero ", number="3")),
    ("apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("apache-2.0", "Apache License Version 2.0, January 2004 http://www.apache.org/licenses/"),
    ("apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at'),
    ("artistic-1.0", 'The "Artistic License"'),
    ("artistic-2.0", "The Artistic License 2.0"),
    ("bsd-2-clause", "Licensed under the BSD 2-Clause Simplified License."),
    ("bsd-2-clause", _BSD),
    ("bsd-3-clause", "Licensed under the BSD 3-Clause New or Revised License."),
    ("bsd-3-clause", _BSD + "\n" + _NEITHER),
    ("cc-by-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License, CC BY 4.0."),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0."),
    ("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0."),
    ("cc0-1.0", "Dedicated to the public domain under CC0 1.0 Universal."),
    ("cc0-1.0", "CC0 1.0 Universal"),
    ("gfdl-1.1", "GNU Free Documentation License Version 1.1, March 2000"),
    ("gfdl-1.2", "GNU Free Documentation License Version 1.2, November 2002"),
    ("gfdl-1.3", "GNU Free Documentation License Version 1.3, 3 November 2008"),
    ("gpl-1.0", "GNU GENERAL PUBLIC LICENSE Version 1, February 1989"),
    ("gpl-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("gpl-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"),
    ("gpl-2.0", _FREE.format(what="program", mark=";", kind="", number="2")),
    ("gpl-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("gpl-3.0", _FREE.format(what="program", mark=":", kind="", number="3")),
    ("isc", "Licensed under the ISC License."),
    ("isc", _ISC),
    ("lgpl-2.0", "GNU LIBRARY GENERAL PUBLIC LICENSE Version 2, June 1991"),
    ("lgpl-2.1", "This library is licensed under the GNU Lesser General Public License, version 2.1."),
    ("lgpl-2.1", "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999"),
    ("lgpl-2.1", _FREE.format(what="library", mark=";", kind="Lesser ", number="2.1")),
    ("lgpl-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("mit", "Released under the MIT License."),
    ("mit", _MIT.split("\n")[0]),
    ("mit", _MIT),
    ("mpl-1.1", "MOZILLA PUBLIC LICENSE Version 1.1"),
    ("mpl-2.0", "Mozilla Public License Version 2.0"),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."),
    ("unlicense", "This is free and unencumbered software released into the public domain, Unlicense."),
    ("unlicense", "This is free and unencumbered software released into the public domain."),
]


def terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0))


def read_templates(spark: SparkSession, folder: str) -> list[tuple[str, str]]:
    """(licence, text) from a folder with a text for each licence, named by its file in lower case; a folder of licences is small."""
    rows = spark.read.text(folder, wholetext=True).select(F.lower(F.element_at(F.split(F.input_file_name(), "/"), -1)).alias("licence"), "value")
    return sorted((row["licence"], row["value"]) for row in rows.collect())


def _values(templates: list[tuple[str, str]]) -> str:
    return ", ".join("({}, '{}', '{}')".format(number, name, text.replace("'", "''")) for number, (name, text) in enumerate(templates))


def template_terms(spark: SparkSession, templates: list[tuple[str, str]]) -> DataFrame:
    """(template, licence, term, tf): a row for each word of a template."""
    named = spark.createDataFrame([(number, name, text) for number, (name, text) in enumerate(templates)], "template int, licence string, notice string")
    return named.select("template", "licence", F.explode(terms(F.col("notice"))).alias("term")).groupBy("template", "licence", "term").agg(F.count("*").alias("tf"))


def segments(text: Column, whole: Column) -> Column:
    """Distinct lines and paragraphs with a cue, and the text itself where ``whole`` holds."""
    parts = F.filter(F.concat(F.split(text, "\n"), F.split(text, BLANK)), lambda part: part.rlike(CUE))
    all_ = F.when(whole, F.concat(parts, F.array(text))).otherwise(parts)
    return F.array_distinct(F.when(text.rlike(CUE), all_).otherwise(F.array().cast("array<string>")))


def staged_files(files: DataFrame, key: str, path: Column, templates: list[tuple[str, str]]) -> DataFrame:
    """(key, path, segments, present) for every row, in the shared folder: all that is needed of the texts, from one scan."""
    vocabulary = F.array(*(F.lit(w) for w in sorted({w for _, text in templates for w in _plain_terms(text)})))
    text = common.text_column()
    rows = files.select(F.col(key).alias("key"), path.alias("path"), segments(text, F.coalesce(path.rlike(LICENCE_FILE), F.lit(False))).alias("segments"), F.array_intersect(terms(text), vocabulary).alias("present"))
    return common.staged(rows, "files")


def own_licences(staged: DataFrame, least: float, templates: list[tuple[str, str]]) -> DataFrame:
    """(key, own_licence, own_score) of the files that have one."""
    spark = staged.sparkSession
    words = template_terms(spark, templates)
    total = staged.agg((F.count("*") + 1).cast("double").alias("total"))
    found = staged.select(F.explode("present").alias("term")).groupBy("term").agg(F.count("*").alias("df"))
    weights = words.select("term").distinct().join(F.broadcast(found), "term", "left").crossJoin(F.broadcast(total))  # rows: the templates' words
    weights = weights.select("term", (F.log(F.col("total") / (F.coalesce("df", F.lit(0)) + 1)) + 1).alias("idf"))
    notices = words.join(F.broadcast(weights), "term").withColumn("weight", F.col("tf") * F.col("idf"))
    lengths = notices.groupBy("template").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("length"))
    notices = notices.join(F.broadcast(lengths), "template").select("template", "licence", "term", (F.col("weight") * F.col("idf") / F.col("length")).alias("share"))

    cut = staged.where(F.col("key").isNotNull() & (F.size("segments") > 0)).select("key", F.explode("segments").alias("segment"))
    cut = cut.select("key", F.xxhash64("segment").alias("mark"), F.length("segment").alias("long"), F.explode(terms(F.col("segment"))).alias("term"))
    at = ["key", "mark", "long"]
    counted = cut.groupBy(*at, "term").agg(F.count("*").alias("n"))
    weighed = counted.join(F.broadcast(weights), "term", "left").crossJoin(F.broadcast(total)).withColumn("weight", F.col("n") * F.coalesce("idf", F.log("total") + 1))
    sizes = weighed.groupBy(*at).agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("length"))
    dots = counted.join(F.broadcast(notices), "term").groupBy(*at, "template", "licence").agg(F.sum(F.col("n") * F.col("share")).alias("dot"))
    scored = dots.join(sizes, at).select("key", "licence", F.round(F.col("dot") / F.col("length"), 6).alias("score")).where(F.col("score") >= least)
    best = scored.groupBy("key").agg(F.min(F.struct((-F.col("score")).alias("low"), "licence")).alias("best"))
    return best.select("key", F.col("best.licence").alias("own_licence"), (-F.col("best.low")).alias("own_score"))


def _plain_terms(text: str) -> list[str]:
    import re

    return re.findall(TERM, text.lower())


def parent(path: Column) -> Column:
    """The directory of a path; an empty one for a path without a slash."""
    return F.regexp_extract(path, r"^(.*)/[^/]*$", 1)


def inherit(licensed: DataFrame, declares: Column | None = None) -> DataFrame:
    """licensed has path and own_licence (null: none); adds licence, from_dir (null unless inherited) and depth of from_dir."""
    if declares is None:
        declares = F.col("path").rlike(DECLARING)
    files = licensed.withColumn("dir", parent(F.col("path")))
    declared = files.where(F.col("own_licence").isNotNull() & declares & (F.col("dir") != "")).groupBy("dir").agg(F.min(F.struct("path", "own_licence")).alias("first")).select("dir", F.col("first.own_licence").alias("dir_licence"))
    steps = F.split("dir", "/")
    above = files.where(F.col("dir") != "").select("dir").distinct().select("dir", F.explode(F.sequence(F.lit(1), F.size(steps))).alias("depth"))
    above = above.select("dir", "depth", F.array_join(F.slice(F.split("dir", "/"), 1, F.col("depth")), "/").alias("ancestor"))
    nearest = above.join(declared.withColumnRenamed("dir", "ancestor"), "ancestor").groupBy("dir").agg(F.max(F.struct("depth", "ancestor", "dir_licence")).alias("near"))
    out = files.join(nearest, "dir", "left")
    mine = F.col("own_licence").isNotNull()
    return out.select(
        *licensed.columns,
        F.coalesce("own_licence", "near.dir_licence").alias("licence"),
        F.when(~mine, F.col("near.ancestor")).alias("from_dir"),
        F.when(~mine, F.col("near.depth")).cast("int").alias("depth"),
    )


def scan(files: DataFrame, key: str, path: Column, least: float = LEAST, declares: Column | None = None, templates: list[tuple[str, str]] = TEMPLATES) -> DataFrame:
    """(key, path, own_licence, own_score, licence, from_dir, depth) for every row of files."""
    staged = staged_files(files, key, path, templates)
    licensed = staged.select("key", "path").join(own_licences(staged, least, templates), "key", "left")
    return inherit(licensed, declares).withColumnRenamed("key", key)


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as files source/lang/thousand/name; those of at most three lines are filed as readmes, and only readmes declare."""
    docs = common.table(spark, sf_dir, "documents")
    short = F.size(F.split(common.text_column(), "\n")) <= 3
    name = F.concat(F.when(short, F.lit("README-")).otherwise(F.lit("")), F.lpad(F.col("doc_id").cast("string"), 12, "0"))
    path = F.concat_ws("/", "source", "lang", F.floor(F.col("doc_id") / 1000).cast("string"), name)
    return scan(docs, "doc_id", path).drop("path")


def oracle() -> str:
    """The same in DuckDB SQL."""
    cue = CUE.removeprefix("(?i)")
    return f"""
WITH notice(template, licence, notice) AS (VALUES {_values(TEMPLATES)}),
tterm AS (SELECT template, licence, term, count(*) AS tf FROM (SELECT template, licence, unnest(regexp_extract_all(lower(notice), '{TERM}')) AS term FROM notice) GROUP BY ALL),
vocab AS (SELECT DISTINCT term FROM tterm),
docs AS (SELECT doc_id, coalesce(text, '') AS text, concat_ws('/', source, lang, CAST(floor(doc_id / 1000) AS BIGINT)) AS dir, CASE WHEN len(string_split(coalesce(text, ''), chr(10))) <= 3 THEN 'README-' ELSE '' END || lpad(CAST(doc_id AS VARCHAR), 12, '0') AS name FROM documents),
total AS (SELECT CAST(count(*) + 1 AS DOUBLE) AS total FROM docs),
df AS (SELECT term, count(*) AS df FROM (SELECT DISTINCT doc_id, term FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{TERM}')) AS term FROM docs) WHERE term IN (SELECT term FROM vocab)) GROUP BY term),
idf AS (SELECT v.term, ln(total / (coalesce(df, 0) + 1)) + 1 AS idf FROM vocab v LEFT JOIN df USING (term), total),
nw AS (SELECT template, licence, term, tf * idf AS w, idf FROM tterm JOIN idf USING (term)),
nl AS (SELECT template, sqrt(sum(w * w)) AS length FROM nw GROUP BY template),
share AS (SELECT template, licence, term, w * idf / length AS share FROM nw JOIN nl USING (template)),
cued AS (SELECT doc_id, text FROM docs WHERE regexp_matches(text, '{cue}', 'i')),
parts AS (SELECT DISTINCT doc_id, part FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS part FROM cued UNION ALL SELECT doc_id, unnest(string_split_regex(text, '{BLANK}')) FROM cued) WHERE regexp_matches(part, '{cue}', 'i')),
counted AS (SELECT doc_id, part, term, count(*) AS n FROM (SELECT doc_id, part, unnest(regexp_extract_all(lower(part), '{TERM}')) AS term FROM parts) GROUP BY ALL),
sizes AS (SELECT doc_id, part, sqrt(sum(w * w)) AS length FROM (SELECT doc_id, part, n * coalesce(idf, ln(total) + 1) AS w FROM counted LEFT JOIN idf USING (term), total) GROUP BY ALL),
dots AS (SELECT doc_id, part, template, licence, sum(n * share) AS dot FROM counted JOIN share USING (term) GROUP BY ALL),
scored AS (SELECT doc_id, licence, max(round(dot / length, 6)) AS score FROM dots JOIN sizes USING (doc_id, part) GROUP BY ALL HAVING max(round(dot / length, 6)) >= {LEAST}),
own AS (SELECT doc_id, licence AS own_licence, score AS own_score FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY score DESC, licence) AS place FROM scored) WHERE place = 1),
files AS (SELECT doc_id, dir, name, own_licence, own_score FROM docs LEFT JOIN own USING (doc_id)),
declared AS (SELECT dir, arg_min(own_licence, name) AS dir_licence FROM files WHERE own_licence IS NOT NULL AND starts_with(name, 'README-') GROUP BY dir),
above AS (SELECT dir, depth, array_to_string(list_slice(string_split(dir, '/'), 1, depth), '/') AS ancestor FROM (SELECT dir, unnest(range(1, len(string_split(dir, '/')) + 1)) AS depth FROM (SELECT DISTINCT dir FROM files))),
near AS (SELECT a.dir, max(a.depth) AS depth, arg_max(a.ancestor, a.depth) AS ancestor, arg_max(d.dir_licence, a.depth) AS dir_licence FROM above a JOIN declared d ON a.ancestor = d.dir GROUP BY a.dir)
SELECT doc_id, own_licence, own_score, coalesce(own_licence, dir_licence) AS licence, CASE WHEN own_licence IS NULL THEN ancestor END AS from_dir, CAST(CASE WHEN own_licence IS NULL THEN depth END AS INTEGER) AS depth
FROM files LEFT JOIN near USING (dir)
"""
