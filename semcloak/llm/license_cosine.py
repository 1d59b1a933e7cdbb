"""License scan by sparse TF-IDF cosine to templates, with nearest-ancestor inheritance. DataFrame functions only.

Compared with the templates are: every line of a text and every run of as many terms as a header template has, wherever
lines end, as headers; and the whole text, with the headers and with the licenses' full texts (FULL). Terms are weighted
by term frequency and by inverse document frequency over all rows; terms outside the templates weigh as terms no row
holds. What cannot reach the least cosine is left out beforehand, by its lack of a template's telling terms or of enough
of its weight. A text within LEAST of a full text has that license; else the best cosine of at least LEAST names the row's own license.
A row like a full text, or most of whose words stand in matching lines and runs (of overlapping runs the best), is a license file: it speaks
for its directory. A row without a license of its own inherits from the nearest ancestor directory that has a license file.

The templates are a fixed list, so what is broadcast (their terms) does not grow with the data.

Cases: null and empty texts match nothing; null paths neither give nor inherit; several license files in one directory:
the most frequent license, ties by name; repeated rows are judged alike and all stay; extra columns are ignored; an empty
table gives no rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from functools import cache
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.llm.common import row_key, table
from semcloak.runtime import drop, materialise

# License names and the wording of their headers.
TEMPLATES = (
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License."),
    ("GPL-2.0", "Licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "Licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "Licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met."),
    ("BSD-3-Clause", "Licensed under the BSD 3-Clause License."),
    ("BSD-2-Clause", "Licensed under the BSD 2-Clause License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC0-1.0", "Released under CC0 1.0 Universal public domain dedication."),
    ("ISC", "Released under the ISC License."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("proprietary", "All rights reserved."),
)
LEAST = 0.8
#: The least share of a template's squared weights that a text at LEAST holds, with room for rounding.
ENOUGH = 0.999 * LEAST * LEAST
#: Terms are runs of a-z, digits and dots before a digit, after lower-casing. Java finds them ten times as fast as it splits between them.
_TERM = r"(?:[a-z0-9]++|\.(?=[0-9]))++"


def _terms(text):
    return F.regexp_extract_all(F.lower(text), F.lit(_TERM), F.lit(0))


def _plain_terms(text: str) -> list[str]:
    return re.findall(_TERM, text.lower())


@cache
def full_texts() -> tuple[tuple[str, str], ...]:
    """(name, text) of the licenses whose full texts lie beside this file."""
    found = [(f.stem, f.read_text()) for f in sorted((Path(__file__).parent / "licenses").glob("*.txt"))]
    # the Affero text is the third GPL's but for the name and one section: its vector is near enough to tell both apart
    return (*found, *(("AGPL-3.0", text.replace("GNU General Public License", "GNU Affero General Public License").replace("GNU GENERAL PUBLIC LICENSE", "GNU AFFERO GENERAL PUBLIC LICENSE")) for name, text in found if name == "GPL-3.0"))


def template_weights(df: dict[str, int], rows: int, templates: tuple[tuple[str, str], ...] = TEMPLATES) -> tuple[list[tuple[int, str, str, float]], list[tuple[int, str]], dict[str, float]]:
    """Unit vectors of the templates as (template, name, term, weight) rows; (template, telling term); idf of known terms.

    A text's cosine with a template is at most the root of the squared weights of the terms they share. For each
    template its rarest terms are telling until the others' squared weights sum to less than LEAST^2: a text without
    any telling term cannot reach LEAST.
    """
    vocabulary = sorted({t for _, text in templates for t in _plain_terms(text)})
    idf = {t: math.log((rows + 1) / (df.get(t, 0) + 1)) + 1.0 for t in vocabulary}
    out, telling = [], []
    for k, (name, text) in enumerate(templates):
        tf = Counter(_plain_terms(text))
        w = {t: n * idf[t] for t, n in tf.items()}
        norm = math.sqrt(sum(x * x for x in w.values()))
        out += [(k, name, t, x / norm) for t, x in sorted(w.items())]
        rest = 1.0
        for t in sorted(w, key=lambda t: (df.get(t, 0), -w[t], t)):
            if rest < ENOUGH:
                break
            telling.append((k, t))
            rest -= (w[t] / norm) ** 2
    return out, telling, idf


def _cosines(each: DataFrame, known_idf: DataFrame, template: DataFrame, unknown: float, keys: list[str], on: list[str]) -> DataFrame:
    """(keys, t, name, score) at LEAST or above; ``each``: keys, term, tf; ``on``: the keys to meet templates by, and term."""
    each = each.join(known_idf, "term", "left").withColumn("w", F.col("tf") * F.coalesce("idf", F.lit(unknown)))
    each = each.withColumn("norm", F.sqrt(F.sum(F.col("w") * F.col("w")).over(Window.partitionBy(*keys))))
    kept = [k for k in keys if k != "t"]
    return each.join(template, on).groupBy(*kept, "t", "name").agg((F.sum(F.col("w") * F.col("tw")) / F.first("norm")).alias("score")).where(F.col("score") >= LEAST)


def scan_licenses(docs: DataFrame, path, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, own_license, own_score, license, origin) of every row; ``path``: a column expression for its path."""
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), path.cast("string").alias("path")).withColumn("rk", row_key("id", "text", "path"))
    base = base.withColumn("dir", F.when(F.instr("path", "/") > 0, F.regexp_replace("path", "/[^/]*$", "")))
    templates = TEMPLATES + full_texts()
    n_headers = len(TEMPLATES)
    vocabulary = sorted({t for _, text in templates for t in _plain_terms(text)})
    # document frequencies over all rows; the empty term counts the rows
    held = F.array_append(F.array_distinct(_terms(F.coalesce("text", F.lit("")))), "")
    df = {r.term: r.df for r in base.select(F.explode(held).alias("term")).where(F.col("term").isin(["", *vocabulary])).groupBy("term").agg(F.count("*").alias("df")).collect()}  # at most one row per template term
    rows = df.pop("", 0)
    weights, telling, idf = template_weights(df, rows, templates)
    unknown = math.log(rows + 1) + 1.0
    fixed = lambda data, schema: F.broadcast(spark.createDataFrame(data, schema).coalesce(1))  # noqa: E731  # fixed by the templates
    template = fixed(weights, "t int, name string, term string, tw double")
    header = fixed([w for w in weights if w[0] < n_headers], "t int, name string, term string, tw double")
    known_idf = fixed(sorted(idf.items()), "term string, idf double")
    tells = F.array(*[F.lit(w) for w in sorted({w for _, w in telling})])
    header_tells = F.array(*[F.lit(w) for w in sorted({w for k, w in telling if k < n_headers})])
    # parsed once: the rows that may match
    some = base.select("rk", "text", _terms(F.col("text")).alias("terms")).where(F.arrays_overlap("terms", tells)).dropDuplicates(["rk"])
    some = materialise(some, "some")
    # lines as headers; ``at``: the line's first term within the text
    lines = some.where(F.arrays_overlap("terms", header_tells)).select("rk", F.posexplode(F.split("text", "\n")).alias("line_no", "line")).select("rk", "line_no", _terms(F.col("line")).alias("terms"))
    lines = lines.withColumn("length", F.size("terms")).withColumn("at", F.sum("length").over(Window.partitionBy("rk").orderBy("line_no")) - F.col("length")).where(F.arrays_overlap("terms", header_tells))
    each = lines.select("rk", "at", "length", F.explode("terms").alias("term")).groupBy("rk", "at", "length", "term").agg(F.count("*").alias("tf"))
    by_line = _cosines(each, known_idf, header, unknown, ["rk", "at", "length"], ["term"]).withColumn("is_line", F.lit(True))
    # the whole text, with every template that enough of the weight of is there
    counts = some.select("rk", F.explode("terms").alias("term")).groupBy("rk", "term").agg(F.count("*").alias("tf"))
    counts = materialise(counts, "counts")
    pairs = materialise(counts.join(template, "term").groupBy("rk", "t").agg(F.sum(F.col("tw") * F.col("tw")).alias("held")).where(F.col("held") >= ENOUGH).select("rk", "t"), "pairs")
    by_text = _cosines(counts.join(pairs, "rk", "left_semi"), known_idf, template, unknown, ["rk"], ["term"])
    # runs of as many terms as the header template has, around its telling terms
    sizes = [(k, w, len(_plain_terms(templates[k][1]))) for k, w in telling if k < n_headers]
    near = pairs.where(F.col("t") < n_headers)
    places = some.join(near, "rk", "left_semi").select("rk", F.posexplode("terms").alias("pos", "term"))
    starts = places.join(fixed(sizes, "t int, term string, n int"), "term").join(near, ["rk", "t"]).select("rk", "t", "n", F.explode(F.sequence(F.greatest(F.lit(0), F.col("pos") - F.col("n") + 1), "pos")).alias("at")).distinct()
    inside = starts.select("rk", "t", "n", "at", F.explode(F.sequence("at", F.col("at") + F.col("n") - 1)).alias("pos")).join(places, ["rk", "pos"])
    each = inside.groupBy("rk", "t", "n", "at", "term").agg(F.count("*").alias("tf"))
    by_run = _cosines(each, known_idf, header, unknown, ["rk", "t", "n", "at"], ["t", "term"]).withColumnRenamed("n", "length").withColumn("is_line", F.lit(False))
    passages = materialise(by_line.unionByName(by_run).withColumn("score", F.round("score", 9)), "passages")
    # words inside matches: lines, and runs that no better match overlaps
    spots = passages.select("rk", "t", "at", "length", "is_line", "score", F.explode(F.sequence("at", F.col("at") + F.col("length") - 1)).alias("pos"))
    spots = spots.withColumn("best", F.max("score").over(Window.partitionBy("rk", "pos")))
    stands = spots.groupBy("rk", "t", "at", "length", "is_line").agg(F.collect_list("pos").alias("pos"), F.bool_and(F.col("score") >= F.col("best")).alias("stands")).where("stands OR is_line")
    matched = stands.select("rk", F.explode("pos").alias("pos")).distinct().groupBy("rk").agg(F.count("*").alias("matched"))
    words = some.select("rk", F.size("terms").alias("words"))
    is_full = F.col("t") >= n_headers
    judged = passages.select("rk", "t", "name", "score", F.lit(False).alias("full")).unionByName(by_text.select("rk", "t", "name", F.round("score", 9).alias("score"), is_full.alias("full")))
    best = judged.groupBy("rk").agg(F.max(F.struct("full", "score", F.negate("t").alias("t"), "name")).alias("b"))
    own = best.join(words, "rk").join(matched, "rk", "left").select("rk", F.col("b.name").alias("own_license"), F.round("b.score", 6).alias("own_score"), (F.col("b.full") | (2 * F.coalesce("matched", F.lit(0)) >= F.col("words"))).alias("is_file"))
    own = materialise(own, "own")
    drop(some, counts, pairs, passages)
    rows_ = materialise(base.select("id", "path", "dir", "rk"), "rows").join(own, "rk", "left")
    speak = rows_.where("is_file AND dir IS NOT NULL").groupBy("dir", "own_license").agg(F.count("*").alias("n")).groupBy("dir").agg(F.min(F.struct(F.negate("n").alias("n"), "own_license")).alias("b")).select(F.col("dir").alias("up"), F.col("b.own_license").alias("given"))
    speak = materialise(speak, "speak")
    # ancestors of each directory, not of each row
    places = rows_.where("dir IS NOT NULL").select("dir").distinct().withColumn("steps", F.split("dir", "/"))
    chain = places.select("dir", F.explode(F.transform(F.sequence(F.lit(1), F.size("steps")), lambda k: F.struct(k.alias("depth"), F.array_join(F.slice("steps", F.lit(1), k), "/").alias("up")))).alias("a")).select("dir", "a.*")
    nearest = materialise(chain.join(speak, "up").groupBy("dir").agg(F.max_by("given", "depth").alias("given")), "nearest")
    out = rows_.join(nearest, "dir", "left")
    return out.select("id", "own_license", "own_score", F.coalesce("own_license", "given").alias("license"), F.when(F.col("own_license").isNotNull(), "own").when(F.col("given").isNotNull(), "inherited").otherwise("none").alias("origin"))


def op10_license_cosine(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    path = F.concat_ws("/", F.col("source"), F.col("lang"), F.col("doc_id").cast("string"))
    return scan_licenses(docs, F.when(F.col("source").isNotNull(), path)).withColumnRenamed("id", "doc_id")
