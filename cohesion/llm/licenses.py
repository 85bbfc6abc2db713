"""License scan: sparse TF-IDF cosine of headers and licence texts to templates, then inheritance from the nearest ancestor folder.

Compared are single lines, which may hold a short notice, and paragraphs, that is runs of lines without a blank one between, which may
hold a header over several lines or a part of a whole licence file. Marks of comments are no terms, so they do not count.

Native DataFrame functions only. Terms are lower-case runs of letters and digits (with inner dots). Weights are counts
times ln((1 + templates) / (1 + templates with the term)) + 1, so a line can be scored without corpus statistics.
Lines that cannot reach the threshold are dropped before any shuffle: a line's cosine is at most the length of the part of the
template's unit vector that it shares, so of each template the terms are listed without which that part is too short; and the others must
reach the threshold when unknown terms count once. Both come from the templates and the threshold, so no match is lost.

Null text has no license of its own; null paths inherit nothing; repeated rows are scored each; empty tables give no
rows; ties go to the first license name.
"""

from __future__ import annotations

import math
import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle

# fixed values: short public notices, then headers and grants of whole licence files
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0",
    "MIT": "Released under the MIT License",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3",
    "BSD-3-Clause": "Redistribution and use in source and binary forms are permitted under the BSD 3-Clause License",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0",
    "CC-BY-4.0": "Licensed under CC BY 4.0",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0",
    "CC0-1.0": "Dedicated to the public domain under CC0 1.0 Universal",
}
LONG = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "GPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
}
TERM = r"[a-z0-9]+(?:\.[a-z0-9]+)*"


def weights(templates) -> tuple[list[tuple[str, str, float]], dict[str, float], float]:
    """(license, term, unit weight) rows, idf by term, idf of unknown terms."""
    templates = list(templates.items()) if isinstance(templates, dict) else list(templates)
    counts = [(k, Counter(re.findall(TERM, v.lower()))) for k, v in templates]
    held = Counter(t for _, c in counts for t in c)
    idf = {t: math.log((1 + len(counts)) / (1 + n)) + 1 for t, n in held.items()}
    rows = []
    for name, c in counts:
        norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in c.items()))
        rows += [(name, t, n * idf[t] / norm) for t, n in c.items()]
    return rows, idf, math.log(1 + len(counts)) + 1


def needed(rows: list[tuple[str, str, float]], threshold: float) -> set[str]:
    """Terms of which a line holds at least one if its cosine to some template reaches the threshold."""
    room = max(0.0, threshold - 1e-6) ** 2
    out = set()
    for name in {r[0] for r in rows}:
        spare, of = room, [(t, w) for k, t, w in rows if k == name]
        # terms of many templates, then short ones, are the common ones: they are left out while the rest stays needed
        for t, w in sorted(of, key=lambda x: (-sum(t == x[0] for _, t, _ in rows), len(x[0]), x[0])):
            if w * w < spare:
                spare -= w * w
            else:
                out.add(t)
    return out


def within_reach(lines: DataFrame, rows: list[tuple[str, str, float]], idf: dict[str, float], other: float, threshold: float) -> DataFrame:
    """Lines whose cosine could reach the threshold: unknown terms count once in the norm, which is at most the true one."""
    known = F.array(*map(F.lit, idf))
    value = F.create_map(*[F.lit(x) for pair in idf.items() for x in pair])
    x = lines.withColumn("all", F.regexp_extract_all(F.lower("s"), F.lit(f"({TERM})")))
    x = x.withColumn("held", F.filter("all", lambda t: F.array_contains(known, t))).withColumn("far", F.size(F.array_except("all", known)))
    x = x.withColumn("part", F.transform(F.array_distinct("held"), lambda t: F.struct(t.alias("t"), ((F.size("held") - F.size(F.array_remove("held", t))) * value[t]).alias("x"))))
    x = x.withColumn("low", F.aggregate("part", F.lit(0.0), lambda a, e: a + e["x"] * e["x"]) + F.col("far") * F.lit(other**2))

    def dot(name):
        unit = F.create_map(*[F.lit(v) for k, t, w in rows if k == name for v in (t, w)])
        return F.aggregate("part", F.lit(0.0), lambda a, e: a + e["x"] * F.coalesce(unit[e["t"]], F.lit(0.0)))

    x = x.withColumn("top", F.array_max(F.array(*map(dot, sorted({r[0] for r in rows})))))
    # exploding, unlike a filter, is not pushed below the columns it needs
    return x.withColumn("in", F.explode(F.when(F.col("top") >= max(0.0, threshold - 1e-6) * F.sqrt("low"), F.array(F.lit(1))))).select(lines.columns)


def scored(units: DataFrame, templates, threshold: float) -> DataFrame:
    """(path, license, cosine) of the units (path, s) that reach the threshold."""
    spark, (rows, idf, other) = units.sparkSession, weights(templates)
    template = F.broadcast(spark.createDataFrame(rows, "license string, term string, w double"))
    known = F.broadcast(spark.createDataFrame(list(idf.items()), "term string, idf double"))
    some = "|".join(re.escape(t) for t in sorted(needed(rows, threshold)))
    lines = within_reach(units.where(F.lower("s").rlike(f"(?<![a-z0-9])(?:{some})(?![a-z0-9])")), rows, idf, other, threshold)
    # a copy of a file's path may repeat: a unit is one row, told apart by its own id; the few that are left are written, as both sides of
    # the join below would look for them in all texts
    lines = settle(lines.withColumn("uid", F.monotonically_increasing_id()), "lines")
    terms = lines.select("path", "uid", F.explode(F.regexp_extract_all(F.lower("s"), F.lit(f"({TERM})"))).alias("term"))
    tf = terms.groupBy("path", "uid", "term").agg(F.count(F.lit(1)).alias("n")).join(known, "term", "left").withColumn("x", F.col("n") * F.coalesce("idf", F.lit(other)))
    norm = tf.groupBy("path", "uid").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    dots = tf.join(template, "term").groupBy("path", "uid", "license").agg(F.sum(F.col("x") * F.col("w")).alias("dot"))
    return dots.join(norm, ["path", "uid"]).withColumn("cosine", F.round(F.col("dot") / F.col("norm"), 9)).where(F.col("cosine") >= threshold).select("path", "license", "cosine")


def direct(files: DataFrame, templates=TEMPLATES, threshold: float = 0.6, long_templates=LONG) -> DataFrame:
    """path, license, cosine: the best template of each file that has a matching line, or a paragraph matching a long template."""
    text = files.select("path", F.coalesce("text", F.lit("")).alias("text"))
    hits = scored(text.select("path", F.explode(F.split("text", r"\R")).alias("s")), templates, threshold)
    if long_templates:
        parts = F.split(F.regexp_replace("text", r"\R", "\n"), r"\n[^\p{L}\p{N}\n]*(?=\n)")
        several = text.where(F.col("text").rlike(r"\R")).select("path", F.explode(parts).alias("s")).unionByName(text.where(~F.col("text").rlike(r"\R")).select("path", F.col("text").alias("s")))
        hits = hits.unionByName(scored(several, long_templates, threshold))
    return hits.groupBy("path").agg(F.min(F.struct((-F.col("cosine")).alias("c"), "license")).alias("b")).select("path", "b.license", (-F.col("b.c")).alias("cosine"))


def folders(path):
    """The folders above a path, nearest first, with their distance."""
    parts = F.split(path, "/")
    n = F.size(parts)
    return F.when(n > 1, F.transform(F.sequence(F.lit(1), n - 1), lambda i: F.struct(i.alias("up"), F.array_join(F.slice(parts, 1, n - i), "/").alias("folder"))))


def scan(files: DataFrame, is_license=None, templates=TEMPLATES, threshold: float = 0.6, long_templates=LONG) -> DataFrame:
    """path, license, cosine, origin ('header', 'folder' or 'none'), license_folder of every file.

    is_license tells which files (columns path, text) speak for their folder; by default those named LICENSE or COPYING.
    """
    files = files.select(F.col("path").cast("string").alias("path"), F.col("text").cast("string").alias("text"))
    is_license = F.col("path").rlike(r"(?i)(^|/)(licen[sc]e|copying)[^/]*$") if is_license is None else is_license
    own = settle(direct(files, templates, threshold, long_templates), "licenses")
    speaking = files.where(is_license).select("path").distinct().join(own, "path").select(F.expr("regexp_replace(path, '/?[^/]*$', '')").alias("folder"), "license", "cosine")
    by_folder = speaking.groupBy("folder").agg(F.min(F.struct((-F.col("cosine")).alias("c"), "license")).alias("b")).select("folder", F.col("b.license").alias("from_license"), (-F.col("b.c")).alias("from_cosine"))
    # folders, not files, are matched with their ancestors
    places = files.select(F.expr("regexp_replace(path, '/?[^/]*$', '')").alias("place")).where("place is not null").distinct()
    above = places.select("place", F.explode(F.array_append(folders(F.concat("place", F.lit("/x"))), F.struct(F.lit(2**30).alias("up"), F.lit("").alias("folder")))).alias("f")).select("place", "f.up", "f.folder")
    near = above.join(by_folder, "folder").groupBy("place").agg(F.min_by(F.struct("folder", "from_license", "from_cosine"), "up").alias("i")).select("place", "i.*")
    x = files.select("path", F.expr("regexp_replace(path, '/?[^/]*$', '')").alias("place")).join(own, "path", "left").join(near, "place", "left")
    origin = F.when(F.col("license").isNotNull(), "header").when(F.col("from_license").isNotNull(), "folder").otherwise("none")
    return x.select("path", F.coalesce("license", "from_license").alias("license"), F.coalesce("cosine", "from_cosine", F.lit(0.0)).alias("cosine"), origin.alias("origin"), F.when(origin == "folder", F.col("folder")).alias("license_folder"))
