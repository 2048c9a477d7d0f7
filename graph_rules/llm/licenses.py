"""Licence scan: TF-IDF cosine of notices and licence files to templates, then inheritance along directories. DataFrame functions only.

Lines with a licence word are notices; so are windows of a template's length that lie on the text as the template does,
licence word on licence word, whatever lines, comment marks or sentences they cross.  A file whose name says so (LICENSE,
COPYING, ...) is compared as a whole and by the same windows, so that a full text is found by its title, its grant or its
closing notice.  The template with the largest squared cosine times length of its vector wins: an exact short notice
yields to a longer text that contains it.  Terms are weighted by their rarity among the templates; a term of no template has the
largest weight, so it only lengthens the vector.  Dot products come from an equi-join of terms with
the template table, which is fixed and small.  A file without a notice of its own takes the licence of the nearest
ancestor directory with a licence file: directories, not files, are expanded to their ancestors.

Defined results: null or empty text has no notice; very long texts are searched whole; null path lies in no directory; other columns are ignored; ties go to the earlier template; rows that repeat (id, path, text) get equal results; an empty table gives no rows.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..plans.staging import Staged

THRESHOLD = 0.7
TRIGGER = r"(?i)licen[cs]e|copyright|spdx|permission\W+is\W+hereby|redistribution\W+and\W+use|public\W+domain|creative\W+commons|\bcc\W+by|\bcc0"
ANCHORS = ("license", "licensed", "copyright", "spdx", "permission", "redistribution", "public", "creative", "cc", "cc0")
FILE_NAME = r"(?i)(?:^|/)(?:licen[cs]e|copying|notice|unlicense)[^/]*$"
# fixed values: standard notices of common licences
TEMPLATES = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "SPDX-License-Identifier: GPL-3.0-or-later"),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("GPL-2.0", "SPDX-License-Identifier: GPL-2.0-only"),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("BSD-2-Clause", "Released under the BSD 2-Clause License."),
    ("ISC", "Released under the ISC License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    ("CC0-1.0", "Released under CC0 1.0 Universal, public domain dedication."),
    # notices and titles of full texts, and conditions that tell variants apart
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."),
    ("LGPL-3.0", "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("AGPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("BSD-2-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."),
    ("Apache-2.0", "Apache License Version 2.0, January 2004"),
    ("GPL-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"),
    ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("LGPL-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"),
    ("MPL-2.0", "Mozilla Public License Version 2.0"),
    ("CC-BY-4.0", "Creative Commons Attribution 4.0 International Public License"),
    ("CC-BY-SA-4.0", "Creative Commons Attribution-ShareAlike 4.0 International Public License"),
    ("CC-BY-NC-4.0", "Creative Commons Attribution-NonCommercial 4.0 International Public License"),
    ("CC0-1.0", "Creative Commons Legal Code CC0 1.0 Universal"),
)


def terms(text: Column) -> Column:
    """Lower-cased runs of letters and digits; a version number stays whole."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"[\p{L}0-9]++(?:\.[0-9]++)*+"), F.lit(0))


def _vectors(segments: DataFrame, keys: list[str], weights: DataFrame, default: Column) -> DataFrame:
    """(keys, term, weight, norm) of ``segments`` (keys, words)."""
    tf = segments.select(*keys, F.explode("words").alias("term")).groupBy(*keys, "term").agg(F.count("*").alias("tf"))
    weighted = tf.join(F.broadcast(weights), "term", "left").withColumn("w", (1 + F.log("tf")) * F.coalesce("idf", default))
    return weighted.select(*keys, "term", "w")


def template_table(spark: SparkSession, templates: tuple[tuple[str, str], ...] = TEMPLATES) -> tuple[DataFrame, DataFrame, float]:
    """(template, license, term, unit weight), (term, idf) and the weight of unknown terms."""
    import math

    rows = F.array(*[F.struct(F.lit(i).alias("template"), F.lit(k).alias("license"), F.lit(t).alias("text")) for i, (k, t) in enumerate(templates)])
    listed = spark.range(1, numPartitions=1).select(F.explode(rows).alias("t")).select("t.*").withColumn("words", terms(F.col("text")))
    n = len(templates)
    idf = listed.select("template", F.explode(F.array_distinct("words")).alias("term")).groupBy("term").agg(
        (F.lit(math.log(1 + n)) - F.log(F.count("*"))).alias("idf"))
    vectors = _vectors(listed, ["template", "license"], idf, F.lit(math.log(1 + n)))
    norm = vectors.groupBy("template").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return vectors.join(norm, "template").select("template", "license", "norm", "term", (F.col("w") / F.col("norm")).alias("u")), idf, math.log(1 + n)


def windows(texts: DataFrame, keys: list[str], templates) -> DataFrame:
    """(keys, segment, words): the stretches of ``texts`` (keys, words) on which a template would lie with an anchor on its equal."""
    places = set()
    for _, t in templates:
        own = re.findall(r"(?:[^\W\d_]|[0-9])+(?:\.[0-9]+)*", t.lower())
        at = [i for i, w in enumerate(own) if w in ANCHORS] or range(len(own))
        places |= {(own[i], i, len(own)) for i in at}
    listed = F.array(*[F.struct(F.lit(t).alias("term"), F.lit(o).alias("offset"), F.lit(n).alias("n")) for t, o, n in sorted(places)])
    anchors = texts.sparkSession.range(1, numPartitions=1).select(F.explode(listed).alias("a")).select("a.*")
    found = texts.select(*keys, "words", F.posexplode("words").alias("p", "term")).where(F.col("term").isin(sorted({t for t, _, _ in places}))).join(
        F.broadcast(anchors), "term")
    start = F.greatest(F.col("p") - F.col("offset"), F.lit(0))
    cut = F.slice("words", start + 1, F.col("p") - F.col("offset") + F.col("n") - start)
    return found.select(*keys, cut.alias("words")).distinct().select(*keys, F.xxhash64("words").alias("segment"), "words")


def _best(segments: DataFrame, spark: SparkSession, templates, threshold: float) -> DataFrame:
    """(row, kind, license, score) of the best template that reaches ``threshold`` over the segments (row, kind, segment, words) of a row."""
    unit, idf, unknown = template_table(spark, templates)
    keys = ["row", "kind", "segment"]
    vectors = _vectors(segments, keys, idf, F.lit(unknown))
    norm = vectors.groupBy(*keys).agg(F.sum(F.col("w") * F.col("w")).alias("sq"), F.collect_list(F.struct("term", "w")).alias("v"))
    dots = norm.select(*keys, "sq", F.explode("v").alias("e")).join(F.broadcast(unit), F.col("e.term") == F.col("term")).groupBy(
        *keys, "template", "license", "norm").agg((F.sum(F.col("e.w") * F.col("u")) / F.sqrt(F.first("sq"))).alias("score"))
    best = F.max_by(F.struct("license", "score"), F.struct(F.round(F.col("score") * F.col("score") * F.col("norm"), 9), F.expr("-template"))).alias("best")
    return dots.where(F.col("score") >= threshold).groupBy("row", "kind").agg(best).select("row", "kind", "best.*")


def scan_licenses(files: DataFrame, id_col: str = "doc_id", text_col: str = "text", path_col: str | None = "path",
                  threshold: float = THRESHOLD, templates: tuple[tuple[str, str], ...] = TEMPLATES) -> DataFrame:
    """(doc_id, license, score, basis) of every row; basis is file, header, inherited or none."""
    spark = files.sparkSession
    path = F.col(f"`{path_col}`") if path_col else F.lit(None).cast("string")
    text = F.coalesce(F.col("text"), F.lit(""))
    is_file = F.coalesce(F.col("path").rlike(FILE_NAME), F.lit(False))
    lines = F.filter(F.split(text, "\n", -1), lambda x: x.rlike(TRIGGER))
    rows = files.select(F.col(f"`{id_col}`").alias("doc_id"), path.cast("string").alias("path"), F.col(f"`{text_col}`").alias("text"))
    marked = rows.select(
        "doc_id", F.regexp_extract("path", r"^(.*)/[^/]*$", 1).alias("dir"), is_file.alias("is_file"),
        F.when(is_file | text.rlike(TRIGGER), F.sha2(F.to_json(F.struct("doc_id", "path", "text")), 256)).alias("row"),
        F.when(is_file, F.array(text)).when(text.rlike(TRIGGER), F.array_distinct(lines)).otherwise(F.array().cast("array<string>")).alias("segments"),
        F.when(is_file | text.rlike(TRIGGER), terms(text)).alias("words"))
    kept = Staged(marked, "notices").df
    once = kept.where((F.size("segments") > 0) | F.col("words").isNotNull()).dropDuplicates(["row"]).withColumn(
        "kind", F.when(F.col("is_file"), F.lit("file")).otherwise(F.lit("header")))
    segments = once.select("row", "kind", F.posexplode("segments").alias("segment", "notice")).select(
        "row", "kind", F.col("segment").cast("bigint").alias("segment"), terms(F.col("notice")).alias("words")).unionByName(
        windows(once.where("words is not null").select("row", "kind", "words"), ["row", "kind"], templates))
    own = Staged(_best(segments, spark, templates, threshold), "licences").df
    judged = kept.drop("segments", "words").join(own.select(F.col("row").alias("__row"), "kind", "license", "score"), F.col("row") == F.col("__row"), "left").drop("__row")
    granted = judged.where("kind = 'file'").groupBy(F.col("dir").alias("at")).agg(
        F.max_by(F.struct("license", "score"), F.struct("score", "row")).alias("grant"))
    # every directory once, with each of its ancestors; the longest one that grants wins
    steps = F.split(F.col("dir"), "/")
    ancestors = kept.where("dir is not null").select("dir").distinct().select("dir", F.explode(F.transform(
        F.sequence(F.lit(1), F.size(steps)), lambda i: F.array_join(F.slice(steps, F.lit(1), i), "/"))).alias("at"))
    nearest = ancestors.join(granted, "at").groupBy(F.col("dir").alias("__dir")).agg(F.max_by("grant", F.char_length("at")).alias("grant"))
    out = judged.join(nearest, F.col("dir") == F.col("__dir"), "left")
    return out.select(
        "doc_id", F.coalesce("license", "grant.license").alias("license"), F.coalesce("score", "grant.score").alias("score"),
        F.when(F.col("license").isNotNull(), F.col("kind")).when(F.col("grant").isNotNull(), F.lit("inherited")).otherwise(F.lit("none")).alias("basis"))
