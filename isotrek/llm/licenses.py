"""Operator 10: licence scans (DataFrame functions only).

Of every file that speaks of a licence, the whole text, its blocks (a header is
one), its lines and its sentences are compared with templates by the cosine of sparse
TF-IDF vectors, whose document frequencies count all such parts of the corpus,
for all their terms. Equal parts are compared once. A directory has the licence of its
licence file; a file that names none itself inherits from its nearest
ancestor directory, found by joins on path prefixes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isotrek.llm.tables import written

#: Usual statements, opening sentences and short whole texts of the licences, by SPDX identifier.
TEMPLATES = (
    (
        "MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: "
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. "
        "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    ),
    (
        "ISC",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. "
        "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    ),
    (
        "BSD-2-Clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
        "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
        "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    ),
    (
        "BSD-3-Clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
        "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
        "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
        "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    ),
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT license."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License, version 3 of the License."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "This library is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met."),
    ("BSD-3-Clause", "Released under the BSD 3-Clause License."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("ISC", "Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC0-1.0", "Dedicated to the public domain under CC0 1.0."),
)
#: Words without which a part isn't compared.
CUE = r"(?i)licen[sc]e|\bCC0\b|\bCC BY|SPDX|public domain|permission|redistribut"
#: Names of files that give their directory its licence.
LICENSE_FILES = r"(?i)^(un)?licen[sc]e|^copying|^notice"
#: Columns that the result has of its own; a file's columns of these names are replaced.
RESULT = ("license", "license_from", "license_path", "similarity")


def is_license_file(path: Column) -> Column:
    return F.coalesce(F.regexp_extract(path, r"[^/]*$", 0).rlike(LICENSE_FILES), F.lit(False))


def parts(text: Column) -> Column:
    """The whole of a text, its blocks between blank lines, its lines and its sentences that hold a cue, lower case, each once."""
    ways = (r"\n\s*\n", r"\n", r"\n|(?<=[.;!?])\s+")
    every = F.concat(F.array(text), *(F.split(text, way) for way in ways))
    return F.array_distinct(F.transform(F.filter(every, lambda s: s.rlike(CUE)), lambda s: F.lower(F.trim(s))))


def terms(part: Column) -> Column:
    return F.regexp_extract_all(part, F.lit(r"([a-z0-9][a-z0-9+-]*(?:\.[0-9]+)*)"), F.lit(1))


def license_matches(files: DataFrame, threshold: float = 0.6, path_col: str = "path", text_col: str = "text") -> DataFrame:
    """(path, license, similarity, sentence): the best template of each path that reaches ``threshold``, and the part that does.

    Ties go to the licence first by name, then to the part first by text. Files of equal path
    count as one; those without a path, and null texts, match nothing; an empty table gives
    no rows. Equal parts are one vector; frequencies count each of them as often as it stands.
    """
    spark = files.sparkSession
    cued = files.where(F.col(text_col).rlike(CUE) & F.col(path_col).isNotNull()).select(F.col(path_col).alias("path"), F.explode(parts(F.col(text_col))).alias("sentence"))
    key = [F.xxhash64("sentence").alias("k1"), F.xxhash64("sentence", F.lit(1)).alias("k2")]
    cued = written(cued.select("path", *key, terms(F.col("sentence")).alias("terms"), "sentence").where(F.size("terms") > 0), "cued")
    own = ["k1", "k2"]
    vectors = written(cued.groupBy(*own).agg(F.count(F.lit(1)).alias("times"), F.first("terms").alias("terms")).select(*own, "times", F.explode("terms").alias("term")).groupBy(*own, "times", "term").agg(F.count(F.lit(1)).alias("tf")), "vectors")
    every = cued.count()
    idf = F.log((F.lit(every) + 1.0) / (F.coalesce("df", F.lit(0)) + 1.0)) + 1.0
    frequency = written(vectors.groupBy("term").agg(F.sum("times").alias("df")), "frequency")
    weighted = written(vectors.join(frequency, "term").select(*own, "term", (F.col("tf") * idf).alias("w")), "weighted")
    models = spark.createDataFrame([(n, name, text.lower()) for n, (name, text) in enumerate(TEMPLATES)], "template int, license string, sentence string")
    model = models.select("template", "license", F.explode(terms(F.col("sentence"))).alias("term")).groupBy("template", "license", "term").agg(F.count(F.lit(1)).alias("tf"))
    model = model.join(frequency, "term", "left").select("template", "license", "term", (F.col("tf") * idf).alias("m"))
    lengths = model.groupBy("template").agg(F.sqrt(F.sum(F.col("m") * F.col("m"))).alias("length"))
    model = written(model.join(lengths, "template").select("template", "license", "term", (F.col("m") / F.col("length")).alias("m")), "model")
    # the model has a few hundred rows, as TEMPLATES has them
    dots = weighted.join(F.broadcast(model), "term").groupBy(*own, "template", "license").agg(F.sum(F.col("w") * F.col("m")).alias("dot"))
    norms = weighted.groupBy(*own).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    scored = dots.join(norms, own).select(*own, "license", F.round(F.col("dot") / F.col("norm"), 6).alias("similarity")).where(F.col("similarity") >= threshold)
    best = written(scored.groupBy(*own).agg(F.min(F.struct((-F.col("similarity")).alias("s"), "license")).alias("b")).select(*own, "b.s", "b.license"), "best")
    top = F.min(F.struct("s", "license", "sentence")).alias("top")
    return cued.select("path", *own, "sentence").join(best, own).groupBy("path").agg(top).select("path", F.col("top.license").alias("license"), (-F.col("top.s")).alias("similarity"), F.col("top.sentence").alias("sentence"))


def parent(path: Column) -> Column:
    """The directory of a path; that of a bare name is the root, an empty string."""
    return F.regexp_replace(F.when(path.contains("/"), path).otherwise(F.lit("/")), r"/[^/]*$", "")


def ancestors(directory: Column) -> Column:
    """The directory and all above it up to the root, each with its depth."""
    names = F.filter(F.split(directory, "/"), lambda x: x != "")
    return F.transform(F.sequence(F.lit(0), F.size(names)), lambda k: F.struct(k.alias("depth"), F.array_join(F.slice(names, 1, k), "/").alias("directory")))


def with_inheritance(files: DataFrame, matches: DataFrame, is_license_file: Column) -> DataFrame:
    """files: (path, ...), its columns of RESULT's names left out. Adds license, license_from (header, inherited or none), license_path and similarity.

    A directory has the licence of its licence file, the first by path of
    several. Ancestors are looked up once for each directory, not for each file. Rows may
    repeat a path; a row without one has no licence.
    """
    plain = files.drop(*RESULT)
    mine = matches.select("path", F.struct("license", "similarity").alias("_own"))
    directory = F.array_join(F.filter(F.split(parent(F.col("path")), "/"), lambda x: x != ""), "/")
    own = written(plain.join(mine, "path", "left").withColumns({"_directory": directory, "_declares": is_license_file}), "own-licenses")
    declared = own.where(F.col("_own").isNotNull() & F.col("_declares")).groupBy("_directory").agg(F.min(F.struct("path", "_own.license")).alias("d")).select(F.col("_directory").alias("directory"), F.col("d.path").alias("license_path"), F.col("d.license").alias("inherited"))
    above = own.where("path is not null").select("_directory").distinct().select(F.col("_directory").alias("below"), F.explode(ancestors(F.col("_directory"))).alias("a")).select("below", "a.depth", "a.directory")
    nearest = above.join(declared, "directory").groupBy("below").agg(F.max_by(F.struct("inherited", "license_path"), "depth").alias("_nearest"))
    nearest = written(nearest.select(F.col("below").alias("_directory"), "_nearest"), "nearest")
    joined = own.join(nearest, "_directory", "left")
    source = F.when(F.col("_own").isNotNull(), "header").when(F.col("_nearest").isNotNull(), "inherited").otherwise("none")
    return joined.select(*plain.columns, F.coalesce("_own.license", "_nearest.inherited").alias("license"), source.alias("license_from"), F.when(F.col("_own").isNotNull(), F.col("path")).otherwise(F.col("_nearest.license_path")).alias("license_path"), F.col("_own.similarity").alias("similarity"))
