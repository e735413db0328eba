"""License scans: MinHash bands over overlapping text windows, then exact shingle containment. DataFrame functions only.

A template of n five-word shingles is looked for in windows of 1.5 n shingles that start every n / 2, so each place
where it may stand lies whole in some window. Every band takes the window's least hash under its own function; a
window is a candidate if one band's least hash is the template's. A window that holds 0.8 of the template's shingles
has a Jaccard similarity of 0.47 or more with it, so BANDS = 20 bands miss it with a probability under 1 - (1 - 0.53
** 20), three in a million; a window that holds all of a one-shingle template is missed by 0.5 ** 20. Candidates are
verified on the words themselves: the share of the template's shingles that the window holds must be 0.8 or more.

A band can only agree where the window has the template's own least shingle, so windows without one of the few
hundred least shingles are never built; this is exact, not a filter by guess. All of it is one narrow stage per
document up to the last grouping by (document, license, window).

Edge cases: null, empty and shorter texts have no shingles and no match; repeated rows are one document if they
share its id, and so are all rows without an id; an empty table gives an empty result; extra columns are ignored; texts of any length are scanned whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import non_null_text

SHINGLE, BANDS, CONTAINMENT = 5, 20, 0.8

#: Notices by which texts state their license.
TEMPLATES: dict[str, str] = {
    "mit-line": "Released under the MIT License.",
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-sa-4.0-line": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions",
    "apache-2.0": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "gpl-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "gpl-2.0": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
}


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(r"([\p{L}\p{N}]+)"), F.lit(1))


def hashes_of(words: Column) -> Column:
    """Hash of every run of SHINGLE words."""
    at = F.sequence(F.lit(0), F.size(words) - SHINGLE)
    return F.when(F.size(words) >= SHINGLE, F.transform(at, lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(SHINGLE)]))).otherwise(F.array().cast("array<bigint>"))


def strings_of(words: Column) -> Column:
    """Every run of SHINGLE words as a string."""
    at = F.sequence(F.lit(0), F.size(words) - SHINGLE)
    return F.when(F.size(words) >= SHINGLE, F.transform(at, lambda i: F.concat_ws(" ", *[F.get(words, i + k) for k in range(SHINGLE)]))).otherwise(F.array().cast("array<string>"))


def band(h: Column, number: Column) -> Column:
    return F.xxhash64(h, number)


def template_table(spark, templates: dict[str, str], bands: int = BANDS) -> DataFrame:
    """(license, n, width, stride, shingles array<string>, band, least, h): a row per template and band; h has the least
    hash of the band, `least` is that hash."""
    rows = spark.createDataFrame([(k, v) for k, v in templates.items()], "license string, text string").select("license", words_of(F.col("text")).alias("words"))
    own = rows.select("license", F.array_distinct(strings_of(F.col("words"))).alias("shingles"), F.array_distinct(hashes_of(F.col("words"))).alias("hs")).where(F.size("shingles") > 0)
    per_band = own.select("*", F.explode(F.sequence(F.lit(0), F.lit(bands - 1))).alias("band"))
    least = per_band.withColumn("best", F.array_min(F.transform("hs", lambda h: F.struct(band(h, F.col("band")).alias("least"), h.alias("h")))))
    n = F.size("shingles")
    return least.select("license", n.alias("n"), F.ceil(n * 1.5).cast("int").alias("width"), F.ceil(n / 2).cast("int").alias("stride"), "shingles", "band", "best.least", "best.h")


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, containment: float = CONTAINMENT, bands: int = BANDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, license, containment double, first_word int, n_windows int): a row per document and license it states.

    containment is the best window's, first_word the first word of the first verified window, n_windows how many.
    """
    templates = TEMPLATES if templates is None else templates
    spark = docs.sparkSession
    known = template_table(spark, templates, bands)
    rows = known.select("h", "width").distinct().collect()  # at most templates x bands, whatever the input
    least, width = list({r["h"] for r in rows}), max((r["width"] for r in rows), default=1)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), words_of(non_null_text(text_col)).alias("words")).withColumn("hashes", hashes_of(F.col("words")))
    hits = F.filter(F.transform("hashes", lambda h, i: F.when(h.isin(least) if least else F.lit(False), i)), lambda i: i.isNotNull())
    # around a hit: all windows that hold it lie within `width` shingles on either side
    begin = lambda i: F.greatest(i - width, F.lit(0))
    near = F.transform(hits, lambda i: F.struct(i.alias("at"), begin(i).alias("begin"), F.slice("hashes", begin(i) + 1, F.lit(2 * width + 1)).alias("hashes"), F.slice("words", begin(i) + 1, F.lit(2 * width + SHINGLE)).alias("words")))
    found = texts.select("doc_id", F.explode(near).alias("x")).select("doc_id", "x.*")
    met = found.withColumn("h", F.get("hashes", F.col("at") - F.col("begin"))).join(F.broadcast(known), "h")
    lowest = F.greatest(F.floor((F.col("at") - F.col("width")) / F.col("stride")).cast("int") + 1, F.lit(0))
    windows = met.withColumn("window", F.explode(F.sequence(lowest, F.floor(F.col("at") / F.col("stride")).cast("int"))))
    start = F.col("window") * F.col("stride")
    offset = start - F.col("begin") + 1
    agrees = F.array_min(F.transform(F.slice("hashes", offset, F.col("width")), lambda h: band(h, F.col("band")))) == F.col("least")
    shingles = strings_of(F.slice("words", offset, F.col("width") + SHINGLE - 1))
    checked = windows.where(agrees).withColumn("containment", F.size(F.array_intersect("shingles", shingles)) / F.col("n")).where(F.col("containment") >= containment)
    once = checked.groupBy("doc_id", "license", "window").agg(F.max("containment").alias("containment"), F.min(start).alias("first_word"))
    return once.groupBy("doc_id", "license").agg(F.max("containment").alias("containment"), F.min("first_word").cast("int").alias("first_word"), F.count("*").cast("int").alias("n_windows"))


