"""Licence notices in texts: MinHash bands over overlapping windows retrieve templates, then exact containment; DataFrame functions only.

Texts and templates become words of letters and digits in lower case, and shingles of `shingle` words.
For a template of m words the windows are 5m/4 words wide and a quarter of m apart, so that
every occurrence lies whole in some window. A one-row MinHash band of a window agrees with the template's if the least hash is the same, which
means that the window holds the very shingle that gives the template's least hash. So the band table (shingle, band, template) is joined with the
shingles of the texts: only windows around a hit can agree in that band, and only in those the band's least hash is computed. The number of bands
follows from the least Jaccard similarity that a match can have, so that at most `miss` of the matches agree in no band.
A retrieved template matches if the window contains at least `containment` of its shingles.

The cost of a text doesn't depend on the number of templates: its shingles are looked up in one hash set of all bands' shingles, and only
hits, with the shingles around them, are joined. Templates are rules: their bands' shingles (templates times bands) are in the plan.
Shingles are told apart by 64-bit hashes. Null or empty text: no licence. An empty table gives no rows, no templates no licence. Repeated rows are
scanned one by one, long texts whole; equal texts have equal matches, so that these are kept by the text's hash. Extra columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, read_table
from .line_quality import _let

#: Public licence notices; fixed values.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0',
    "MIT": "Released under the MIT License.",
    "MIT-grant": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction',
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "BSD": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
}


def _words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), "[^\\p{L}\\p{N}]+"), lambda x: x != "")


def _shingles(words: Column, k: int) -> Column:
    def from_words(w: Column) -> Column:
        return F.when(F.size(w) < k, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(0), F.size(w) - k), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(k)])))

    return _let(words, from_words)


def _width(m, shingle: int):
    """Shingles of a window for a template of m words."""
    return m + F.greatest(F.lit(1), F.floor(m / 4)) - shingle + 1


def bands_for(m: int, shingle: int, containment: float, miss: float) -> int:
    """Bands of which one agrees at least, but for `miss` of the windows that contain as much of a template of m words."""
    items, width = m - shingle + 1, m + max(1, m // 4) - shingle + 1
    shared = math.ceil(containment * items)
    least = shared / (items + width - shared)
    return 1 if least >= 1 else max(1, math.ceil(math.log(miss) / math.log(1 - least)))


def template_table(spark: SparkSession, templates: dict[str, str], shingle: int, containment: float, miss: float) -> DataFrame:
    """name, m (words), items (distinct shingles) and bands: the least hash of each, with the shingle that gives it."""
    words = spark.createDataFrame(list(templates.items()), "name string, body string").select("name", _words(F.col("body")).alias("w"))
    items = words.select("name", F.size("w").alias("m"), F.array_distinct(_shingles(F.col("w"), shingle)).alias("items")).filter(F.size("items") > 0)
    most = max((bands_for(max(shingle, len(t.split())), shingle, containment, miss) for t in templates.values()), default=1)
    bands = F.transform(F.sequence(F.lit(0), F.lit(most - 1)), lambda b: F.array_min(F.transform("items", lambda h: F.struct(F.xxhash64(h, b).alias("least"), h.alias("h")))))
    return items.withColumn("bands", bands)


_MATCHES = "array<struct<name:string,share:double,start:bigint>>"


def scan_licenses(docs: DataFrame, *, templates: dict[str, str] | None = None, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, containment: float = 0.8, miss: float = 0.002, store: Scratch | None = None) -> DataFrame:
    """doc_id, n_licenses and matches: an array of (name, share, start word) of the best window of each template that matches."""
    spark = docs.sparkSession
    store = store or Scratch(spark, "licence-scan")
    known = template_table(spark, TEMPLATES if templates is None else templates, shingle, containment, miss)
    known = store.keep(known, "templates")
    table = store.keep(known.select("name", "m", "items", F.posexplode("bands").alias("band", "b")).select("name", "m", "items", "band", F.col("b.least").alias("least"), F.col("b.h").alias("h")), "bands")
    minima = [r["h"] for r in table.select("h").distinct().collect()]  # templates times bands at most
    span = known.agg(F.max(_width(F.col("m"), shingle))).first()[0] or 1

    def hits(h: Column) -> Column:
        if not minima:
            return F.expr("cast(array() as array<struct<i:int,h:bigint,first:int,around:array<bigint>>>)")
        at = F.filter(F.sequence(F.lit(0), F.size(h) - 1), lambda i: F.get(h, i).isin(minima))
        first = lambda i: F.greatest(i - int(span) + 1, F.lit(0))
        found = F.transform(at, lambda i: F.struct(i.alias("i"), F.get(h, i).alias("h"), first(i).alias("first"), F.slice(h, first(i) + 1, F.lit(2 * int(span))).alias("around")))
        return F.when(F.size(h) > 0, found).otherwise(F.expr("cast(array() as array<struct<i:int,h:bigint,first:int,around:array<bigint>>>)"))

    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    scanned = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.xxhash64(text).alias("print"), _let(_shingles(_words(text), shingle), hits).alias("hits"))
    scanned = store.keep(scanned, "scanned")
    near = scanned.filter(F.size("hits") > 0).select("print", F.explode("hits").alias("x")).select("print", "x.*").join(table, "h")

    # The windows of the template that hold the hit; starts are multiples of the stride.
    width, stride = _width(F.col("m"), shingle), F.greatest(F.lit(1), F.floor(F.col("m") / 4))
    lowest = F.greatest(F.lit(0), F.ceil((F.col("i") - width + 1) / stride))
    starts = F.transform(F.sequence(lowest.cast("int"), F.floor(F.col("i") / stride).cast("int")), lambda k: (k * stride).cast("int"))
    windows = near.select("print", "name", "items", "band", "least", F.explode(starts).alias("start"), "first", "around", width.cast("int").alias("width"))
    windows = windows.withColumn("window", F.slice("around", F.col("start") - F.col("first") + 1, F.col("width")))
    agree = F.array_min(F.transform("window", lambda x: F.xxhash64(x, F.col("band")))) == F.col("least")
    share = F.size(F.array_intersect("window", "items")) / F.size("items")
    found = windows.filter(agree).select("print", "name", share.alias("share"), F.col("start").cast("bigint").alias("start")).filter(F.col("share") >= containment)
    best = found.groupBy("print", "name").agg(F.max(F.struct(F.col("share"), (-F.col("start")).alias("back"))).alias("b"))
    best = best.groupBy("print").agg(F.sort_array(F.collect_list(F.struct("name", F.col("b.share").alias("share"), (-F.col("b.back")).alias("start")))).alias("matches"))
    best = store.keep(best, "matches")
    none = F.expr(f"cast(array() as {_MATCHES})")
    told = scanned.filter(F.size("hits") > 0).select("doc_id", "print").join(best, "print", "left").select("doc_id", F.coalesce("matches", none).alias("matches"))
    out = scanned.filter(F.size("hits") == 0).select("doc_id", none.alias("matches")).unionByName(told)
    return out.select("doc_id", F.size("matches").cast("bigint").alias("n_licenses"), "matches")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan_licenses(read_table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_licenses", F.array_join(F.transform("matches", lambda x: x["name"]), ",").alias("licenses"), F.coalesce(F.array_max(F.transform("matches", lambda x: F.round(x["share"], 4))), F.lit(0.0)).alias("best_share"))
