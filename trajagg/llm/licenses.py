"""License scans: MinHash over overlapping word windows and a least-hash cover find templates, exact shingle containment confirms them.

Words are runs of [a-z0-9] after A-Z are lower-cased; shingles are five words.  A text's shingle hashes are cut into windows of ``WINDOW`` shingles, each
begun ``STRIDE`` after the one before; a window's minima under ``SEEDS`` are its bands of one row each.  A template has the minima of its own windows at
*every* offset, of its beginnings and of its ends, so text windows that begin or end inside a copy are met too.  That alone can miss a copy.  So each template
of whose distinct shingles k may be missing is also looked up by its k + 1 least hashes: a text without all of these misses too many, so every text that
holds enough becomes a candidate.  Candidates are confirmed if the text holds ``percent`` of the template's distinct shingles.

Up to ``LITERALS`` templates are literals and all steps are expressions on one row: no join, no shuffle.  More templates are tables, joined by their keys with the
rows that share one; both ways report the same.  No Python in either.

Edge cases: null texts and texts below five words match nothing; repeated rows are rows of their own; ties in containment are all reported; an empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, lower_ascii

WINDOW, STRIDE, PERCENT, LITERALS = 16, 8, 80, 100
SEEDS = (0x2545F4914F6CDD1D, 0x1B873593CC9E2D51, 0x5BD1E9955BD1E995, 0x3C6EF372FE94F82B, 0x27D4EB2F165667C5, 0x4CF5AD432745937F)

#: Public license notices.
TEMPLATES = {
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0.",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "mit-line": "Released under the MIT License.",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. "
    "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software "
    "distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "mit-permission": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "
    "\"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, "
    "sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "bsd-redistribution": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "gpl-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
    "the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
}


def words_of(text):
    return F.filter(F.split(F.regexp_replace(lower_ascii(F.coalesce(text, F.lit(""))), "[^a-z0-9]+", " "), " "), lambda w: w != "")


def shingles_of(words):
    """Hashes of all five-word shingles, in order."""
    at = F.sequence(F.lit(0), F.greatest(F.size(words) - 5, F.lit(0)))
    every = F.transform(at, lambda i: F.xxhash64(*(F.get(words, i + k) for k in range(5))))
    return F.when(F.size(words) >= 5, every).otherwise(F.array().cast("array<bigint>"))


def minima_of(shingles, stride: int = STRIDE):
    """The minima of all windows under all seeds, in one array."""
    at = F.sequence(F.lit(1), F.greatest(F.size(shingles), F.lit(1)), F.lit(stride))
    return _minima(F.transform(at, lambda i: F.slice(shingles, i, F.lit(WINDOW))))


def beginnings_of(shingles):
    """The minima of the first 1, 2, ... ``WINDOW - 1`` shingles under all seeds, in one array."""
    return _minima(F.transform(F.sequence(F.lit(1), F.lit(WINDOW - 1)), lambda k: F.slice(shingles, F.lit(1), k)))


def _minima(windows):
    return F.flatten(F.transform(windows, lambda w: F.array(*(F.array_min(F.transform(w, _seeded(s))) for s in SEEDS))))


def _seeded(seed: int):
    return lambda h: F.xxhash64(F.lit(seed), h)


def template_index(spark, templates: dict[str, str], percent: int = PERCENT):
    """[(name, distinct shingles, cover, keys)] of the templates, by the same expressions as the texts'.  A text that holds enough holds one of the cover."""
    rows = spark.createDataFrame(list(templates.items()), "name string, text string").withColumn("s", shingles_of(words_of(F.col("text"))))
    rows = rows.select("name", F.array_distinct("s").alias("d"), F.array_union(minima_of(F.col("s"), 1), beginnings_of(F.col("s"))).alias("m"))
    out = []
    for r in rows.orderBy("name").collect():  # a row for each template
        spare = len(r["d"]) * (100 - percent) // 100  # so many may be missing
        out.append((r["name"], r["d"], sorted(r["d"])[: spare + 1], [k for k in r["m"] if k is not None]))
    return out


def scan(docs: DataFrame, templates: dict[str, str] | None = None, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text", literals: int = LITERALS) -> DataFrame:
    """``doc_id, n_words, licenses, containment`` for each row: the names of the templates it holds, in order, and the largest share held (0 if none)."""
    index = template_index(docs.sparkSession, templates or TEMPLATES, percent)
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"), words_of(F.col(text_col)).alias("w"))
    rows = rows.select("id", "th", F.size("w").cast("long").alias("n_words"), shingles_of(F.col("w")).alias("s"))
    found = found_by_literals(rows, index, percent) if len(index) <= literals else found_by_join(rows, index, percent)
    return found.select(
        F.col("id").alias(id_col), "n_words", F.array_join(F.transform("found", lambda x: x["name"]), ",").alias("licenses"),
        F.coalesce(F.array_max(F.transform("found", lambda x: x["share"])), F.lit(0.0)).alias("containment"),
    )


def found_by_literals(rows: DataFrame, index, percent: int) -> DataFrame:
    """``id, n_words, found``: one expression for each template, no join."""
    longs = lambda values: F.from_json(F.lit("[" + ",".join(map(str, values)) + "]"), "array<bigint>")
    covers = longs(sorted({h for _, _, c, _ in index for h in c}))
    minima = longs(sorted({k for _, _, _, m in index for k in m}))
    rows = rows.withColumn("near", F.array_intersect("s", covers)).withColumn("keys", F.array_intersect(minima_of(F.col("s")), minima))
    found = []
    for name, s, c, m in index:
        candidate = F.arrays_overlap("near", longs(c)) | F.arrays_overlap("keys", longs(m))
        held = F.size(F.array_intersect(longs(s), "s"))
        share = F.when(F.when(F.size("near") + F.size("keys") > 0, candidate) & (held * 100 >= percent * len(s)), held / F.lit(float(len(s))))
        found.append(F.when(share.isNotNull(), F.struct(F.lit(name).alias("name"), share.alias("share"))))
    return rows.select("id", "n_words", F.filter(F.array(*found), lambda x: x.isNotNull()).alias("found"))


def found_by_join(rows: DataFrame, index, percent: int) -> DataFrame:
    """The same for very many templates: their keys and shingles are tables; only rows that share a key with a template are joined with it."""
    spark = rows.sparkSession
    keys = spark.createDataFrame([(k, name) for name, _, c, m in index for k in {*c, *m}], "key long, name string")
    held = spark.createDataFrame([(name, list(s)) for name, s, _, _ in index], "name string, whole array<bigint>")
    own = rows.select("id", "th", "s", F.explode(F.array_union("s", F.filter(minima_of(F.col("s")), lambda h: h.isNotNull()))).alias("key"))
    pairs = own.drop("s").join(keys, "key").select("id", "th", "name").distinct()
    texts = rows.select(F.col("id").alias("of"), F.col("th").alias("hash"), "s").join(pairs.select(F.col("id").alias("i"), F.col("th").alias("t")).distinct(), F.col("of").eqNullSafe(F.col("i")) & (F.col("hash") == F.col("t")), "left_semi")
    texts = texts.dropDuplicates(["of", "hash"])  # rows that repeat hold the same
    pairs = pairs.join(held, "name").join(texts, F.col("id").eqNullSafe(F.col("of")) & (F.col("th") == F.col("hash")))
    pairs = pairs.withColumn("held", F.size(F.array_intersect("whole", "s"))).filter(F.col("held") * 100 >= percent * F.size("whole"))
    one = F.struct("name", (F.col("held") / F.size("whole").cast("double")).alias("share"))
    found = pairs.groupBy(F.col("id").alias("of"), F.col("th").alias("hash")).agg(F.sort_array(F.collect_list(one)).alias("found"))  # at most one for each template
    none = F.array().cast(found.schema["found"].dataType)
    return rows.drop("s").join(found, F.col("id").eqNullSafe(F.col("of")) & (F.col("th") == F.col("hash")), "left").select("id", "n_words", F.coalesce("found", none).alias("found"))


def op9_license_scan(spark, sf_dir):
    return scan(documents(spark, sf_dir))


def _oracle() -> str:
    quoted = ", ".join("('{}', '{}')".format(n, t.replace("'", "''")) for n, t in sorted(TEMPLATES.items()))
    words = "list_filter(string_split(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^a-z0-9]+', ' ', 'g'), ' '), lambda x: x <> '')"
    grams = "list_distinct(list_transform(range(1, greatest(len(w) - 3, 1)), lambda i: array_to_string(w[i:i+4], ' ')))"
    return f"""
WITH t AS (SELECT name, {grams} AS g FROM (SELECT name, {words} AS w FROM (VALUES {quoted}) v(name, text))),
d AS (SELECT doc_id, len(w) AS n_words, {grams} AS g FROM (SELECT doc_id, {words} AS w FROM documents)),
m AS (SELECT doc_id, name, len(list_intersect(t.g, d.g)) / len(t.g)::DOUBLE AS share FROM d, t
      WHERE len(list_intersect(t.g, d.g)) * 100 >= {PERCENT} * len(t.g))
SELECT d.doc_id, d.n_words::BIGINT AS n_words, coalesce(string_agg(name, ',' ORDER BY name), '') AS licenses, coalesce(max(share), 0.0) AS containment
FROM d LEFT JOIN m USING (doc_id) GROUP BY ALL"""


ORACLE = _oracle().replace("GROUP BY ALL", "GROUP BY d.doc_id, d.n_words")
