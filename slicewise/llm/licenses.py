"""License scan: MinHash bands over text windows retrieve templates, exact shingle containment verifies them.

All in DataFrame functions. A text's lower-cased words give shingles of 3 words. A window is two neighbouring shingles, one
starting at each shingle of a text as of a template, and has ``BANDS`` minhashes (bands of one row). A passage that quotes
one whole window of a template has that very window, so every band retrieves the template with probability 1. Of n >= 2 shingles in
a row with a fifth missing some two neighbours remain (0.8 n in at most 0.2 n + 1 runs), so a quote in the template's order is never
missed; where the shingles lie scattered over a text a window still shares a shingle with the template's, a similarity of 1/3
a band. A template is reported when ``share`` percent of its distinct shingles are in the text's set. Templates are worked in
batches of at most ``BATCH`` distinct shingles, one pass over the texts each, so that no plan or broadcast outgrows that.

Defined results: null texts and texts without words match nothing; texts or templates of one or two words have one
shingle, the whole; rows repeated under one key give one row a template, with the highest containment.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_GAP, computed, let

BANDS = 3
SHINGLE = 3
BATCH = 5_000
SHARE = 80
# fixed values: short notices of common public licenses
TEMPLATES = (
    ("apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("apache-2.0-header", "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License."),
    ("bsd-3-clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:"),
    ("cc-by-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0."),
    ("gpl-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("gpl-3.0-header", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation"),
    ("mit", "Released under the MIT License."),
    ("mit-grant", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
)


def template_table(spark: SparkSession, templates=TEMPLATES) -> DataFrame:
    return _literal_rows(spark, templates, "template string, notice string")


def _literal_rows(spark: SparkSession, rows, schema: str) -> DataFrame:
    names = [c.split()[0] for c in schema.split(",")]
    kinds = [c.split()[1] for c in schema.split(",")]
    each = F.array(*(F.struct(*(F.lit(v).cast(k).alias(n) for v, n, k in zip(row, names, kinds))) for row in rows))
    return spark.range(1).select(F.inline(each))


def _hashes(text: Column) -> Column:
    """Hashes of the shingles in order; for one or two words that of the whole sequence; for none an empty array."""
    w = F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD_GAP), "")
    each = lambda w: F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - (SHINGLE - 1), F.lit(1))), lambda i: F.xxhash64(F.slice(w, i, SHINGLE)))
    return let(w, lambda w: F.when(F.size(w) > 0, each(w)).otherwise(F.array().cast("array<bigint>")))


def _band(h: Column, k: int) -> Column:
    """Minhashes of band ``k`` of the windows: of each shingle and the next, of a single one alone."""
    least = lambda x: F.transform(F.sequence(F.lit(0), F.greatest(F.size(x) - 2, F.lit(0))), lambda i: F.least(F.get(x, i), F.get(x, i + 1)))
    return let(F.transform(h, lambda x: F.xxhash64(x, F.lit(k))) if k else h, least)


def _in_batches(templates: DataFrame) -> list[list]:
    """Names and distinct shingles of the templates, which the driver holds, in batches of at most ``BATCH`` shingles or one template."""
    out, n = [], 0
    rows = computed(templates.select("template", "notice"), _h=_hashes(F.col("notice"))).where(F.size("_h") > 0)
    for r in rows.select("template", F.array_distinct("_h").alias("own"), *(_band(F.col("_h"), k).alias(f"b{k}") for k in range(BANDS))).orderBy("template", "own").toLocalIterator():
        if not out or n + len(r["own"]) > BATCH:
            out.append([])
            n = 0
        out[-1].append(r)
        n += len(r["own"])
    return out


def scan(docs: DataFrame, templates: DataFrame, key: str = "doc_id", text: str = "text", share: int = SHARE) -> DataFrame:
    """key, template, n_shared, n_template (distinct shingles): a row per template found in a text."""
    own = docs.select(docs[key].alias("_key"), docs[text].alias("_text"))
    found = [_scan(own, batch, share) for batch in _in_batches(templates)]
    if not found:
        found = [own.where("false").select("_key", F.lit("").alias("template"), F.lit(0).cast("long").alias("n_shared"), F.lit(0).cast("long").alias("n_template"))]
    return reduce(DataFrame.unionByName, found).withColumnRenamed("_key", key)


def _scan(docs: DataFrame, templates: list, share: int) -> DataFrame:
    spark = docs.sparkSession
    longs = lambda values: F.expr(f"array({', '.join(f'{v}L' for v in sorted(values))})")
    known = longs({h for r in templates for h in r["own"]})
    of_band = [longs({v for r in templates for v in r[f"b{k}"]}) for k in range(BANDS)]
    tagged = lambda h, k: F.transform(F.array_intersect(_band(h, k), of_band[k]), lambda v: F.struct(F.lit(k).alias("band"), v.alias("value")))
    hits = F.concat(*(tagged(F.col("_h"), k) for k in range(BANDS)))
    # of a text with hits only the shingles that some template has go on
    met = computed(docs, _h=_hashes(F.col("_text"))).drop("_text").withColumn("_hits", hits).where(F.size("_hits") > 0)
    met = met.select("_key", F.array_intersect("_h", known).alias("_known"), F.explode("_hits").alias("_hit")).select("_key", "_known", "_hit.band", "_hit.value")
    keys = spark.createDataFrame([(k, v, i) for i, r in enumerate(templates) for k in range(BANDS) for v in sorted(set(r[f"b{k}"]))], "band int, value long, number int")
    sets = spark.createDataFrame([(i, r["template"], r["own"]) for i, r in enumerate(templates)], "number int, template string, own array<long>")
    met = met.join(F.broadcast(keys), ["band", "value"]).select("_key", "_known", "number").distinct()
    met = met.join(F.broadcast(sets), "number").select("_key", "template", F.size(F.array_intersect("own", "_known")).cast("long").alias("n_shared"), F.size("own").cast("long").alias("n_template"))
    return met.where(100 * F.col("n_shared") >= share * F.col("n_template")).groupBy("_key", "template", "n_template").agg(F.max("n_shared").alias("n_shared")).select("_key", "template", "n_shared", "n_template")
