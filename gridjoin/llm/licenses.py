"""License scans: MinHash bands over overlapping text windows retrieve templates, exact shingle containment verifies them.

A template of m shingles is looked for in windows of m + s shingles that start every s shingles, s being a quarter of m, so each
run of m shingles lies whole in some window. The window's and the template's MinHash values meet band by band. A window can
share a band with a template only if it holds the one shingle that is the template's minimum there; windows (and texts) without
any such shingle are left before their signatures are computed, which loses no collision. Only built-in functions are used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm._common import picked

WORDS, PERCENT = 5, 80
BANDS, ROWS = 16, 1
# Wording of public license notices.
TEMPLATES = {
    "mit-line": "Released under the MIT License.",
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0.",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "unlicense-line": "This is free and unencumbered software released into the public domain.",
    "bsd-head": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "mpl-2.0-head": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at",
    "apache-2.0-head": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at",
    "gpl-3.0-head": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "mit-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
}
APART = "[^a-z0-9\\u00c0-\\u024f]+"


def collision(similarity: float, bands: int = BANDS, rows: int = ROWS) -> float:
    """Probability that two sets of this Jaccard similarity share a band."""
    return 1 - (1 - similarity**rows) ** bands


def _once(value: Column, use) -> Column:
    """use(value) with value computed a single time: an expression that a lambda repeats would be computed for each element."""
    return F.element_at(F.transform(F.array(value), use), 1)


def words_of(text: Column) -> Column:
    """Lower-cased runs of Latin letters and digits."""
    return F.filter(F.split(F.lower(text), APART), lambda w: w != "")


def shingle_hashes(words: Column) -> Column:
    """A 64-bit hash for each run of WORDS words; empty if there are fewer words."""
    at = F.sequence(F.lit(1), F.size(words) - (WORDS - 1))
    each = F.transform(at, lambda i: F.xxhash64(*(F.element_at(words, i + k) for k in range(WORDS))))
    return F.when(F.size(words) >= WORDS, each).otherwise(F.array().cast("array<bigint>"))


def signature(hashes: Column) -> list[Column]:
    """MinHash values: minima after exclusive-or with fixed constants, each of which orders the hashes anew."""

    def order(k: int):
        return lambda x: x.bitwiseXOR(F.xxhash64(F.lit(k)))

    return [F.array_min(F.transform(hashes, order(k))) for k in range(BANDS * ROWS)]


def template_table(spark: SparkSession, templates: dict[str, str] = TEMPLATES) -> DataFrame:
    """license, shingle texts, m, step, and the signature of each template; as many rows as the catalogue has."""
    values = ", ".join("('{}', '{}')".format(k, v.replace("\\", "\\\\").replace("'", "\\'")) for k, v in templates.items())
    words = spark.sql(f"SELECT * FROM VALUES {values} AS t(license, body)").select("license", words_of(F.col("body")).alias("words"))
    rows = words.where(F.size("words") >= WORDS).select("license", _once(F.col("words"), _shingles).alias("shingles"), _once(F.col("words"), shingle_hashes).alias("hashes"))
    return rows.select("license", "shingles", F.size(F.array_distinct("shingles")).alias("m"), F.array(*signature(F.col("hashes"))).alias("signature")).withColumn("step", F.greatest(F.lit(1), F.floor(F.col("m") / 4)).cast("int"))


def _shingles(words: Column) -> Column:
    return F.transform(F.sequence(F.lit(1), F.size(words) - (WORDS - 1)), lambda i: F.concat_ws(" ", F.slice(words, i, WORDS)))


def license_scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, percent: int = PERCENT) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each id and license found: doc_id, license, n_windows (that contain it), containment
    (best share of the template's shingles in one window, 4 decimals), first_word (of the first such window, from 0).

    A window contains a template if it holds at least `percent` hundredths of the template's distinct shingles of five words.
    Null, empty and short texts contain nothing; rows of one id count together (null is an id), those of the same words once; other columns are ignored; an
    empty table gives no rows. Templates of fewer than five words are left out.
    """
    spark = docs.sparkSession
    table = template_table(spark, templates)
    known = table.select("m", "step", "signature").collect()  # as many rows as the catalogue has
    constants = [r[0] for r in spark.range(BANDS * ROWS).select(F.xxhash64(F.col("id").cast("int"))).collect()]
    minima: dict[tuple[int, int], set[int]] = {}
    for r in known:
        minima.setdefault((r.m, r.step), set()).update(v ^ c for v, c in zip(r.signature, constants))
    every = sorted(set().union(*minima.values())) if minima else []
    literal = lambda values: F.array(*(F.lit(v) for v in sorted(values))).cast("array<bigint>")

    text = picked(docs, doc_id="long", text="string").select("doc_id", words_of(F.col("text")).alias("words"))
    hashed = text.select("doc_id", "words", _once(F.col("words"), shingle_hashes).alias("hashes")).where(F.arrays_overlap("hashes", literal(every))).withColumn("tid", F.xxhash64("words"))

    def starts(m: int, step: int, wanted: set[int]) -> Column:
        """Windows that hold one of the wanted shingles."""
        at = F.filter(F.sequence(F.lit(0), F.size("hashes") - 1), lambda i: F.array_contains(literal(wanted), F.element_at("hashes", i + 1)))
        over = F.transform(at, lambda i: F.sequence(F.greatest(F.lit(0), F.ceil((i - (m + step - 1)) / F.lit(step)).cast("int")), F.floor(i / F.lit(step)).cast("int")))
        return F.transform(F.array_distinct(F.flatten(over)), lambda k: F.struct(F.lit(m).alias("m"), F.lit(step).alias("step"), (k * step).alias("start")))

    windows = hashed.withColumn("w", F.explode(F.concat(*(starts(m, s, v) for (m, s), v in sorted(minima.items()))))).select("doc_id", "tid", "w.m", "w.step", "w.start", F.slice("hashes", F.col("w.start") + 1, F.col("w.m") + F.col("w.step")).alias("hashes"), F.slice("words", F.col("w.start") + 1, F.col("w.m") + F.col("w.step") + (WORDS - 1)).alias("words"))
    signed = windows.select("doc_id", "tid", "m", "start", "words", F.array(*signature(F.col("hashes"))).alias("signature"))
    bands = lambda df: df.withColumn("b", F.explode(F.transform(F.col("signature"), lambda v, i: F.struct(i.alias("band"), v.alias("value"))))).select("*", "b.band", "b.value").drop("b", "signature")
    index = bands(table.select("license", "m", "shingles", "signature"))  # catalogue rows times bands: a bounded broadcast
    met = bands(signed).join(F.broadcast(index), ["m", "band", "value"]).groupBy("doc_id", "tid", "license", "m", "start").agg(F.any_value("words").alias("words"), F.any_value("shingles").alias("shingles"))
    held = met.select("doc_id", "license", "m", "start", F.size(F.array_intersect(F.when(F.size("words") >= WORDS, _once(F.col("words"), _shingles)).otherwise(F.array().cast("array<string>")), "shingles")).alias("held"))
    return held.where(F.col("held") * 100 >= F.col("m") * percent).groupBy("doc_id", "license").agg(F.count("*").alias("n_windows"), F.round(F.max(F.col("held") / F.col("m")), 4).alias("containment"), F.min("start").cast("long").alias("first_word"))
