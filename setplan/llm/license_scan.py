"""License scans: MinHash bands over overlapping windows retrieve templates, shingle containment verifies them.

Words are runs of letters and digits, lower-cased; a shingle is five words.  Texts without any shingle of any
template contain none of them and leave at once, which loses nothing.  In the rest, windows as long as a template
slide by an eighth of their length over the places that hold such a shingle; a window's MinHash bands meet the
templates' bands in an equi-join, and a candidate counts if at least ``percent`` of the template's shingles stand in
the whole text, so that insertions of any length within a notice do not hide it.

With 16 bands of 2 values a window at similarity 0.6 (a copy with a fifth of its shingles changed) is retrieved with
probability 0.999, an unchanged copy (0.88 or more) with more than 1 - 1e-9, one in two halves (0.4) with 0.94 by
each half.

Only DataFrame functions are used.  Templates are broadcast; where they pass ``most`` (templates, shingles) they are
scanned in groups.

Defined results: a row per input row with the names found joined by "|", empty without one; equal texts are judged once
and all their rows get the result, whatever their ids; null ids are kept; null and empty texts have none; a text may be
as long as a row can be; of several templates of one license the best counts; an empty table gives an empty result;
extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .scratch import staged

SHINGLE, BANDS, VALUES = 5, 16, 2
#: Bounds of what is broadcast at once.
MOST_TEMPLATES, MOST_SHINGLES = 2_000, 20_000

#: Public license notices.
TEMPLATES = [
    ("MIT", "Released under the MIT License."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction"),
    ("Apache-2.0", "You may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
]


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " "), " "), "")


def _bound(value: Column, body) -> Column:
    """body(value) with value computed once, as a lambda's variable."""
    return F.transform(F.array(value), body)[0]


def shingle_hashes(of: Column) -> Column:
    """One hash per shingle, in order; fewer words than a shingle make one."""
    last = F.greatest(F.size(of) - SHINGLE, F.lit(0))
    return F.when(F.size(of) == 0, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.xxhash64(F.slice(of, i, SHINGLE))))


def shingle_texts(of: Column) -> Column:
    last = F.greatest(F.size(of) - SHINGLE, F.lit(0))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.array_join(F.slice(of, i, SHINGLE), " ")))


def _band_keys(hashes: Column) -> Column:
    """Array of BANDS keys of a window's shingle hashes."""

    def least_of(k: int) -> Column:
        return F.array_min(F.transform(hashes, lambda h: F.xxhash64(h, F.lit(k))))

    least = [least_of(k) for k in range(BANDS * VALUES)]
    return F.array(*[F.xxhash64(F.lit(b), *least[b * VALUES : (b + 1) * VALUES]) for b in range(BANDS)])


def _windows(n: int) -> Column:
    """Windows of n shingles, at multiples of their stride, that hold one of the places in ``hits``."""
    stride = max(1, n // 8)

    def over(p: Column) -> Column:
        first, last = F.floor(F.greatest(p - n + 1, F.lit(0)) / stride), F.floor(p / stride)
        return F.transform(F.sequence(first, last), lambda q: (q * stride).cast("int"))

    starts = F.array_distinct(F.flatten(F.transform("hits", over)))
    return F.transform(starts, lambda a: F.struct(a.alias("start"), F.lit(n).alias("size")))


def _matches(texts: DataFrame, known: DataFrame, percent: int) -> DataFrame:
    """h1, h2, license, share of the texts that hold enough of a template.  known: license, template, hashes, parts; bounded."""
    spark, listed = texts.sparkSession, known.collect()
    known = spark.createDataFrame(listed, known.schema)
    vocabulary = sorted({h for r in listed for h in r["hashes"]})
    literal = F.array(*[F.lit(h) for h in vocabulary])
    touched = texts.where(_bound(words(F.col("text")), lambda w: F.arrays_overlap(shingle_hashes(w), literal))).dropDuplicates(["h1", "h2"])
    # A small share of all texts, but the windows of one cost more than reading it: dealt anew among all tasks.
    touched = staged(touched, "touched").repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "h1", "h2")
    hashed = touched.select("h1", "h2", _bound(words(F.col("text")), shingle_hashes).alias("hashes"))
    wanted = spark.createDataFrame([(h,) for h in vocabulary], "hash long")
    places = hashed.select("h1", "h2", F.posexplode("hashes").alias("place", "hash")).join(F.broadcast(wanted), "hash")  # at most MOST_SHINGLES hashes are broadcast
    hits = places.groupBy("h1", "h2").agg(F.collect_set("place").alias("hits"))  # at most the places of one text
    windows = F.flatten(F.array(*[_windows(n) for n in sorted({len(r["hashes"]) for r in listed})]))
    at = hashed.join(hits, ["h1", "h2"]).select("h1", "h2", "hashes", F.explode(windows).alias("w"))
    keyed = at.select("h1", "h2", F.col("w.size").alias("size"), F.explode(_band_keys(F.slice("hashes", F.col("w.start") + 1, F.col("w.size")))).alias("band"))
    bands = known.select("template", F.size("hashes").alias("size"), F.explode(_band_keys(F.col("hashes"))).alias("band"))
    found = keyed.join(F.broadcast(bands), ["band", "size"]).select("h1", "h2", "template").distinct()
    judged = found.join(touched, ["h1", "h2"]).join(F.broadcast(known.select("template", "license", "parts")), "template")
    share = F.size(F.array_intersect("parts", _bound(words(F.col("text")), shingle_texts))) / F.size("parts")
    return judged.select("h1", "h2", "license", share.alias("share")).where(F.col("share") * 100 >= percent)


def scan(docs: DataFrame, templates: DataFrame, percent: int = 80, text: str = "text", key: str = "doc_id", most: tuple[int, int] = (MOST_TEMPLATES, MOST_SHINGLES)) -> DataFrame:
    """key, licenses, n_licenses and the best containment of every row.  templates: license, text."""
    known = templates.select("license", words(F.col("text")).alias("of")).where(F.size("of") > 0).dropDuplicates()
    known = staged(known.select("license", F.xxhash64("license", "of").alias("template"), shingle_hashes(F.col("of")).alias("hashes"), shingle_texts(F.col("of")).alias("parts")), "templates")
    number, shingles = known.agg(F.count("*"), F.coalesce(F.sum(F.size("hashes")), F.lit(0))).first()
    # Beyond the bounds the templates are dealt into groups, half as large as the bounds on average, and scanned group by group.
    groups = 1 if number <= most[0] and shingles <= most[1] else 2 * max(-(-number // most[0]), -(-shingles // most[1]))
    value = F.coalesce(F.col(text).cast("string"), F.lit(""))
    texts = docs.select(F.col(key), F.xxhash64(value).alias("h1"), F.xxhash64(value, F.lit(1)).alias("h2"), value.alias("text"))
    matches = None
    for k in range(groups):
        part = known.where(F.pmod(F.col("template"), F.lit(groups)) == k)
        if part.isEmpty():
            continue
        found = staged(_matches(texts.select("h1", "h2", "text"), part, percent), "licenses")
        matches = found if matches is None else matches.unionByName(found)
    if matches is None:
        return texts.select(key, F.lit("").alias("licenses"), F.lit(0).cast("long").alias("n_licenses"), F.lit(0.0).alias("containment"))
    best = matches.groupBy("h1", "h2", "license").agg(F.max("share").alias("share"))
    per = best.groupBy("h1", "h2").agg(F.array_join(F.array_sort(F.collect_list("license")), "|").alias("licenses"), F.count("*").alias("n_licenses"), F.max("share").alias("containment"))
    per = staged(per, "licensed")  # a table: many copies of one text can then be dealt among tasks
    return texts.select(key, "h1", "h2").join(per, ["h1", "h2"], "left").select(
        key, F.coalesce("licenses", F.lit("")).alias("licenses"), F.coalesce("n_licenses", F.lit(0)).cast("long").alias("n_licenses"), F.coalesce("containment", F.lit(0.0)).alias("containment")
    )


def template_table(spark: SparkSession, templates: list[tuple[str, str]] | None = None) -> DataFrame:
    return spark.createDataFrame(TEMPLATES if templates is None else templates, "license string, text string")
