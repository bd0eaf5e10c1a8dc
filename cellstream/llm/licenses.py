"""License scans: TF-IDF cosine to license templates, and inheritance from the nearest directory.

Segments are the lines of every text, and the whole text of those that have a candidate
line.  Inverse document frequencies of all terms are counted over all texts; a template
term in no text has the weight of one seen in none.  A term set too light to reach
the threshold for any template is worked out first: lines that hold no other template
term cannot pass and are left out inside the scan, without loss.

A text that matches as a whole is a license file; it holds for its directory and for all
below it that have no nearer one.  A text with a license line of its own keeps that.
"""

from __future__ import annotations

import math
from collections import Counter

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import written

#: Short statements by which the licenses are usually declared.
TEMPLATES = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License"],
    "MIT": ["Released under the MIT License", "Licensed under the MIT License", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software"],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License, version 3"],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2"],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"],
    "CC-BY-4.0": ["Licensed under CC BY 4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"],
    "BSD-3-Clause": ["Redistribution and use in source and binary forms, with or without modification, are permitted", "Released under the BSD License"],
}
_TERM = r"[a-z0-9]+(?:[.\-][a-z0-9]+)*"


def _terms(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(_TERM), F.lit(0))


def _python_terms(text: str) -> list[str]:
    import re

    return re.findall(_TERM, text.lower())


def template_table(templates: dict[str, list[str]]) -> list[tuple[str, Counter]]:
    return [(name, Counter(_python_terms(t))) for name, texts in templates.items() for t in texts]


def frequencies(docs: DataFrame, text: str) -> DataFrame:
    """Written table (term, seen) of all terms: in how many texts each occurs."""
    return written(docs.select(F.explode(F.array_distinct(_terms(F.col(text)))).alias("term")).groupBy("term").agg(F.count(F.lit(1)).alias("seen")), "frequencies")


def idf_of(seen: DataFrame, n: int, terms: set[str]) -> dict[str, float]:
    """Smoothed inverse document frequencies of ``terms`` among ``n`` texts."""
    found = dict(seen.filter(F.col("term").isin(*sorted(terms))).collect())  # at most the template terms
    return {t: math.log((1 + n) / (1 + found.get(t, 0))) + 1 for t in terms}


def weighed(segments: DataFrame, seen: DataFrame, n: int) -> DataFrame:
    """``segments`` (key, whole, segment) as rows (key, whole, terms, weights): the distinct terms of each and their TF-IDF weights."""
    numbered = written(segments.withColumn("at", F.monotonically_increasing_id()), "segments")
    counts = numbered.select("at", F.explode(_terms(F.col("segment"))).alias("term")).groupBy("at", "term").count()
    # terms of over a thousandth of the texts are at most a thousand times the mean number of terms a text
    common, rare = F.broadcast(seen.filter(F.col("seen") > n / 1000)), seen.filter(F.col("seen") <= n / 1000)
    weights = counts.join(common, "term").unionByName(counts.join(rare, "term")).withColumn("w", F.col("count") * (F.log(F.lit(1.0 + n) / (1 + F.col("seen"))) + 1))
    rows = weights.groupBy("at").agg(F.sort_array(F.collect_list(F.struct("term", "w"))).alias("terms"))
    return numbered.drop("segment").join(rows, "at").select("key", "whole", F.transform("terms", lambda t: t["term"]).alias("terms"), F.transform("terms", lambda t: t["w"]).alias("weights"))


def light_terms(table: list[tuple[str, Counter]], idf: dict[str, float], threshold: float) -> set[str]:
    """Template terms that by themselves cannot bring any template's cosine to the threshold."""
    light: set[str] = set()
    for term in sorted(idf, key=lambda t: (idf[t], t)):
        trial = light | {term}
        for _, tf in table:
            norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in tf.items()))
            part = math.sqrt(sum((n * idf[t]) ** 2 for t, n in tf.items() if t in trial))
            if part >= threshold * norm:
                break
        else:
            light = trial
    return light


def match_segments(segments: DataFrame, table: list[tuple[str, Counter]], idf: dict[str, float], threshold: float) -> DataFrame:
    """``segments`` (key, whole, terms, weights) with the best template (license, score) of those that reach the threshold."""
    weights = [(name, {t: n * idf[t] for t, n in tf.items()}) for name, tf in table]
    scaled = [(name, {t: w / math.sqrt(sum(x * x for x in v.values())) for t, w in v.items()}) for name, v in weights]

    def run(frames):
        for frame in frames:
            best = []
            for terms, weights in zip(frame["terms"], frame["weights"], strict=True):
                own = dict(zip(terms, weights, strict=True))
                norm = math.sqrt(sum(x * x for x in own.values())) or 1.0
                scores = [(sum(w * own.get(t, 0.0) for t, w in v.items()) / norm, name) for name, v in scaled]
                best.append(max(scores, key=lambda s: (round(s[0], 12), s[1])) if scores else (0.0, None))
            out = pd.DataFrame({"key": frame["key"].array, "whole": frame["whole"].array, "license": [b[1] for b in best], "score": [b[0] for b in best]})
            yield out[out["score"] >= threshold]

    return segments.mapInPandas(run, "key long, whole boolean, license string, score double")


def scan_licenses(docs: DataFrame, key: str, text: str, path: Column, *, templates: dict[str, list[str]] | None = None, threshold: float = 0.6) -> DataFrame:
    """Rows (key, path, license, score, license_file, inherited_from, effective) for every row.

    license: best template of the text's lines or of its whole; effective: that, or else
    the license of the nearest directory upwards that has a license file (the greatest
    score, then the least path, where it has several).  Null text or path: no license of
    its own, nothing inherited without a path.  Keys should be unique.
    """
    table = template_table(TEMPLATES if templates is None else templates)
    n, seen = docs.count(), frequencies(docs, text)
    idf = idf_of(seen, n, {t for _, tf in table for t in tf})
    strong = sorted(set(idf) - light_terms(table, idf, threshold))
    cue = r"(?i)(?<![a-z0-9])(?:" + "|".join(t.replace(".", r"\.") for t in strong) + r")(?![a-z0-9])"
    base = docs.select(F.col(key).cast("long").alias("key"), path.alias("path"), F.col(text).alias("body"))
    candidates = base.filter(F.col("body").rlike(cue)).select("key", "body")
    lines = candidates.select("key", F.explode(F.split("body", "\n")).alias("segment")).filter(F.col("segment").rlike(cue)).select("key", F.lit(False).alias("whole"), "segment")
    whole = candidates.select("key", F.lit(True).alias("whole"), F.col("body").alias("segment"))
    hits = written(match_segments(weighed(lines.unionByName(whole), seen, n), table, idf, threshold), "licenses")
    order = F.struct("score", "license")
    own = hits.groupBy("key").agg(F.max(order).alias("o"), F.max("whole").alias("file")).select("key", F.col("o.license").alias("license"), F.col("o.score").alias("score"), F.col("file").alias("license_file"))
    files = base.select("key", "path").withColumn("dir", F.regexp_extract("path", r"^(.*)/[^/]*$", 1)).join(own, "key", "left")
    files = written(files, "files")
    holders = files.filter("license_file and path is not null").groupBy("dir").agg(F.max_by(F.struct("license", "path"), F.struct("score", (-F.col("key")).alias("k"))).alias("h"))
    dirs = files.filter("path is not null").select("dir").distinct()
    parts = F.split("dir", "/")
    ups = dirs.withColumn("up", F.explode(F.transform(F.sequence(F.lit(0), F.size(parts)), lambda i: F.array_join(F.slice(parts, 1, i), "/"))))
    near = ups.join(holders.withColumnRenamed("dir", "up"), "up").groupBy("dir").agg(F.max_by("h", F.length("up")).alias("h"))
    out = files.join(near, "dir", "left")
    return out.select(
        F.col("key").alias(key), "path", "license", "score", F.coalesce("license_file", F.lit(False)).alias("license_file"),
        F.when(F.col("license").isNull(), F.col("h.path")).alias("inherited_from"), F.coalesce("license", "h.license").alias("effective"),
    )
