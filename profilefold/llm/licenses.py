"""License scan by a positional rare-token index, in DataFrame functions only.

Each template is a run of words with a mandatory key phrase. The index posts, for every template, the words of its
key phrase that have the highest inverse document frequency over the templates, with their offsets. Every posting of
a text's word proposes a start of the template; the starts that all rare words propose (an intersection by relative
position) are compared word by word, and stand if the key phrase is there in full.
"""

from __future__ import annotations

import math
from collections import Counter
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Phrases whose places count as base, and their labels.
BASE = (("mit", "mit license"), ("apache", "apache license"), ("gpl", "general public license"))
#: Templates of licence notices: label, words, mandatory key phrase (words of the template).
NOTICES = (
    ("agpl", "gnu affero general public license version 3", "affero general public license"),
    ("apache", "licensed under the apache license version 2 0", "apache license"),
    ("apache", "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at", "you may not use this file except in compliance with the license"),
    ("apache", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied", "software distributed under the license is distributed on an as is basis"),
    ("artistic", "you may distribute this package under the terms of the artistic license", "artistic license"),
    ("boost", "distributed under the boost software license version 1 0", "boost software license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted", "source and binary forms"),
    ("bsd", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer", "retain the above copyright notice this list of conditions"),
    ("bsd", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission", "endorse or promote products derived from this software"),
    ("cc-by", "licensed under cc by 4 0", "cc by 4"),
    ("cc-by", "this work is licensed under the creative commons attribution 4 0 international license", "creative commons attribution 4 0"),
    ("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    ("cc-by-sa", "licensed under cc by sa 4 0", "cc by sa"),
    ("cc-by-sa", "this work is licensed under a creative commons attribution sharealike 4 0 international license", "creative commons attribution sharealike"),
    ("cc0", "no rights reserved cc0 1 0 universal", "cc0"),
    ("epl", "made available under the terms of the eclipse public license 2 0", "eclipse public license"),
    ("gpl", "this work is licensed under the gnu general public license version 3", "general public license"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "terms of the gnu general public license as published"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose", "permission to use copy modify"),
    ("lgpl", "gnu lesser general public license", "lesser general public license"),
    ("mit", "released under the mit license", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy", "permission is hereby granted"),
    ("mit", "to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software", "merge publish distribute sublicense and or sell copies of the software"),
    ("mpl", "subject to the terms of the mozilla public license", "mozilla public license"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "unencumbered software"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software", "in no event will the authors be held liable"),
)
#: Rare words of a key phrase whose postings are intersected.
RARE = 3
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_NOT_WORD = "".join(map(chr, [*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]))


class Index:
    """Templates with word weights, and the postings (word, offset) of each key phrase's rarest words."""

    def __init__(self, notices=NOTICES, base=BASE):
        rows = [(label, phrase, phrase, True) for label, phrase in base] + [(*n, False) for n in notices]
        self.templates = []
        holds = Counter(w for _, text, _, _ in rows for w in set(text.split()))
        weight = {w: math.log(1 + len(rows) / n) for w, n in holds.items()}
        for label, text, key, is_base in rows:
            words, must = text.split(), key.split()
            start = next(i for i in range(len(words)) if words[i : i + len(must)] == must)
            rare = sorted(range(len(must)), key=lambda i: (-weight[must[i]], i))[:RARE]
            posts = [(must[i], start + i) for i in rare]
            self.templates.append({"label": label, "words": words, "key": must, "key_at": start, "posts": posts, "weights": [round(weight[w], 6) for w in words], "base": is_base})
        #: Every place of a template holds its rarest word; texts without any of these are passed over.
        self.anchors = sorted({t["posts"][0][0] for t in self.templates})
        self.posted = sorted({w for t in self.templates for w, _ in t["posts"]})


def words_of(text: Column) -> Column:
    """Words of a text whose A-Z are lower-cased; a null or wordless text has none."""
    bare = F.btrim(F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER), F.lit(_NOT_WORD))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"))


def scan(docs: DataFrame, notices=NOTICES, base=BASE, least: float = 0.5) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, one row per row of docs.

    A notice stands where its key phrase is complete and at least ``least`` of its weight matches in place;
    its share of weight is the score, the best of a text counts (a base phrase counts 1). Null and empty
    texts have no words, empty labels, score 0 and null places. Texts without a rare word cost one lookup.
    Rows may repeat or lack doc_id; other columns are not looked at.
    """
    index = Index(notices, base)
    words, places = F.col("_words"), F.col("_places")
    listed = lambda ws: F.split(F.lit(" ".join(ws)), " ")  # noqa: E731 - one constant
    # Postings of the text: where each word of the index stands.
    place = F.filter(F.transform(words, lambda w, i: F.when(F.array_contains(listed(index.posted), w), F.struct(w.alias("w"), i.alias("i")))), lambda x: x.isNotNull())

    def starts_of(t: dict) -> Column:
        """Starts that every rare word proposes: its places, shifted by its offset in the template."""

        def proposed(w: str, at: int) -> Column:
            return F.transform(F.filter(places, lambda x: x["w"] == w), lambda x: x["i"] - at)

        return reduce(F.array_intersect, [proposed(w, at) for w, at in t["posts"]])

    def share(t: dict, s: Column) -> Column:
        """Matching weight in place over the template's weight, or null without the key phrase. Places outside the text match nothing."""
        n, at, key = len(t["words"]), t["key_at"], listed(t["key"])
        own, weights = listed(t["words"]), listed(map(repr, t["weights"])).cast("array<double>")
        there = F.slice(words, F.greatest(s + at, F.lit(0)) + 1, len(t["key"])) == key
        got = F.aggregate(F.sequence(F.lit(0), F.lit(n - 1)), F.lit(0.0), lambda sum_, k: sum_ + F.when(F.get(words, s + k) == F.get(own, k), F.get(weights, k)).otherwise(F.lit(0.0)))
        return F.when((s + at >= 0) & there, F.round(got / round(sum(t["weights"]), 6), 6))

    def judged(i: int, t: dict) -> Column:
        return F.transform(starts_of(t), lambda s: F.struct(F.lit(i).alias("t"), s.alias("s"), share(t, s).alias("v")))

    kept = F.filter(F.concat(*[judged(i, t) for i, t in enumerate(index.templates)]), lambda x: x["v"] >= least)
    n_base = sum(t["base"] for t in index.templates)
    name = F.array(*[F.lit(t["label"]) for t in index.templates])
    some = docs.select("doc_id", words_of(F.col("text")).alias("_words")).withColumn("_n", F.size("_words"))
    none = "array<struct<t:int,s:int,v:double>>"
    rare = F.arrays_overlap(words, listed(index.anchors))
    placed = some.withColumn("_places", F.when(rare, place))
    found = placed.withColumn("_found", F.when(places.isNotNull(), kept).otherwise(F.array().cast(none))).drop("_words", "_places")
    starts = F.transform(F.filter("_found", lambda x: x["t"] < n_base), lambda x: x["s"])
    joined = lambda xs: F.array_join(F.array_sort(F.array_distinct(F.transform(xs, lambda x: F.get(name, x["t"])))), ",")
    return found.select(
        "doc_id", F.col("_n").cast("bigint").alias("n_words"), F.size(starts).cast("bigint").alias("n_base"),
        F.array_min(starts).cast("bigint").alias("first_word"), F.array_max(starts).cast("bigint").alias("last_word"),
        joined(F.filter("_found", lambda x: x["t"] < n_base)).alias("base_labels"), joined(F.col("_found")).alias("labels"),
        F.coalesce(F.array_max(F.transform("_found", lambda x: x["v"])), F.lit(0.0)).alias("score"),
    )


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """scan() of documents. Null and empty texts: no words, empty labels, score 0, null places. A row for each row, repeats too."""
    return scan(table(spark, sf_dir, "documents"))


def oracle() -> str:
    """DuckDB statement of the same result: every template is tried at every word."""
    index = Index()
    rows = ", ".join(
        f"({i}, '{t['label']}', {t['words']!r}, {t['key']!r}, '{" ".join(t['key'])}', {t['key_at']}, {t['weights']!r}, {round(sum(t['weights']), 6)}, {str(t['base']).lower()})" for i, t in enumerate(index.templates)
    )
    return rf"""
WITH templates(t, label, tw, kw, kt, ka, wt, total, is_base) AS (VALUES {rows}),
split AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
words AS (SELECT doc_id, w, ' ' || array_to_string(w, ' ') || ' ' AS joined FROM split),
places AS (
  SELECT doc_id, t, label, is_base, s, w, tw, wt, total FROM (SELECT * FROM words, templates WHERE contains(joined, ' ' || kt || ' ')),
    LATERAL (SELECT unnest(list_filter(range(len(w)), lambda i: w[i + 1 : i + len(kw)] = kw)) - ka AS s)),
judged AS (
  SELECT doc_id, t, label, is_base, s,
    round(list_sum(list_transform(range(len(tw)), lambda k: CASE WHEN s + k >= 0 AND w[s + k + 1] = tw[k + 1] THEN wt[k + 1] ELSE 0 END)) / total, 6) AS v FROM places),
kept AS (SELECT * FROM judged WHERE v >= 0.5),
per AS (
  SELECT doc_id, count(*) FILTER (is_base) AS n_base, min(s) FILTER (is_base) AS first_word, max(s) FILTER (is_base) AS last_word,
    string_agg(DISTINCT label, ',' ORDER BY label) FILTER (is_base) AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(v) AS score
  FROM kept GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_base, 0) AS n_base, CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, CAST(coalesce(score, 0) AS DOUBLE) AS score
FROM words LEFT JOIN per USING (doc_id)"""
