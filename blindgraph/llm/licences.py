"""Licence scans with a positional rare-token index, in DataFrame functions only.

Templates are licence passages. Their words form a small vocabulary whose document counts
come from all documents. One index lists, for each word, the templates and places where it
stands. For each template whose mandatory key phrase stands in it, a file looks up the
template's own words of highest inverse document frequency, takes their postings, and counts
votes for each difference between file and template position; the template is found where
enough votes agree. Templates do not share the looked-up words, so a passage that stands word
for word is found beside any others. Templates and index are data: the plan does not grow
with them.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Label, passage, mandatory key phrase.
TEMPLATES = (
    ("agpl", "gnu affero general public license version 3", "affero general public"),
    ("apache", "licensed under the apache license version 2 0 you may not use this file except in compliance with the license", "apache license"),
    ("boost", "boost software license version 1 0", "boost software license"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "redistribution and use in source and binary forms"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license", "creative commons attribution"),
    ("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    ("cc-by-sa", "licensed under cc by sa 4 0", "cc by sa"),
    ("gpl", "this work is licensed under the gnu general public license version 3", "gnu general public license"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "permission to use copy modify and or distribute"),
    ("lgpl", "gnu lesser general public license version 3", "lesser general public"),
    ("mit", "released under the mit license", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "permission is hereby granted free of charge"),
    ("mpl", "this source code form is subject to the terms of the mozilla public license v 2 0", "mozilla public license"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "free and unencumbered software"),
    ("agpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version", "gnu affero general public license"),
    ("apache", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license", "distributed under the license is distributed on an as is basis"),
    ("artistic", "the intent of this document is to state the conditions under which a package may be copied such that the copyright holder maintains some semblance of artistic control over the development of the package", "semblance of artistic control"),
    ("bsd", "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission", "endorse or promote products derived from this software"),
    ("cc0", "to the extent possible under law the author has dedicated all copyright and related and neighboring rights to this software to the public domain worldwide", "dedicated all copyright and related and neighboring rights"),
    ("cddl", "the contents of this file are subject to the terms of the common development and distribution license", "common development and distribution license"),
    ("epl", "this program and the accompanying materials are made available under the terms of the eclipse public license v2 0", "eclipse public license"),
    ("gpl", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version", "gnu general public license"),
    ("isc", "the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness", "the author disclaims all warranties with regard to this software"),
    ("lgpl", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1 of the license or at your option any later version", "gnu lesser general public license"),
    ("mit", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement", "above copyright notice and this permission notice shall be included"),
    ("mpl", "if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0", "copy of the mpl was not distributed with this file"),
    ("wtfpl", "everyone is permitted to copy and distribute verbatim or modified copies of this license document and changing it is allowed as long as the name is changed", "changing it is allowed as long as the name is changed"),
    ("zlib", "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software", "in no event will the authors be held liable"),
)
#: Phrases of the base labels.
PHRASES = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))

RARE = 8
VOTES = 3
SHARE = 0.5

_NO_WORD = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def normalized(text: Column) -> Column:
    """The words, each between single spaces; no words: one space."""
    return F.translate(F.regexp_replace(F.concat(F.lit(" "), F.coalesce(text, F.lit("")), F.lit(" ")), _NO_WORD, " "), _UPPER, _LOWER)


def words_of(norm: Column) -> Column:
    return F.when(norm == " ", F.array().cast("array<string>")).otherwise(F.split(F.trim(norm), " "))


def _spaces(s: Column) -> Column:
    return F.length(s) - F.length(F.replace(s, F.lit(" "), F.lit("")))


def vocabulary(templates: tuple = TEMPLATES) -> list[str]:
    return sorted({w for _, passage, _ in templates for w in passage.split()})


def document_counts(words: DataFrame, templates: tuple = TEMPLATES) -> tuple[int, dict[str, int]]:
    """Rows, and in how many of them each vocabulary word occurs; column: words. The result
    has at most one row a vocabulary word and one more."""
    vocab = F.array(*map(F.lit, vocabulary(templates)))
    present = words.select(F.explode(F.concat(F.array(F.lit("")), F.array_intersect("words", vocab))).alias("w"))
    got = dict(map(tuple, present.groupBy("w").count().collect()))
    return got.pop("", 0), got


def postings(templates: tuple = TEMPLATES) -> Column:
    """The index: word to array of struct(t, p), the numbers of template and place."""
    posts: dict[str, list[Column]] = {}
    for t, (_, passage, _) in enumerate(templates):
        for p, w in enumerate(passage.split()):
            posts.setdefault(w, []).append(F.struct(F.lit(t).alias("t"), F.lit(p).alias("p")))
    return F.create_map(*[x for w, at in posts.items() for x in (F.lit(w), F.array(*at))])


def lookups(idf: dict[str, float], templates: tuple = TEMPLATES) -> Column:
    """Array of struct(t, label, key, sign, words): a template's key phrase, the phrase's word
    of highest inverse document frequency, and all its words, highest first."""
    def order(text: str) -> list[str]:
        return sorted(set(text.split()), key=lambda w: (-idf[w], w))

    return F.array(*[
        F.struct(F.lit(t).alias("t"), F.lit(label).alias("label"), F.lit(f" {key} ").alias("key"), F.lit(order(key)[0]).alias("sign"), F.array(*map(F.lit, order(passage))).alias("words"))
        for t, (label, passage, key) in enumerate(templates)
    ])


def _most_frequent(starts: Column) -> Column:
    """struct(best, votes): the most frequent value, the smallest of several, in one pass over
    the sorted values."""
    begin = F.struct(F.lit(None).cast("int").alias("value"), F.lit(0).alias("run"), F.lit(0).alias("votes"), F.lit(None).cast("int").alias("best"))

    def step(a: Column, x: Column) -> Column:
        run = F.when(a["value"] == x, a["run"] + 1).otherwise(F.lit(1))
        more = run > a["votes"]
        return F.struct(x.alias("value"), run.alias("run"), F.when(more, run).otherwise(a["votes"]).alias("votes"), F.when(more, x).otherwise(a["best"]).alias("best"))

    return F.aggregate(F.array_sort(starts), begin, step)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: tuple = TEMPLATES) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score,
    found), one row per row of docs.

    found lists (label, word, score) of the templates found, word being the place where the
    passage begins (it may be negative where its beginning is cut off). score is the largest
    share of a found template's looked-up words that agree on its place, 1 where a base phrase
    stands. A null text counts as empty: no words, no labels, score 0; null ids and repeated
    rows are kept; an empty table gives an empty result. Other columns are ignored, whatever
    their names.
    """
    base = docs.select(F.col(id_col).cast("long").alias("doc_id"), normalized(F.col(text_col).cast("string")).alias("norm")).withColumn("words", words_of(F.col("norm")))
    n, df = document_counts(base.select("words"), templates)
    idf = {w: math.log((n + 1) / (df.get(w, 0) + 1)) for w in vocabulary(templates)}

    # the base: places of the phrases, which cannot overlap as none starts with the word that ends one
    either = "|".join(p.removesuffix(" license") for p, _ in PHRASES)
    cut = f" (?:{either}) license(?= )"
    row = base.withColumn("parts", F.split("norm", cut)).withColumn("which", F.when(F.size("parts") > 1, F.regexp_extract_all("norm", F.lit(cut.replace("?:", "", 1)), 1)))
    label_of = F.create_map(*[F.lit(x) for p, label in PHRASES for x in (p.removesuffix(" license"), label)])
    n_base = F.size("parts") - 1
    after = _spaces(F.element_at("parts", -1)) - 1
    length_of = F.create_map(*[F.lit(x) for p, _ in PHRASES for x in (p.removesuffix(" license"), len(p.split()))])
    row = row.select(
        "doc_id", "norm", "words",
        F.size("words").cast("long").alias("n_words"),
        n_base.cast("long").alias("n_base"),
        F.when(n_base > 0, _spaces(F.element_at("parts", 1))).cast("long").alias("first_word"),
        F.when(n_base > 0, F.size("words") - after - length_of[F.element_at("which", -1)]).cast("long").alias("last_word"),
        F.when(n_base > 0, F.array_distinct(F.transform("which", lambda x: label_of[x]))).otherwise(F.array().cast("array<string>")).alias("base"),
    )

    # the index: only files with a key phrase look anything up
    vocab = F.array(*map(F.lit, vocabulary(templates)))
    row = row.withColumn("present", F.array_intersect("words", vocab))
    able = F.filter(lookups(idf, templates), lambda t: F.array_contains("present", t["sign"]) & F.contains(F.col("norm"), t["key"]))
    row = row.withColumn("asked", F.when(F.size("present") > 0, F.transform(able, lambda t: F.struct(t["t"].alias("t"), t["label"].alias("label"), F.slice(F.array_intersect(t["words"], F.col("present")), 1, RARE).alias("rare")))))
    row = row.withColumn("looked_up", F.array_distinct(F.flatten("asked.rare")))
    placed = F.filter(F.transform("words", lambda w, i: F.struct(w.alias("w"), i.alias("at"))), lambda x: F.array_contains(F.col("looked_up"), x["w"]))
    posted = F.transform(placed, lambda x: F.struct(x["w"].alias("w"), F.transform(postings(templates)[x["w"]], lambda e: F.struct(e["t"].alias("t"), (x["at"] - e["p"]).alias("start"))).alias("posts")))
    row = row.withColumn("posted", F.when(F.size("looked_up") > 0, posted))

    def starts(t: Column) -> Column:
        own = F.filter("posted", lambda x: F.array_contains(t["rare"], x["w"]))
        return F.flatten(F.transform(own, lambda x: F.transform(F.filter(x["posts"], lambda e: e["t"] == t["t"]), lambda e: e["start"])))

    def vote(t: Column) -> Column:
        return F.transform(F.array(_most_frequent(starts(t))), lambda v: F.struct(t["label"].alias("label"), v["best"].cast("long").alias("word"), F.least(F.lit(1.0), v["votes"] / F.greatest(F.lit(1), F.size(t["rare"]))).alias("score"), v["votes"].alias("votes")))[0]

    found = F.filter(F.transform("asked", vote), lambda x: (x["votes"] >= VOTES) & (x["score"] >= SHARE))
    row = row.withColumn("found", F.when(F.size("looked_up") > 0, F.transform(found, lambda x: F.struct(x["label"], x["word"], x["score"]))))
    more = F.coalesce(F.transform("found", lambda x: x["label"]), F.array().cast("array<string>"))
    score = F.coalesce(F.array_max(F.transform("found", lambda x: x["score"])), F.lit(0.0))
    return row.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word",
        F.concat_ws(",", F.array_sort("base")).alias("base_labels"),
        F.concat_ws(",", F.array_sort(F.array_union("base", more))).alias("labels"),
        F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(score).alias("score"),
        F.coalesce("found", F.array().cast("array<struct<label:string,word:bigint,score:double>>")).alias("found"),
    )

