"""Licence scans with a positional rare-token index, in DataFrame operations only.

Base: places where the words of a licence's name stand consecutively. Method: of each template the
RARE words with the highest IDF over all documents are indexed with their positions; a file looks up
its own words there, postings that agree on the relative position (place in the file less place in
the template) are counted together, weighted by IDF, and a template is reported if its best
position gathers SHARE of the weight and the file holds the template's mandatory key phrase.

Defined cases: null text is empty: no words, no places, null first and last word, empty labels and
score 0; a null doc_id is kept; repeated rows return as often as they come; whole texts of any length are
scanned; of words with one IDF the first in the alphabet is indexed, and labels of equal votes all stand;
other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut

BREAKS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"  # fixed value: what separates words
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}  # fixed values
#: label, mandatory key phrase, template: public licence notices and texts, as words. Fixed values.
TEMPLATES = [
    ("mit", "mit license", "released under the mit license"),
    ("mit", "permission is hereby granted", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    (
        "mit",
        "permission is hereby granted",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software"
        " without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit"
        " persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all"
        " copies or substantial portions of the software",
    ),
    ("apache", "apache license", "licensed under the apache license version 2 0"),
    ("apache", "except in compliance with the license", "you may not use this file except in compliance with the license"),
    (
        "apache",
        "except in compliance with the license",
        "you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by"
        " applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either"
        " express or implied see the license for the specific language governing permissions and limitations under the license",
    ),
    ("gpl", "general public license", "licensed under the gnu general public license version 3"),
    ("gpl", "free software foundation", "it under the terms of the gnu general public license as published by the free software foundation"),
    (
        "gpl",
        "free software foundation",
        "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"
        " either version 3 of the license or at your option any later version",
    ),
    ("bsd", "source and binary forms", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    (
        "bsd",
        "source and binary forms",
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source"
        " code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright"
        " notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    ),
    (
        "isc",
        "distribute this software for any purpose",
        "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this"
        " permission notice appear in all copies",
    ),
    ("mpl", "mozilla public license", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl", "mozilla public license", "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("cc0", "public domain", "the person who associated a work with this deed has dedicated the work to the public domain by waiving all rights"),
    ("cc-by", "cc by 4", "licensed under cc by 4 0"),
    ("cc-by-sa", "cc by sa", "licensed under cc by sa 4 0"),
    ("cc-by-nc", "cc by nc", "licensed under cc by nc 4 0"),
    ("unlicense", "released into the public domain", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software"),
]
RARE = 5
SHARE = 0.6


def lowered(text: Column) -> Column:
    """A-Z in lower case as far as words of ASCII letters go.

    lower() is the quick way; of all other letters only the Kelvin sign and the capital I with a dot
    become ASCII by it, so another letter takes their place before.
    """
    return F.lower(F.replace(F.replace(text, F.lit("\u212a"), F.lit("\ue000")), F.lit("\u0130"), F.lit("\ue000")))


def words(text: Column) -> Column:
    return F.array_remove(F.split(lowered(text), BREAKS), "")


def starts(phrase: str) -> Column:
    """Places (from 0) in column w where the words of the phrase stand."""
    parts = phrase.split()
    test = " and ".join(f"get(w, i + {j}) = '{p}'" for j, p in enumerate(parts))
    return F.expr(f"if(size(w) >= {len(parts)}, filter(sequence(0, size(w) - {len(parts)}), i -> {test}), array())")


def rare_words(rows: DataFrame) -> list[tuple[int, str, int, float]]:
    """(template, word, place, idf) of the words that are indexed; df is counted over all rows."""
    vocabulary = sorted({w for _, _, t in TEMPLATES for w in t.split()})
    held = F.array(*map(F.lit, vocabulary))
    got = rows.select(F.explode(F.array_intersect(words(F.col("text")), held)).alias("word")).groupBy("word").count()
    df = {r["word"]: r["count"] for r in got.collect()}  # at most the vocabulary of the templates
    n = rows.count()
    idf = {w: math.log((n + 1) / (df.get(w, 0) + 1)) + 1e-6 for w in vocabulary}
    out = []
    for t, (_, _, text) in enumerate(TEMPLATES):
        parts = text.split()
        pick = sorted(set(parts), key=lambda w: (-idf[w], w))[:RARE]
        out += [(t, w, i, idf[w]) for i, w in enumerate(parts) if w in pick]
    return out


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    index = rare_words(rows)
    rare = F.array(*map(F.lit, sorted({w for _, w, _, _ in index})))
    whole = [sum(i[3] for i in index if i[0] == t) for t in range(len(TEMPLATES))]
    likely = F.contains(lowered(F.col("text")), F.lit("license"))
    base = rows.withColumn("w", words(F.col("text"))).withColumn("uid", F.xxhash64("doc_id", "text"))
    none = F.array().cast("array<int>")
    for k, (phrase, label) in enumerate(PHRASES.items()):
        base = base.withColumn(f"p{k}", F.when(likely, starts(phrase)).otherwise(none))
    found = F.concat(*(f"p{k}" for k in range(len(PHRASES))))
    label = F.array_compact(F.array(*(F.when(F.size(f"p{k}") > 0, F.lit(v)) for k, v in enumerate(PHRASES.values()))))
    joined = F.concat(F.lit(" "), F.array_join("w", " "), F.lit(" "))
    keys = F.array_compact(F.array(*(F.when(F.contains(F.col("joined"), F.lit(f" {key} ")), F.lit(t)) for t, (_, key, _) in enumerate(TEMPLATES))))
    some = F.arrays_overlap("w", rare)
    hit = F.filter(F.transform("w", lambda x, i: F.struct(x.alias("word"), i.alias("at"))), lambda s: F.array_contains(rare, s["word"]))
    base = base.withColumn("joined", F.when(some, joined)).select(
        "doc_id",
        "uid",
        F.size("w").cast("long").alias("n_words"),
        found.alias("found"),
        F.array_distinct(label).alias("own"),
        F.when(some, keys).alias("keys"),
        F.when(some, hit).alias("hits"),
    )
    base = base.withColumn("hits", F.when(F.size("keys") > 0, F.col("hits")))  # without a key phrase nothing can be reported
    base = cut(base, "licence-words")
    posting = spark.createDataFrame(index, "template int, word string, place int, idf double")
    # the index has at most RARE words, with their places, of each template
    vote = base.where("hits is not null").select("uid", "keys", F.explode("hits").alias("hit")).select("uid", "keys", "hit.word", "hit.at").distinct()
    vote = vote.join(F.broadcast(posting), "word").where(F.array_contains(F.col("keys"), F.col("template")))
    vote = vote.groupBy("uid", "template", (F.col("at") - F.col("place")).alias("shift")).agg(F.sum("idf").alias("weight"))
    share = F.col("weight") / F.element_at(F.array(*map(F.lit, whole)), F.col("template") + 1)
    best = vote.groupBy("uid", "template").agg(F.round(F.max(share), 6).alias("share")).where(F.col("share") >= SHARE)
    name = F.element_at(F.array(*(F.lit(t[0]) for t in TEMPLATES)), F.col("template") + 1)
    best = best.groupBy("uid").agg(F.collect_set(name).alias("more"), F.max("share").alias("share"))
    out = base.drop("hits", "keys").join(best, "uid", "left")
    every = F.array_sort(F.array_union("own", F.coalesce("more", F.array().cast("array<string>"))))
    return out.select(
        "doc_id",
        "n_words",
        F.size("found").cast("long").alias("n_base"),
        F.array_min("found").cast("long").alias("first_word"),
        F.array_max("found").cast("long").alias("last_word"),
        F.array_join(F.array_sort("own"), ",").alias("base_labels"),
        F.array_join(every, ",").alias("labels"),
        F.when(F.size("found") > 0, F.lit(1.0)).otherwise(F.least(F.coalesce("share", F.lit(0.0)), F.lit(1.0))).alias("score"),
    )
