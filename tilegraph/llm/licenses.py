"""Licence scan by a positional index of rare tokens.

The index holds, for the rarest words of each licence text below, their postings (text, place in
it); rarity is the inverse document frequency, counted over all documents. A text that is covered
by LEAST_COVER may differ in some places; the index has two places more of each text, so at least
two of them agree wherever it stands, whatever else the file holds. Every occurrence of an indexed
word in a file votes for the place where the licence text would begin (place in the file less
place in the text). Places with two votes are held against the whole licence text, and a label
also needs its key phrase to stand in the file.

All steps of one file stay in its row, in array functions; only the document frequencies of
the fixed vocabulary are shuffled (one row for each word and task). Files without any of the
words that the key phrases hinge on get no further than a count of words.

Nulls and empty texts: no words, no labels, score 0. Repeated rows and ties: each row has its
own result. Empty table: empty result. Other columns are not read.
"""

from __future__ import annotations

import math
import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import text_or_empty

SEPARATORS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"

#: Phrases whose places are always reported.
BASE = {"mit": "under the mit license", "apache-2": "apache license version 2", "cc-by-nc": "cc by nc"}

#: Label, licence text, key phrase that must stand in the file.
TEXTS = [
    ("mit", "released under the mit license", "the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "permission is hereby granted free of charge"),
    ("apache-2", "licensed under the apache license version 2 0", "apache license version 2"),
    ("cc-by-nc", "licensed under cc by nc 4 0", "cc by nc"),
    ("cc-by", "licensed under the creative commons attribution 4 0 international license", "creative commons attribution"),
    ("gpl-3", "this work is licensed under the gnu general public license version 3", "gnu general public license version 3"),
    ("lgpl-3", "licensed under the gnu lesser general public license version 3", "gnu lesser general public license"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0", "mozilla public license"),
    ("bsd-3", "redistribution and use in source and binary forms with or without modification are permitted", "redistribution and use in source and binary forms"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "unencumbered software released into the public domain"),
]
STOP_WORDS = {"a", "and", "any", "are", "by", "in", "into", "is", "of", "or", "the", "this", "to", "under", "with", "without"}
#: Each key phrase, and each base phrase, holds one of these.
ANCHORS = ("license", "apache", "gnu", "hereby", "mozilla", "commons", "redistribution", "unencumbered")

LEAST_COVER, LEAST_VOTES = 0.7, 2


def vocabulary() -> list[str]:
    return sorted({w for _, text, _ in TEXTS for w in text.split()} - STOP_WORDS)


def prepared(docs: DataFrame, keep: list[str]) -> DataFrame:
    text = F.col("_text")
    one = SEPARATORS[:-1]
    gate = text.rlike(rf"(?i){'|'.join(ANCHORS)}|(?:^|{one})cc(?:{one}|$)")
    df = docs.select(*keep, text_or_empty().alias("_text")).withColumn("_gate", gate)
    lowered = F.when(F.col("_gate"), F.translate(text, string.ascii_uppercase, string.ascii_lowercase)).otherwise(text)
    return df.select(*keep, "_gate", F.array_remove(F.split(lowered, SEPARATORS), "").alias("_words"))


def inverse_frequencies(docs: DataFrame) -> dict[str, float]:
    """log(documents / documents with the word) for the fixed vocabulary, over all documents."""
    known = F.array(*map(F.lit, vocabulary()))
    words = F.array_remove(F.split(F.translate(text_or_empty(), string.ascii_uppercase, string.ascii_lowercase), SEPARATORS), "")
    found = docs.select(F.explode(F.concat(F.array_intersect(words, known), F.array(F.lit("")))).alias("w")).groupBy("w").count()
    counts = {r["w"]: r["count"] for r in found.collect()}  # at most the vocabulary and one
    n = counts.get("", 0)
    return {w: math.log((n + 1) / (counts.get(w, 0) + 1)) for w in vocabulary()}


def rarest_places(text: str, idf: dict[str, float]) -> list[int]:
    """Places of a licence text to index: LEAST_VOTES of them agree at any place that covers the text."""
    words = text.split()
    least = next(k for k in range(len(words) + 1) if k / len(words) >= LEAST_COVER)
    ranked = sorted(range(len(words)), key=lambda k: (-idf.get(words[k], -math.inf), k))
    return ranked[: len(words) - least + LEAST_VOTES]


def places(words: Column, phrase: str) -> Column:
    parts = phrase.split()

    def here(x: Column, i: Column) -> Column:
        out = x == parts[0]
        for k, part in enumerate(parts[1:], 1):
            out = out & (F.get(words, i + k) == part)
        return F.when(out, i.cast("long"))

    return F.filter(F.transform(words, here), lambda x: x.isNotNull())


def scan(docs: DataFrame, keep: list[str]) -> DataFrame:
    """Columns `keep`, counts, places of base phrases, labels and score for each row of docs."""
    idf = inverse_frequencies(docs)
    df = prepared(docs, keep)
    gate, words = F.col("_gate"), F.col("_words")
    nothing = F.array().cast("array<bigint>")
    df = df.withColumns({f"_base{k}": F.when(gate, places(words, phrase)).otherwise(nothing) for k, phrase in enumerate(BASE.values())})

    postings: dict[str, list[tuple[int, int]]] = {}
    for t, (_, text, _) in enumerate(TEXTS):
        for k in rarest_places(text, idf):
            postings.setdefault(text.split()[k], []).append((t, k))
    known = F.array(*map(F.lit, postings))
    index = F.create_map(*(x for w, found in postings.items() for x in (F.lit(w), F.array(*(F.struct(F.lit(t).alias("t"), F.lit(k).alias("k")) for t, k in found)))))
    texts = F.array(*(F.split(F.lit(text), " ") for _, text, _ in TEXTS))
    df = df.withColumn("_found", F.when(gate, F.filter(F.transform(words, lambda w, i: F.struct(w.alias("w"), i.alias("i"))), lambda x: F.array_contains(known, x["w"]))))
    votes = F.flatten(F.transform("_found", lambda x: F.transform(index[x["w"]], lambda p: F.struct(p["t"].alias("t"), (x["i"] - p["k"]).alias("d")))))
    df = df.withColumn("_votes", F.sort_array(votes))
    v = F.col("_votes")
    twice = F.filter(v, lambda x, i: (F.get(v, i - 1) == x) & ~F.coalesce(F.get(v, i - 2) == x, F.lit(False)))
    df = df.withColumn("_starts", twice)
    cover = F.transform("_starts", lambda x: F.struct(x["t"].alias("t"), (F.size(F.filter(F.get(texts, x["t"]), lambda w, j: F.coalesce(F.get(words, x["d"] + j) == w, F.lit(False)))) / F.size(F.get(texts, x["t"]))).alias("c")))
    df = df.withColumns({"_cover": F.coalesce(cover, F.array().cast("array<struct<t:int,c:double>>")), "_flat": F.when(gate, F.concat(F.lit(" "), F.array_join(words, " "), F.lit(" "))).otherwise("")})
    covered = lambda t: F.exists("_cover", lambda x: (x["t"] == t) & (x["c"] >= LEAST_COVER))
    accepted = [covered(t) & F.contains("_flat", F.lit(f" {key} ")) for t, (_, _, key) in enumerate(TEXTS)]
    df = df.withColumn("_accepted", F.array(*(F.when(ok, F.lit(TEXTS[t][0])) for t, ok in enumerate(accepted))))
    base = F.array(*(F.when(F.size(f"_base{k}") > 0, F.lit(label)) for k, label in enumerate(BASE)))
    df = df.withColumn("_all", F.concat(*(f"_base{k}" for k in range(len(BASE)))))
    named = lambda x: F.array_join(F.sort_array(F.array_distinct(F.filter(x, lambda y: y.isNotNull()))), ",")
    best = F.coalesce(F.array_max(F.transform("_cover", lambda x: F.when(F.get("_accepted", x["t"]).isNotNull(), x["c"]))), F.lit(0.0))
    return df.select(
        *keep,
        F.size("_words").cast("long").alias("n_words"),
        F.size("_all").cast("long").alias("n_base"),
        F.array_min("_all").alias("first_word"),
        F.array_max("_all").alias("last_word"),
        named(base).alias("base_labels"),
        named(F.concat(base, "_accepted")).alias("labels"),
        F.round(F.when(F.size("_all") > 0, F.lit(1.0)).otherwise(best), 6).alias("score"),
    )
