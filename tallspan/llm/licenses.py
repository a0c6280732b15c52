"""Licence scan by a positional index of rare words, in DataFrame expressions only.

Templates are word sequences with a mandatory key phrase. Document frequencies of the
templates' words are counted over the whole table; the two rarest words of a template
are its keys. A file's places of those words, moved back by the words' places in the
template, are intersected: a common start is a candidate, and the key phrase is verified
there word by word. A candidate's score is the share of the template's weight, by
inverse document frequency, that stands in place around it.

Defined results: a null or empty text has no words, no labels and score 0; an empty
table gives no rows; every row is scanned; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Phrases whose places are counted, and their labels.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Further templates as (label, words before, key phrase, words after).
TEMPLATES = [
    ("gpl", "licensed under the", "gnu general public license", "version"),
    ("gpl", "under the terms of the", "gnu general public license", "as published by the free software foundation"),
    ("gpl", "", "gnu gpl", ""),
    ("lgpl", "licensed under the", "gnu lesser general public license", "version"),
    ("agpl", "licensed under the", "gnu affero general public license", "version"),
    ("fdl", "under the terms of the", "gnu free documentation license", "version"),
    ("apache", "licensed under the", "apache license", "version 2 0"),
    ("apache", "", "apache 2 0 license", ""),
    ("mit", "released under the", "mit license", ""),
    ("mit", "", "permission is hereby granted free of charge to any person obtaining a copy", "of this software and associated documentation files"),
    ("bsd", "", "redistribution and use in source and binary forms with or without modification", "are permitted provided that the following conditions are met"),
    ("bsd", "licensed under the", "bsd license", ""),
    ("bsd", "licensed under the", "bsd 3 clause", "license"),
    ("bsd", "licensed under the", "bsd 2 clause", "license"),
    ("mpl", "subject to the terms of the", "mozilla public license", "v 2 0"),
    ("epl", "under the terms of the", "eclipse public license", "version"),
    ("isc", "licensed under the", "isc license", ""),
    ("isc", "", "permission to use copy modify and or distribute this software", "for any purpose with or without fee is hereby granted"),
    ("boost", "distributed under the", "boost software license", "version 1 0"),
    ("unlicense", "", "this is free and unencumbered software", "released into the public domain"),
    ("cc-by-nc", "licensed under", "cc by nc", "4 0"),
    ("cc-by-sa", "licensed under", "cc by sa", "4 0"),
    ("cc-by-nd", "licensed under", "cc by nd", "4 0"),
    ("cc-by", "licensed under a", "creative commons attribution", "license"),
    ("cc0", "", "cc0 1 0 universal", ""),
    ("cc0", "", "creative commons zero", ""),
    ("proprietary", "", "all rights reserved", ""),
]
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = f"regexp_extract_all(translate(coalesce(cast(text as string), ''), '{_UPPER}', '{_LOWER}'), '[^\\\\x00-\\\\x2F\\\\x3A-\\\\x60\\\\x7B-\\\\x7F]+', 0)"


def all_templates() -> list[tuple[str, list[str], int, int]]:
    """(label, words, start and length of the key phrase); those of BASE come first."""
    out = [(label, phrase.split(), 0, len(phrase.split())) for phrase, label in BASE.items()]
    for label, before, key, after in TEMPLATES:
        out.append((label, [*before.split(), *key.split(), *after.split()], len(before.split()), len(key.split())))
    return out


def document_frequencies(docs: DataFrame, vocabulary: list[str]) -> tuple[int, dict[str, int]]:
    """Rows, and rows that hold each word of a fixed vocabulary; one pass, one row per word and task shuffled."""
    listed = ", ".join(f"'{w}'" for w in vocabulary)
    own = docs.select(F.expr(f"array_distinct(filter({_WORDS}, w -> w in ({listed})))").alias("own"))
    counts = own.select(F.explode(F.expr("concat(own, array(''))")).alias("w")).groupBy("w").count().collect()
    found = {r.w: int(r["count"]) for r in counts}
    return found.pop("", 0), found


def scanned(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, base starts, labels (distinct, sorted) and score of every row."""
    templates = all_templates()
    vocabulary = sorted({w for _, words, _, _ in templates for w in words})
    keys_of: list[list[int]] = []
    rows, frequency = document_frequencies(docs, vocabulary)
    weight = {w: round(math.log((rows + 1) / (frequency.get(w, 0) + 1)) + 1, 6) for w in vocabulary}
    for _, words, at, size in templates:
        places = sorted(range(at, at + size), key=lambda j: (frequency.get(words[j], 0), words[j], j))
        # two different words where the phrase has them
        other = next((j for j in places[1:] if words[j] != words[places[0]]), places[-1])
        keys_of.append([places[0], other])
    keys = sorted({templates[t][1][j] for t, own in enumerate(keys_of) for j in own})
    listed = ", ".join(f"'{w}'" for w in keys)
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.expr(_WORDS).alias("words"))
    df = df.withColumn("hits", F.expr(f"filter(transform(words, (w, i) -> if(w in ({listed}), struct(w as w, i as i), null)), h -> h is not null)"))
    starts = []
    for t, (_, words, at, size) in enumerate(templates):
        a, b = keys_of[t]
        place = [f"transform(filter(hits, h -> h.w = '{words[j]}'), h -> h.i - {j})" for j in (a, b)]
        verify = " and ".join(f"get(words, p + {j}) = '{words[j]}'" for j in range(at, at + size))
        starts.append(f"filter(array_intersect({place[0]}, {place[1]}), p -> {verify})")
    none = "cast(array() as array<int>)"
    df = df.withColumn("starts", F.expr(f"if(size(hits) = 0, array({', '.join([none] * len(templates))}), array({', '.join(starts)}))"))
    base = len(BASE)
    shares = []
    for t, (_, words, _, _) in enumerate(templates):
        total = sum(weight[w] for w in words)
        own = " + ".join(f"if(get(words, p + {j}) <=> '{w}', {weight[w] / total!r}D, 0D)" for j, w in enumerate(words))
        shares.append(f"coalesce(array_max(transform(starts[{t}], p -> {own})), 0D)")
    labels = [f"if(size(starts[{t}]) > 0, '{label}', null)" for t, (label, _, _, _) in enumerate(templates)]
    joined = lambda xs: f"array_sort(array_distinct(filter(array({', '.join(xs)}), x -> x is not null)))"
    return df.select(
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        F.expr(f"flatten(slice(starts, 1, {base}))").alias("base_starts"),
        F.expr(f"if(size(hits) = 0, cast(array() as array<string>), {joined(labels[:base])})").alias("base_labels"),
        F.expr(f"if(size(hits) = 0, cast(array() as array<string>), {joined(labels)})").alias("labels"),
        F.expr(f"if(size(hits) = 0, 0D, least(1D, greatest({', '.join(shares)})))").alias("score"),
    )


def op9_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scanned(spark.read.parquet(f"{sf_dir}/documents.parquet")).select(
        "doc_id", "n_words", F.size("base_starts").cast("long").alias("n_base"), F.array_min("base_starts").cast("long").alias("first_word"), F.array_max("base_starts").cast("long").alias("last_word"), F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score"
    )
