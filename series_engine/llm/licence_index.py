"""Licence scan with a positional index of rare words, in DataFrame functions only.

Templates are licence phrases, headers and notices. The index maps each distinctive template word to its postings
(template, position). Of a template's words the ones with the highest inverse document frequency over all files are
its keys: every key in a file votes for the places where the template would have to start, places on which enough of
the keys agree by relative position (a few words of slack for text put in or left out) are compared with the whole
template, and mandatory key phrases must stand in that window. The phrases of the base search take no slack and no
missing word. The index holds the fixed templates and is part of the plan; only word counts are shuffled.
"""

from __future__ import annotations

import math
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# fixed values: the phrases of the base search and their labels
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
# fixed values: licence texts as label, template, key phrases that must stand in it
_GPL = (
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as "
    "published by the free software foundation either version {0} of the license or at your option any later version"
)
ADDED = [
    *((f"gpl-{v}", t.format(v), ("gnu general public license", f"version {v}")) for v in (2, 3) for t in ("gnu general public license version {0}", _GPL)),
    ("lgpl", "gnu lesser general public license", ("gnu lesser general public license",)),
    ("mpl", "mozilla public license", ("mozilla public license",)),
    ("spdx", "spdx license identifier", ("spdx license identifier",)),
    ("bsd", "redistribution and use in source and binary forms", ("source and binary forms",)),
    (
        "bsd",
        "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
        ("redistribution and use", "source and binary forms"),
    ),
    ("mit-text", "permission is hereby granted free of charge to any person", ("permission is hereby granted",)),
    (
        "mit-text",
        "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software "
        "to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute "
        "sublicense and or sell copies of the software",
        ("permission is hereby granted", "without restriction"),
    ),
    (
        "apache-2",
        "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license "
        "you may obtain a copy of the license at",
        ("apache license", "in compliance with the license"),
    ),
]
# words that also stand in ordinary prose are no index keys
_COMMON = set(
    "a and any are as at by can conditions copies copy deal either except file files following forms free general in including is it later may "
    "merge met modify not obtain obtaining of option or permitted person provided public publish published rights sell software source terms "
    "that the this to under use version with without you 0 2 3".split()
)
_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


class Template(NamedTuple):
    label: str
    words: list[str]
    phrases: tuple[str, ...]
    slack: int
    base: bool


TEMPLATES = [Template(label, p.split(), (), 0, True) for p, label in BASE.items()] + [
    Template(label, text.split(), phrases, max(2, len(text.split()) // 10), False) for label, text, phrases in ADDED
]
INDEX_WORDS = sorted({w for t in TEMPLATES for w in t.words} - _COMMON)


def _lower(text: Column) -> Column:
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(text, upper, upper.lower())


def _any_of(words: list[str]) -> Column:
    """A pattern for any of ``words`` as a whole word; the alternatives are grouped by their first letter."""
    by: dict[str, list[str]] = {}
    for w in words:
        by.setdefault(w[0], []).append(w[1:])
    groups = "|".join(f"{first}(?:{'|'.join(rest)})" for first, rest in sorted(by.items()))
    return F.lit(rf"(?i)(?<![0-9A-Za-z\x{{80}}-\x{{10FFFF}}])(?=[{''.join(sorted(by))}])(?:{groups})(?![0-9A-Za-z\x{{80}}-\x{{10FFFF}}])")


def _words(text: Column) -> Column:
    return F.regexp_extract_all(_lower(text), F.lit(_WORD), F.lit(0))


def document_frequencies(docs: DataFrame) -> dict[str, int]:
    """Number of all documents that hold each index word, and their total under ''; a row per word comes back.

    A document that has no index word at all is settled by one scan for any of them.
    """
    index = F.array(*map(F.lit, INDEX_WORDS))
    held = F.when(F.rlike("text", _any_of(INDEX_WORDS)), F.array_intersect(_words(F.col("text")), index))
    per_word = docs.select(F.explode(F.array_append(F.coalesce(held, F.array().cast("array<string>")), F.lit(""))).alias("word"))
    return dict.fromkeys(INDEX_WORDS, 0) | {"": 0} | {r["word"]: r["n"] for r in per_word.groupBy("word").agg(F.count("*").alias("n")).collect()}


def scan_licences(docs: DataFrame, rarest: int = 6, agree: float = 0.6, least: float = 0.8) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score``.

    Words are runs of digits, letters a-z (A-Z lower-cased) and all characters beyond ASCII. ``n_base`` counts the
    places of the base phrases, ``first_word`` and ``last_word`` are their smallest and largest start (null
    without one). Per template the ``rarest`` words of the highest inverse document frequency are keys (ties by
    word). A place counts if keys of at least ``agree`` of the keys' weight stand where it asks for them; its share
    is the part of the whole template's weight that does, ``score`` the largest share. A place with a share of at
    least ``least`` and all key phrases gives the template's label. A null text is empty: no words, empty labels,
    score 0. One row per input row, repeated rows as often as they stand there; other columns are ignored; an empty
    table gives an empty result; a text is looked at as a whole, whatever its length.
    """
    df = document_frequencies(docs)
    idf = lambda w: math.log((df[""] + 1) / (df.get(w, df[""]) + 1)) + 1.0
    keys = [sorted(set(t.words) & set(INDEX_WORDS), key=lambda w: (-idf(w), w))[:rarest] for t in TEMPLATES]
    used = sorted({w for k in keys for w in k})
    text = F.coalesce("text", F.lit(""))
    rows = docs.select("doc_id", text.alias("text"), F.regexp_count(text, F.lit(_WORD)).cast("long").alias("n_words"), F.rlike(text, _any_of(used)).alias("hit"))
    rows = rows.withColumn("words", F.when(F.col("hit"), _words(F.col("text"))))
    # keys of the file with their positions; most words end at the first test
    keyed = F.transform("words", lambda w, i: F.when(w.isin(used), F.struct(w.alias("w"), i.alias("i"))))
    rows = rows.withColumn("rare", F.filter(keyed, lambda x: x.isNotNull()))
    rows = rows.select("doc_id", "n_words", "hit", *[F.when(F.col("hit"), _places(t, keys[k], idf, 1.0 if t.base else agree)).alias(f"t{k}") for k, t in enumerate(TEMPLATES)])
    passed = [F.exists(f"t{k}", _passes(1.0 if t.base else least)) for k, t in enumerate(TEMPLATES)]
    base = [k for k, t in enumerate(TEMPLATES) if t.base]
    starts = F.flatten(F.array(*[F.transform(F.filter(f"t{k}", _passes(1.0)), lambda x: x["at"]) for k in base]))
    label_list = lambda some: F.array_join(F.array_sort(F.array_distinct(F.filter(F.array(*[F.when(passed[k], F.lit(TEMPLATES[k].label)) for k in some]), lambda x: x.isNotNull()))), ",")
    best = F.greatest(F.lit(0.0), *[F.array_max(F.transform(f"t{k}", lambda x: x["share"])) for k in range(len(TEMPLATES))])
    return rows.select(
        "doc_id",
        "n_words",
        F.when(F.col("hit"), F.size(starts)).otherwise(0).cast("long").alias("n_base"),
        F.array_min(starts).cast("long").alias("first_word"),
        F.array_max(starts).cast("long").alias("last_word"),
        label_list(base).alias("base_labels"),
        label_list(range(len(TEMPLATES))).alias("labels"),
        F.round(F.least(F.lit(1.0), best), 6).alias("score"),
    )


def _places(t: Template, keys: list[str], idf, agree: float) -> Column:
    """Places ``(at, share, whole)`` of the template on which its keys agree; ``whole``: the key phrases are there.

    ``share`` is the part of the weight whose words stand within the slack of where a start asks for them. The
    expression is written as SQL: column objects word by word would cost the driver seconds.
    """
    every = [(w, p) for p, w in enumerate(t.words)]
    posts = [(w, p) for w, p in every if w in keys]
    votes = ", ".join(f"transform(filter(rare, x -> x.w = '{w}'), x -> x.i - {p})" for w, p in posts)
    starts = f"array_distinct(filter(concat({votes}), s -> s >= {-t.slack}))"
    first = f"greatest(1, s + e.p + {1 - t.slack})"
    found = f"array_contains(slice(words, {first}, s + e.p + {2 + t.slack} - {first}), e.w)" if t.slack else "get(words, s + e.p) = e.w"

    def share(of: list[tuple[str, int]]) -> str:
        total = sum(idf(w) for w, _ in of)
        table = ", ".join(f"struct('{w}' as w, {p} as p, {idf(w) / total!r}D as x)" for w, p in of)
        return f"aggregate(array({table}), 0.0D, (acc, e) -> acc + if({found}, e.x, 0.0D))"

    window = f"concat(' ', array_join(slice(words, greatest(1, s + {1 - t.slack}), {len(t.words) + 2 * t.slack}), ' '), ' ')"
    whole = " and ".join(f"contains({window}, ' {p} ')" for p in t.phrases) or "true"
    return F.expr(f"transform(filter({starts}, s -> {share(posts)} >= {agree - 1e-9!r}D), s -> struct(s as at, {share(every)} as share, {whole} as whole))")


def _passes(least: float):
    return lambda x: (x["share"] >= least - 1e-9) & x["whole"]
