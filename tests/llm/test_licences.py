"""Licence labels and scores against a plain search over every place of every template."""

import math
import re

import pytest

from series_engine.llm.licence_index import INDEX_WORDS, TEMPLATES, scan_licences

MIT = (
    'Permission is hereby granted, free of charge, to any person obtaining a copy of this nice software and associated documentation files (the "Software"), '
    "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, "
    "and/or sell copies of the Software"
)
CASES = [
    ("GNU General Public License, either version 3", "gpl-3"),
    ("gnu general public license version 2", "gpl-2"),
    ("GNU General Public License", ""),
    ("version 3 license public general gnu", ""),
    ("GNU Lesser General Public License", "lgpl"),
    (MIT, "mit-text"),
    (MIT.replace("without restriction", "with no restriction"), "mit-text"),  # the short form is still there
    (MIT.replace("is hereby granted", "was hereby granted"), ""),
    ("Redistribution and use of it in source and binary forms", "bsd"),
    ("redistribution and binary forms and use in source", ""),
    ("under the mit license", "mit"),
    ("under the same mit license", ""),
    ("the license of the apache people in this version", ""),
    (None, ""),
    ("", ""),
]


def by_force(texts, rarest=6, agree=0.6, least=0.8):
    split = [re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) for t in texts]
    n = len(split)
    idf = lambda w: math.log((n + 1) / ((sum(w in x for x in split) if w in INDEX_WORDS else n) + 1)) + 1
    out = []
    for words in split:
        labels, score = set(), 0.0
        for t in TEMPLATES:
            keys = sorted(set(t.words) & set(INDEX_WORDS), key=lambda w: (-idf(w), w))[:rarest]

            def share(s, posts, t=t):
                held = [idf(w) for w, p in posts if w in words[max(0, s + p - t.slack) : max(0, s + p + t.slack + 1)]]
                return sum(held) / sum(idf(w) for w, _ in posts)

            every = [(w, p) for p, w in enumerate(t.words)]
            posts = [(w, p) for w, p in every if w in keys]
            voted = {i - p for i, x in enumerate(words) for w, p in posts if x == w and i - p >= -t.slack}
            for s in voted:
                if share(s, posts) < (1 if t.base else agree) - 1e-9:
                    continue
                whole = share(s, every)
                score = max(score, whole)
                window = " " + " ".join(words[max(0, s - t.slack) : max(0, s - t.slack) + len(t.words) + 2 * t.slack]) + " "
                if whole >= (1 if t.base else least) - 1e-9 and all(f" {p} " in window for p in t.phrases):
                    labels.add(t.label)
        out.append((",".join(sorted(labels)), round(min(1.0, score), 6)))
    return out


def test_labels_and_scores(spark, sf):
    from series_engine.llm.common import table

    texts = [t for t, _ in CASES] + [r.text for r in table(spark, sf, "documents").select("text").collect()]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {r.doc_id: r for r in scan_licences(df).collect()}
    want = by_force(texts)
    assert [got[i].labels for i in range(len(texts))] == [x for x, _ in want]
    assert [got[i].score for i in range(len(texts))] == pytest.approx([s for _, s in want], abs=2e-6)
    assert [got[i].labels for i in range(len(CASES))] == [label for _, label in CASES]
