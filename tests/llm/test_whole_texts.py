"""Disguises alone in a text; declarations deep in a text; more labelled languages than 64."""

import numpy as np
import pytest


@pytest.mark.parametrize(
    "text, kind, part",
    [
        ("write to jane.doe at example.com today", "email", "jane.doe at example.com"),
        ("bob at example dot com", "email", "bob at example dot com"),
        ("jane{at}example.org", "email", "jane{at}example.org"),
        ("jane@example (dot) org", "email", "jane@example (dot) org"),
        ("four dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one dash one", "card", "four dash one"),
        ("plus one dash five dash five dash five dash one dash two dash three dash four dash five dash six", "phone", "plus one dash five"),
        ("call plus 15551234567", "phone", "plus 15551234567"),
        ("nine point nine point nine point nine", "ip", "nine point nine point nine point nine"),
    ],
)
def test_op2_each_disguise_alone(text, kind, part):
    from series_engine.llm.pii_transducer import find_spans, mask_text

    start = text.index(part)
    assert any(a == start for a, _ in find_spans(text)[1][kind]), find_spans(text)
    assert part not in mask_text(text)


def test_op4_late_declaration(spark):
    from series_engine.llm.language_fusion import identify

    en, fr = "the house and the garden of the town are with them there", "la maison et le jardin de la ville sont avec eux pour les"
    given = [(i, f"{en} {i}", "en", "a.example.com") for i in range(60)] + [(100 + i, f"{fr} {i}", "fr", "b.example.com") for i in range(60)]
    both = f"{en} {fr} " * 30  # over 2,048 characters, as much of one language as of the other
    given += [(900 + i, both + f"<html class='x' lang='{k}'> zq", None, "new.example.com") for i, k in enumerate(("fr", "en"))]
    got = {r.doc_id: r for r in identify(spark.createDataFrame(given, "doc_id long, text string, lang string, source string"), accept=0.0).collect()}
    assert got[900].language == "fr" and got[901].language == "en"
    assert min(got[900].posterior, got[901].posterior) > 0.8


def test_op4_every_label_is_trained(spark):
    from series_engine.llm.language_fusion import identify, sample_rows

    rng = np.random.RandomState(0)
    labels = [a + b for a in "abcdefgh" for b in "qrstuvwxy"][:70]
    words = {k: ["".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), 5)) for _ in range(12)] for k in labels}
    text = lambda k: " ".join(rng.choice(words[k], 60))
    given = [(100 * i + j, text(k), k, "a.example.com") for i, k in enumerate(labels) for j in range(3 if i < 60 else 2)]
    given += [(10_000 + i, text(k), None, None) for i, k in enumerate(labels)]
    df = spark.createDataFrame(given, "doc_id long, text string, lang string, source string")
    assert {k for _, k in sample_rows(df, 2)} == set(labels) and len(sample_rows(df, 2)) == 140
    got = {r.doc_id: r for r in identify(df).collect()}
    assert [got[10_000 + i].text_language for i in range(70)] == labels and all(got[10_000 + i].language == k for i, k in enumerate(labels))
