"""Experiments over more queries than one block holds."""

from series_engine import experiments as E
from series_engine.plans import search as P


def test_every_block_is_asked(spark, sf, monkeypatch):
    tables = (E.active_roots, E.active_chunks)
    whole = [sorted(map(tuple, f(spark, sf).collect())) for f in tables]
    monkeypatch.setattr(P, "BLOCK", 7)
    assert [sorted(map(tuple, f(spark, sf).collect())) for f in tables] == whole
    assert [tuple(r) for r in E.descent_agrees(spark, sf).collect()] == [(20, 0)]
