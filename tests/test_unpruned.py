"""Counts of series left unpruned: against bounds of every pair, and dealt to more than one task."""

import numpy as np


def test_counts_of_every_pair(spark):
    from series_engine.functions.breakpoints import MODES
    from series_engine.functions.distance import query_bounds
    from series_engine.plans import metrics as M
    from series_engine.plans.index import build_index
    from series_engine.plans.queues import slackened
    from series_engine.plans.search import Queries, seed
    from series_engine.sources import collections as C

    walks = C.walks(spark, 500, 32)
    ix = build_index(walks, 32, w=8, leaf_capacity=20)
    asked = C.noisy_members(walks, 3, 0.4)
    q = Queries.of(asked, 32, 8, True)
    upto = slackened(seed(ix, q, 1)[0].limits())
    words = np.frombuffer(b"".join(ix.summary.toArrow().column("word").to_pylist()), np.uint8).reshape(-1, 8)
    found = M.unpruned(ix, asked, MODES)
    assert "rangepartitioning(leaf" in (plan := found._jdf.queryExecution().toString()) and "REPARTITION_BY_NUM" in plan  # not put together to one task
    rows = {(r["mode"], r["query_id"]): r["unpruned"] for r in found.collect()}
    want = {(mode, int(i)): int((query_bounds(p, words, 32, mode, 256) <= u).sum()) for mode in MODES for i, p, u in zip(q.ids, q.paa, upto)}
    assert rows == want and len(set(want.values())) > 20
