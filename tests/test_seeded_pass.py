"""Many queries against many series: two passes over the points, in wide blocks, give what a brute force gives."""

import numpy as np
import pytest


@pytest.mark.parametrize("noise", [0.05, 2.0])  # limits that rule out most tiles, and limits that rule out few
def test_two_passes_in_wide_blocks(spark, monkeypatch, noise):
    from series_engine.functions.summarize import z_batch
    from series_engine.plans import search as S
    from series_engine.plans.index import build_index
    from series_engine.sources import collections as C

    for name, value in (("SWEEP", 1000), ("BLOCK", 64), ("ASKS", 8), ("POINTS", 32 * 150)):
        monkeypatch.setattr(S, name, value)
    walks = C.walks(spark, 700, 32)
    walks = walks.unionByName(walks.where("series_id < 200").selectExpr("series_id + 1000 AS series_id", "values"))  # ties
    asked = C.noisy_members(walks, 2, noise)
    run = S.search(build_index(walks, 32, w=8, leaf_capacity=20), asked, 3, "sorted_pruned")
    assert set(run.phases) == {"seed", "drain"} and len(run.trail) == 3  # 450 queries, 150 at a time; no leaf is looked at
    x, q = (sorted(map(tuple, df.collect())) for df in (walks, asked.select("query_id", "values")))
    ids, z = np.array([r[0] for r in x]), z_batch(np.array([r[1] for r in x]))
    want = []
    for i, p in zip((r[0] for r in q), z_batch(np.array([r[1] for r in q]))):
        d2 = ((z - p) ** 2).sum(axis=1)
        want += [(i, r + 1, int(ids[j])) for r, j in enumerate(np.lexsort((ids, np.round(d2, 9)))[:3])]
    assert sorted((r["query_id"], r["rnk"], r["series_id"]) for r in run.result.collect()) == want
