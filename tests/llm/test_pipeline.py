"""The pipeline on planted documents: every stage's decisions take effect, clean documents stay."""

import numpy as np

from series_engine.llm.common import table


def test_pipeline_stages(spark, sf, tmp_path):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "simhash_near_dedup", "benchmark_decontamination", "pii", "packing"]
    docs = table(spark, sf, "documents")
    bench = table(spark, sf, "benchmark").first()
    rng = np.random.RandomState(0)
    prose = [r.text for r in docs.where("lang = 'en' and n_chars between 1500 and 4000").orderBy("doc_id").limit(40).collect()]
    words = " ".join(prose).split()
    clean = [(50_000 + i, " ".join(rng.choice(words, 250))) for i in range(20)]
    planted = [
        (60_000, clean[0][1]), (60_001, clean[1][1].replace(clean[1][1].split()[100], "altered", 1)), (60_002, " ".join(rng.choice(words, 120)) + " " + bench.text + " tail of it"),
        (60_003, None), (60_004, "12345 ... !!!"), (60_005, " ".join(rng.choice(words, 200)) + " write to jo@example.com or 10.1.2.3"),
    ]
    extra = spark.createDataFrame([(i, t, "en", "src0", len(t or "")) for i, t in clean + planted], docs.schema)
    d = docs.unionByName(extra)
    kept = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before, d = d, corpus_pipeline.materialize(stage(spark, d, sf), "test")
        if k < 4:
            assert d.columns == before.columns
        kept.append({r.doc_id for r in d.select("doc_id").distinct().collect()})
        if k == 3:
            masked = d.where("doc_id = 60005").first()
    fine = {i for i, _ in clean}
    assert all(fine <= k for k in kept)
    assert not {60_003, 60_004} & kept[0] and {60_000, 60_001, 60_002, 60_005} <= kept[0]
    assert not {60_000, 60_001} & kept[1] and 60_002 in kept[1]
    assert 60_002 not in kept[2]
    assert "[EMAIL]" in masked.text and "[IP]" in masked.text and "example.com" not in masked.text and masked.n_chars == len(masked.text)
    assert kept[4] == kept[3] == kept[2]


def test_run(spark, sf):
    import corpus_pipeline

    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 100 and corpus_pipeline.ORACLE_SQL is None
