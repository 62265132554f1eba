"""The corpus pipeline, stage by stage, against brute force on what the stage before kept."""

import corpus_pipeline
from test_operators import naive_components, naive_repeats, texts

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").cache()
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{small}/labels.parquet").collect()}
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality classifier", "exact dedup", "near-dedup", "substring dedup", "packing"]
    results = []
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, small).cache()
        results.append(docs)
        if len(results) < 5:
            assert docs.columns == COLUMNS
    good, distinct, apart, lined, packed = results
    kept = {r.doc_id for r in good.collect()}
    assert sum(labels[i] == 0 for i in kept & set(labels)) <= 1 and all(i in kept for i, q in labels.items() if q == 1)
    first = {}
    for i, t in sorted(texts(good)):
        first.setdefault(t, i)
    assert {r.doc_id for r in distinct.collect()} == set(first.values())
    components = naive_components(texts(distinct))
    assert {r.doc_id for r in apart.collect()} == {i for i, (_, c) in components.items() if i == c}
    assert sorted((str(r.doc_id), r.text) for r in lined.collect()) == [(i, t) for i, t, _ in naive_repeats(texts(apart))]
    assert all(r.n_chars == len(r.text) for r in lined.collect())
    assert {r.doc_id for r in packed.collect()} == {r.doc_id for r in lined.collect()}


def test_run(spark, small):
    assert corpus_pipeline.run(spark, small).count() > 0 and corpus_pipeline.ORACLE_SQL is None


def test_awkward_and_empty_tables(spark, small):
    from test_operators import AWKWARD, SCHEMA

    frame = spark.createDataFrame([(i, t, None, None, None, "x", 1, None, "d", 2, "p", 3, 4) for i, t in AWKWARD], SCHEMA)
    for docs, least in ((frame, 8), (frame.limit(0), 0)):
        columns = docs.columns
        for name, stage in corpus_pipeline.STAGES:
            docs = stage(spark, docs, small).cache()
            assert (docs.count() >= least) if least else not docs.count()
            if name != "packing":
                assert docs.columns == columns
            if name == "substring dedup" and least:
                assert sorted((str(r.doc_id), r.text) for r in docs.collect()) == [(i, t) for i, t, _ in naive_repeats(before)]
            before = texts(docs) if name == "near-dedup" else None
            if name == "exact dedup" and least:
                kept = [(r.doc_id, r.text) for r in docs.collect()]
                assert len({t for _, t in kept}) == len(kept) and all(t is not None for _, t in kept)
