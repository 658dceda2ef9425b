import numpy as np

import corpus_pipeline as cp
from privcube.llm import bpe, common, decontamination, toxicity
from tests.llm.test_ngram_join import brute
from tests.llm.test_pii import brute as personal


def test_stages_against_brute_force(spark, sf):
    docs = common.table(spark, sf, "documents")
    columns, kept = docs.columns, docs
    before = {r.doc_id: r.text for r in docs.collect()}

    scores = dict(toxicity.op7_toxicity(spark, sf).select("doc_id", "predicted").collect())
    kept = common.written(cp.drop_toxic(spark, kept, sf), "t")
    assert kept.columns == columns and {r.doc_id for r in kept.collect()} == {i for i, p in scores.items() if not p}

    rows = [(r.doc_id, r.text) for r in kept.collect()]
    groups = brute(rows, 5, 80)
    kept = common.written(cp.drop_copies(spark, kept, sf), "t")
    assert kept.columns == columns and sorted(r.doc_id for r in kept.collect()) == sorted({g for _, _, g in groups})

    leaks = {r.doc_id for r in decontamination.op9_decontamination(spark, sf).collect()}
    ids = {r.doc_id for r in kept.collect()} - leaks
    kept = common.written(cp.drop_leaks(spark, kept, sf), "t")
    assert kept.columns == columns and {r.doc_id for r in kept.collect()} == ids

    kept = common.written(cp.redact(spark, kept, sf), "t")
    after = {r.doc_id: r for r in kept.collect()}
    assert kept.columns == columns and set(after) == ids
    for i, r in after.items():
        assert r.n_chars == len(r.text) and not personal(r.text)
        assert personal(before[i]) or r.text == before[i]

    merger = bpe.Merger(bpe.load_ranks(bpe.vocabulary_path()))
    out = {r.doc_id: r for r in cp.encode(spark, kept, sf).collect()}
    for i, r in after.items():
        assert bytes(out[i].ids) == bpe.encode_texts([r.text], merger, bpe.class_table())[0] and out[i].n_tokens == len(out[i].ids) // 4
    assert sorted(cp.run(spark, sf).select("doc_id").toPandas().doc_id) == sorted(ids)


def test_edges(spark, sf):
    rows = [(1, None, "en", "s", 0), (2, "", "en", "s", 0), (3, "one two three four five six", "en", None, 27), (3, "one two three four five six", "en", None, 27), (4, "one two three four five six", None, "s", 27), (None, "one two three four five six", "en", "s", 27), (None, None, None, None, None), (5, "x " * 150_000, "en", "s", 300_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for size, d in ((6, docs), (0, docs.limit(0))):
        for _, stage in cp.STAGES:
            d = common.written(stage(spark, d, sf), "t")
        assert d.count() == size
    assert np.array(d.columns).tolist() == ["doc_id", "n_tokens", "ids", "ends"]
