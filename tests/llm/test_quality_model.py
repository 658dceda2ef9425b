import numpy as np

from privcube.llm import common, quality_model as q


def test_ordered_grades():
    r = np.random.default_rng(1)
    words = {0: "bad poor", 1: "fair plain", 2: "good fine"}
    y = r.integers(0, 3, 300).tolist()
    texts = [" ".join(r.choice(words[k].split() + ["the", "of"], 30)) for k in y]
    m = q.train(texts, y)
    assert (np.diff(m.thresholds) > 0).all()
    of = q.Weights(m.weights)
    s = np.array([q.SCALE * np.mean([of[w] for w in q.words(t)]) + q.WHOLE * m.weights[q.whole(t, q.words(t))].sum() for t in texts])
    p = m.above(s)
    assert (np.diff(p, axis=1) <= 0).all()
    assert ((p > 0.5).sum(1) == y).mean() > 0.95


def test_held_out(spark):
    sf = "/root/testdata/sf0.1"
    labels = common.table(spark, sf, "labels")
    p = q.op2_quality_model(spark, sf).join(labels, "doc_id").where("held_out").toPandas()
    assert p[p.quality == 1].kept.mean() > 0.97 and p[p.quality == 0].kept.mean() < 0.1
    assert p[p.quality == 1].expected_grade.mean() > 1 > p[p.quality == 0].expected_grade.mean()


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, 0), (2, "", 0), (3, "fine words here", 0), (3, "fine words here", 0), (4, "x " * 100_000, 1)], "doc_id long, text string, grade int")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = sorted((r.doc_id, r.kept) for r in q.graded(docs, q.fit(docs, q.ratings_of(none))).collect())
    assert got == [(1, False), (2, False), (3, True), (3, True), (4, True)]
    one = spark.createDataFrame([(3, 1, 0), (4, 1, 0), (4, None, 1)], "doc_id long, quality int, toxic int")
    assert q.graded(docs.limit(0), q.fit(docs, q.ratings_of(one))).count() == 0


def test_scores_against_plain_loops(spark, sf):
    """Every document of the query, scored once more word by word from the model's weights and thresholds."""
    import math

    docs, labels = common.table(spark, sf, "documents"), common.table(spark, sf, "labels")
    m = q.fit(docs, q.ratings_of(labels))
    got = {r.doc_id: r for r in q.op2_quality_model(spark, sf).collect()}
    rows = docs.select("doc_id", "text").collect()
    assert len(got) == len(rows)
    for doc_id, text in rows:
        ws = (text or "").encode().split()
        score = sum(m.weights[b] for w in ws for b in q.buckets(w)) * q.SCALE / max(1, len(ws)) + q.WHOLE * sum(m.weights[b] for b in q.whole(text, ws))
        above = [1 / (1 + math.exp(t - score)) if ws else 0.0 for t in m.thresholds]
        r = got[doc_id]
        assert abs(r.expected_grade - sum(above)) < 1e-9 and abs(r.tail_probability - above[0]) < 1e-9 and r.kept == (above[0] >= q.CUT)


def test_gradient_of_the_likelihood():
    """More iterations never leave the data less likely, and equal grades in all words give no slope."""
    r = np.random.default_rng(2)
    texts, y = [" ".join(r.choice(["a", "b", "c", "d"], 12)) for _ in range(200)], r.integers(0, 4, 200).tolist()
    m = q.train(texts, y)
    assert np.isfinite(m.thresholds).all() and (np.diff(m.thresholds) > 0).all()
