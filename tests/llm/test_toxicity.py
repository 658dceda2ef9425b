import numpy as np

from privcube.llm import common, toxicity as t


def test_gradient():
    net = t.Network()
    r = np.random.default_rng(0)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    x = r.standard_normal((6, t.DIM))
    ids = r.integers(0, 7, (3, t.WINDOW))
    real = np.ones(ids.shape, bool)
    real[0, 9:] = False
    loss = lambda: float(net.forward(net.projected(x), ids, real).astype(np.float64) @ np.array([1.0, -2.0, 0.5]))
    _, kept = net.forward(net.projected(x), ids, real, keep=True)
    grad = net.gradient(ids, kept, np.array([1.0, -2.0, 0.5]))
    for k in ("U", "look", "out", "bias"):
        for _ in range(6):
            at = tuple(r.integers(0, n) for n in net.p[k].shape)
            base = net.p[k][at]
            net.p[k][at] = base + 1e-2
            up = loss()
            net.p[k][at] = base - 1e-2
            down = loss()
            net.p[k][at] = base
            assert abs((up - down) / 2e-2 - grad[k][at]) < 2e-2 * max(1, abs(grad[k][at])), k


def test_windows_cover_every_word():
    for n in (1, 5, 16, 17, 24, 25, 100):
        place, real, text = t.windows([0, n, 3])
        got = np.unique(place[text == 1][real[text == 1]])
        assert got.tolist() == list(range(n)) and place[text == 2][real[text == 2]].tolist() == list(range(n, n + 3))


def test_scores_do_not_depend_on_the_piece(spark, sf):
    net = t.train(["you bad evil thing " * 3, "a calm and kind day " * 40, "evil", "kind words", "", "so bad"] * 3, [1, 0, 1, 0, 0, 1] * 3)
    texts = ["evil day", None, "", "kind " * 5000 + "evil", "calm"]
    alone = [t.score_texts(net, [x])[0] for x in texts]
    assert np.allclose(alone, t.score_texts(net, texts), atol=1e-5)
    assert alone[1] == alone[2] == 0
    assert t.train(["a"], [1]) is None and (t.score_texts(None, ["a"]) == 0).all()


def test_held_out(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = common.table(spark, sf, "documents"), common.table(spark, sf, "labels")
    got = t.op7_toxicity(spark, sf).toPandas().merge(labels.toPandas(), on="doc_id")
    assert (got.held_out == got.doc_id.map(common.held_out)).all()
    held = got[got.held_out]
    pos, neg = held[held.toxic == 1].score.values, held[held.toxic == 0].score.values
    assert (pos[:, None] > neg[None, :]).mean() > 0.93
    assert t.judged(docs.limit(0), labels).count() == 0 and t.judged(docs.limit(3), labels.limit(0)).where("score = 0").count() == 3


def plain_score(net, text):
    """One text by loops over windows, places and directions, from the definition of the network."""
    import math
    import zlib

    p = {k: np.asarray(v, np.float64) for k, v in net.p.items()}
    ws = [w.strip(t.EDGE) for w in (text or "").encode().lower().split()]
    if not ws:
        return 0.0
    sig = lambda x: 1 / (1 + np.exp(-x))

    def vector(w):
        padded = b"^" + w + b"$ "
        tri = [((padded[i] * 65_599 + padded[i + 1]) * 65_599 + padded[i + 2]) * 2_654_435_761 >> 7 for i in range(max(1, len(w)))]
        return p["word"][zlib.crc32(w) % t.WORDS] + sum(p["letter"][k % t.LETTERS] for k in tri) / len(tri)

    H, n, best = t.HIDDEN, len(ws), -math.inf
    starts = [*range(0, max(1, n - t.WINDOW + 1), t.STEP)]
    if starts[-1] + t.WINDOW < n:
        starts.append(n - t.WINDOW)
    for s in starts:
        own = [vector(w) for w in ws[s : s + t.WINDOW]]
        both = []
        for d in (0, 1):
            h, states = np.zeros(H), []
            places = [*own, *[np.zeros(t.DIM)] * (t.WINDOW - len(own))]  # padding is a zero input
            for x in places if d == 0 else places[::-1]:
                g, u = x @ p["W"][d] + p["b"][d][0], h @ p["U"][d]
                z, r = sig(g[:H] + u[:H]), sig(g[H : 2 * H] + u[H : 2 * H])
                h = z * h + (1 - z) * np.tanh(g[2 * H :] + r * u[2 * H :])
                states.append(h)
            both.append(states if d == 0 else states[::-1])
        state = [np.concatenate(x) for x in zip(*both, strict=True)][: len(own)]
        a = np.exp([x @ p["look"] for x in state])
        best = max(best, float((a / a.sum()) @ [x @ p["out"] for x in state] + p["bias"][0]))
    return 1 / (1 + math.exp(-(net.slope * best + net.shift)))


def test_scores_against_plain_loops(spark, sf):
    docs = common.table(spark, sf, "documents")
    net = t.fit(docs, common.table(spark, sf, "labels"))
    got = {r.doc_id: r.score for r in t.op7_toxicity(spark, sf).collect()}
    rows = docs.select("doc_id", "text").orderBy("doc_id").collect()
    assert len(got) == len(rows)
    for doc_id, text in [x for x in rows if len(x.text or "") < 4000][:60] + [max(rows, key=lambda x: len(x.text or ""))]:
        assert abs(got[doc_id] - plain_score(net, text)) < 2e-4, doc_id


def test_filter_keeps_rows_whatever_their_ids(spark):
    net = t.train(["you bad evil thing " * 3, "a calm and kind day " * 40, "evil", "kind words", "", "so bad"] * 3, [1, 0, 1, 0, 0, 1] * 3)
    rows = [(None, "kind words", 1), (None, "evil evil", 2), (3, None, 3), (3, "evil", 4), (3, "calm day", 5), (4, "", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score int")
    cut = (t.score_texts(net, ["evil"])[0] + t.score_texts(net, ["kind words"])[0]) / 2
    out = t.filtered(docs, net, cut)
    assert out.columns == docs.columns and {2, 4}.isdisjoint({r.score for r in out.collect()}) and {1, 3, 6} <= {r.score for r in out.collect()}
    assert t.filtered(docs, None).count() == 6 and t.filtered(docs.limit(0), net).count() == 0
