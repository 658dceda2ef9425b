import itertools
import math
import random

import numpy as np

from privcube.llm import decontamination as d


def brute_stretch(equal, item_words):
    least, best = min(d.STRETCH, item_words), None
    if len(equal) < least:
        return None
    for short in (False, True):  # first those of `least` words or more
        for i in range(len(equal)):
            for j in range(i + 1, len(equal) + 1):
                if equal[i] and equal[j - 1] and (j - i < least) == short and sum(equal[i:j]) >= d.SHARE * max(j - i, least) - 1e-9 and (best is None or j - i > best[1] - best[0]):
                    best = (i, j, int(sum(equal[i:j])))
        if best:
            return best


def brute(docs, items):
    """Pairs (doc_id, item_id) with a stretch on some diagonal: every one is tried."""
    out = []
    for doc_id, text in docs:
        w = (text or "").lower().split()
        for item_id, t in items:
            own = (t or "").lower().split()
            for offset in range(1 - len(own), len(w)):
                a, b = max(0, -offset), min(len(own), len(w) - offset)
                if own and brute_stretch([own[k] == w[k + offset] for k in range(a, b)], len(own)):
                    out.append((doc_id, item_id))
                    break
    return sorted(out, key=repr)


def test_stretch_against_brute_force():
    r = random.Random(1)
    for _ in range(400):
        equal = np.array([r.random() < r.choice((0.5, 0.8, 0.95)) for _ in range(r.randint(1, 50))])
        item = max(1, len(equal) + r.choice((0, 0, 1, -3)))
        got, want = d.stretch(equal, item), brute_stretch(equal.tolist(), item)
        assert (got is None) == (want is None) and (got is None or got[1] - got[0] == want[1] - want[0]), (equal, got, want)


def test_finds_changed_passages(spark):
    r = random.Random(2)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    items = [(i, " ".join(word() for _ in range(30))) for i in range(5)] + [(5, "only five words are here"), (6, "too short"), (7, None), (0, "an item whose id is given twice but has its own text here now")]
    docs = []
    for i, (_, t) in enumerate(items[:5]):
        w = t.split()
        for k in range(3, len(w), 7):
            w[k] = word()
        docs.append((i, " ".join([word() for _ in range(50)] + [x.upper() for x in w] + [word() for _ in range(40)])))
    docs += [(10, " ".join(word() for _ in range(4000))), (11, None), (12, ""), (13, "x ONLY five\nwords are here y"), (13, "x ONLY five\nwords are here y"), (14, items[0][1]), (15, " ".join(items[1][1].split()[8:24])), (16, "too short"), (17, "only some words are here"), (None, "too Short")]
    got = d.contaminated(spark.createDataFrame([(*x, 1) for x in docs], "doc_id long, text string, item_id int"), spark.createDataFrame(items, "item_id long, text string"))
    rows = sorted(((x.doc_id, x.item_id) for x in got.collect()), key=repr)
    assert rows == sorted([(i, i) for i in range(5)] + [(13, 5), (13, 5), (14, 0), (15, 1), (16, 6), (17, 5), (None, 6)], key=repr)
    kept = d.clean(spark.createDataFrame([(*x, 1) for x in docs], "doc_id long, text string, item_id int"), spark.createDataFrame(items, "item_id long, text string"))
    assert sorted(x.doc_id for x in kept.collect()) == [10, 11, 12] and kept.columns == ["doc_id", "text", "item_id"]
    for x in got.where("doc_id < 5").collect():
        assert x.n_words >= 25 and x.doc_start >= 50 and x.n_equal >= d.SHARE * x.n_words
    empty = spark.createDataFrame([], "item_id long, text string")
    assert d.contaminated(got.select("doc_id").withColumn("text", got.doc_id.cast("string")), empty).count() == 0


def test_blocks_give_the_same(spark, sf, monkeypatch):
    one = sorted(map(tuple, d.op9_decontamination(spark, sf).collect()))
    monkeypatch.setattr(d, "BLOCK_WORDS", 300)
    assert sorted(map(tuple, d.op9_decontamination(spark, sf).collect())) == one and one


def test_no_placement_of_substitutions_is_missed():
    """Every placement has a hit, up to 25 words with substitutions anywhere. A longer stretch falls
    into parts of 13 to 25 words, and one of them has the share of the whole."""
    n = 0
    for length in range(1, 26):
        subs = length - math.ceil(d.SHARE * length - 1e-9)
        masks = [sum(1 << i for i, c in enumerate(m) if c == "1") << at for m in d.masks_for(length) for at in range(length - len(m) + 1)]
        open_ = changed = np.array([sum(1 << i for i in c) for c in itertools.combinations(range(length), subs)], np.int64)
        for m in masks:
            open_ = open_[(open_ & m) != 0]
        n += len(changed)
        assert not len(open_), (length, [f"{x:b}" for x in open_[:5]])
    assert n > 90_000


def test_query_against_brute_force(spark):
    """The whole operator: passages with words changed anywhere, ends too, by length and number of
    changes, among texts of few words, so that many diagonals come close. Recall is 1."""
    r = random.Random(5)
    some = [f"w{i}" for i in range(12)]
    items = [(i, " ".join(r.choice(some) for _ in range(n))) for i, n in enumerate([1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 11, 12, 13, 14, 16, 20, 30])]
    docs = [(i, " ".join(r.choice(some) for _ in range(r.randint(0, 60)))) for i in range(60)]
    for k, (_, t) in enumerate(items):
        for subs in range(5):
            w = t.split()
            for p in r.sample(range(len(w)), min(subs, len(w))):
                w[p] = "changed"
            docs.append((1000 + 10 * k + subs, " ".join(["before"] * r.randint(0, 3) + w + ["after"] * r.randint(0, 3))))
    got = d.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    want = brute(docs, items)
    assert sorted({(x.doc_id, x.item_id) for x in got.collect()}, key=repr) == want and len(want) > 100
    kept = d.clean(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items[4:], "item_id long, text string"))
    assert {x.doc_id for x in kept.collect()} == {i for i, _ in docs} - {i for i, k in want if k >= 4}


def test_very_long_text():
    item = [f"i{k}" for k in range(20)]
    block = d.Benchmark([(1, " ".join(item))])
    text = " ".join(["x y z"] * 200_000 + item + ["x y z"] * 200_000)
    assert [g[:3] for g in block.verified(d.numbered(block, text))] == [(1, 600_000, 600_020)]


def test_every_disjoint_stretch_is_reported():
    block = d.Benchmark([(1, " ".join(f"w{i}" for i in range(30)))])
    ids = lambda ws: np.array([block.vocabulary.get(w.encode(), 0) for w in ws], np.int64)
    own = [f"w{i}" for i in range(30)]
    text = ["x"] * 4 + own + ["y"] * 3 + own[:15] + ["z"] * 40 + own
    assert sorted(r[1:3] for r in block.verified(ids(text))) == [(4, 34), (37, 52), (92, 122)]
    parts = own[:13] + ["x"] * 4 + own[17:]  # 26 of 30 words are one stretch, two parts of 13 with more between are two
    assert len(block.verified(ids(parts))) == 1
    assert len(block.verified(ids(own[:13] + ["x"] * 40 + own[17:]))) == 2
