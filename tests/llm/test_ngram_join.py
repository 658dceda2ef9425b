import random

import numpy as np
import pytest

from privcube.llm import ngram_join as j


def brute(rows, n, percent):
    sets = []
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.append((i, {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()))
    parent = {i: i for i, _ in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, (i, s) in enumerate(sets):
        for k, t in sets[:a]:
            if s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = sorted((find(i), find(k)))
                parent[y] = x
    return sorted((i, len(s), find(i)) for i, s in sets)


def near_copies(r, word, groups, size, edits):
    out = []
    for _ in range(groups):
        base = [word() for _ in range(60)]
        for _ in range(size):
            w = list(base)
            for _ in range(r.randint(0, edits)):
                w[r.randrange(len(w))] = word()
            out.append(" ".join(w))
    return out


@pytest.mark.parametrize("light,n,percent,most", [(96, 4, 85, 1_000_000), (4, 4, 85, 0), (3, 5, 80, 1_000_000)])
def test_against_brute_force(spark, monkeypatch, light, n, percent, most):
    monkeypatch.setattr(j, "LIGHT", light)
    monkeypatch.setattr(j, "SIGNATURES", most)
    r = random.Random(light)
    word = lambda: r.choice("abcdefghijklmnopqrstuvwxyz") + str(r.randrange(300))
    texts = near_copies(r, word, 6, 12, 4) + near_copies(r, word, 1, 40, 3)
    passage = " ".join(word() for _ in range(25))
    texts += [" ".join([passage] + [word() for _ in range(30)]) for _ in range(25)]
    texts += [None, "", "  ", "one two", "ONE  two", "one two three four", "one two three four five", "x " * 5000, "x " * 4000]
    texts += texts[:10]
    r.shuffle(texts)
    rows = [(1000 - i, t) for i, t in enumerate(texts)] + [(5, "same row twice given here"), (5, "same row twice given here")]
    docs = spark.createDataFrame([(*x, 0) for x in rows], "doc_id long, text string, component_id int")
    got = sorted(map(tuple, j.joined(docs, n, percent).collect()))
    assert got == brute(rows, n, percent)


def test_components(spark):
    r = random.Random(3)
    edges = [(k + 1, k) for k in range(40)] + [(100 + k, 100) for k in range(1, 30)] + [(x, y) for x, y in ((r.randrange(200, 260), r.randrange(200, 260)) for _ in range(40)) if x > y]
    got = dict(j.components(spark.createDataFrame(edges, "u long, v long")).collect())
    label = {x: x for e in edges for x in e}
    for _ in range(100):
        for x, y in edges:
            label[x] = label[y] = min(label[x], label[y])
    assert got == label


def test_prefix_filter_bounds():
    for n in range(1, 60):
        for percent in (80, 85):
            least = min(k for k in range(n + 1) if 100 * k >= percent * n)
            assert j.prefix_size(n, percent) == n - least + 1


def test_empty(spark):
    assert j.joined(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_block_pairs_against_all_pairs(monkeypatch):
    monkeypatch.setattr(j, "STEP_BLOCKS", 40)
    r = np.random.default_rng(6)
    for percent in (80, 85):
        lists, ids = np.repeat(np.arange(30), 20), r.integers(0, 60, 600)
        size = (ids * 7919 % 40 + 5).astype(np.int64)
        place = (ids * 31 + lists * 17) % np.array([j.prefix_size(int(n), percent) for n in size])
        want = set()
        for x in range(600):
            for y in range(600):
                if lists[x] == lists[y] and ids[x] < ids[y] and 100 * min(size[x], size[y]) >= percent * max(size[x], size[y]):
                    if min(place[x], place[y]) + min(size[x] - place[x], size[y] - place[y]) >= -(-percent * (size[x] + size[y]) // (100 + percent)):
                        want.add((ids[x], ids[y], size[x], size[y], lists[x]))
        got = list(zip(*j.block_pairs(lists, ids, size, place, percent), strict=True))
        assert len(got) == len(want) > 100 and set(got) == {w[:4] for w in want}


def test_linked_sets_share_a_signature():
    r, n = np.random.default_rng(8), 0
    for percent in (80, 85):
        for _ in range(1500):
            k = int(r.integers(1, 400))
            a = np.unique(r.integers(0, 1 << 63, k).astype(np.uint64))
            b = np.unique(np.concatenate([a[r.random(len(a)) > r.random() * 0.2], r.integers(0, 1 << 63, int(r.random() * 0.2 * k)).astype(np.uint64)]))
            if len(b) and j.linked(a, b, percent):
                (s, x), (t, y) = j.signature_rows(a, percent), j.signature_rows(b, percent)
                assert np.intersect1d(s, t).size
                assert sum(int(p ^ q).bit_count() for p, q in zip(x.view(np.uint64), y.view(np.uint64), strict=True)) <= j.most_apart(len(a) + len(b), percent)
                n += 1
    assert n > 800


def boilerplate(count):
    """Texts of twelve lines out of eight: all share long lists, hardly any are linked."""
    r = random.Random(9)
    lines = [" ".join(f"l{k}w{i}" for i in range(8)) for k in range(8)]
    return [(i, "\n".join(r.choice(lines) for _ in range(12))) for i in range(count)]


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_boilerplate_is_not_compared_pair_by_pair(spark, monkeypatch, most):
    """Of texts that share everything but are not linked only few pairs are verified, and the groups are
    right, whether signatures of open sets are broadcast or both sides shuffled."""
    seen = []
    monkeypatch.setattr(j, "SIGNATURES", most)
    monkeypatch.setattr(j, "SIGNATURE_ROWS", 5)
    monkeypatch.setattr(j, "plausible", lambda *x, own=j.plausible: (out := own(*x).checkpoint(), seen.append(out.count()))[0])
    rows = boilerplate(700)
    got = sorted(map(tuple, j.joined(spark.createDataFrame(rows, "doc_id long, text string"), 4, 85).collect()))
    assert got == brute(rows, 4, 85)
    assert sum(seen) < 700 / 2


def test_null_and_repeated_ids(spark):
    text = "one two three four five six seven"
    rows = [(None, text), (None, text), (3, text), (3, "quite another text of seven words here"), (4, "quite another text of seven words here"), (None, "under no id at all")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as id_", "2 as n_shingles")
    got = sorted(((r.doc_id, r.n_shingles, r.component_id) for r in j.joined(docs, 4, 85).collect()), key=str)
    # the texts of id 3 are one node; rows without an id stand under the least id of their class
    assert got == sorted([(None, 4, 3), (None, 4, 3), (3, 4, 3), (3, 4, 3), (4, 4, 3), (None, 2, None)], key=str)
    kept = sorted(((r.doc_id, r.text) for r in j.deduplicated(docs, 4, 85).collect()), key=str)
    assert kept == sorted([r for r in rows if r[0] != 4], key=str)
