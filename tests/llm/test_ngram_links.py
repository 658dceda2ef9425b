import random

import pytest

from privcube.llm import ngram_join as j
from privcube.llm import ngram_links as l
from tests.llm.test_ngram_join import near_copies


def gram_sets(rows, n):
    out = {}
    for i, t in rows:
        w = (t or "").lower().split()
        out[i] = frozenset(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])
    return out


@pytest.mark.parametrize("light", [3, 96])
def test_every_link_is_there(spark, monkeypatch, light):
    """Also those inside one group of a long list, with exact numbers of shared n-grams."""
    monkeypatch.setattr(j, "LIGHT", light)
    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdefg") for _ in range(5))
    line = " ".join(word() for _ in range(8))
    texts = near_copies(r, word, 3, 25, 2) + [f"{line} {word()} {word()}" for _ in range(15)] + ["a b", "a b", "", None]
    rows = list(enumerate(texts + texts[:4]))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sets = gram_sets(rows, 4)
    least = {}
    for i, s in sorted(sets.items()):
        least.setdefault(s, i)
    reps = {i: s for s, i in least.items() if s}
    near = lambda s, t: 100 * len(s & t) >= 70 * len(s | t)
    want = sorted((u, v, len(s & t), len(s), len(t)) for u, s in reps.items() for v, t in reps.items() if u > v and near(s, t))
    got = sorted(map(tuple, l.links(docs, 4, 70).collect()))
    assert got == want and len(want) > 100
    assert dict(l.members(docs, 4).collect()) == {i: least[s] for i, s in sets.items() if s}
    assert dict(l.link_counts(docs, 4, 70).collect()) == {i: sum(k != i and near(s, t) for k, t in sets.items() if t) for i, s in sets.items() if s}
    # the groups of the query are those of the links
    groups = dict(j.joined(docs, 4, 70).select("doc_id", "component_id").collect())
    assert all(groups[u] == groups[v] for u, v, *_ in got)
