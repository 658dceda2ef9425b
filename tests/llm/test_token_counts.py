import collections

import tiktoken

from privcube.llm import bpe, common, token_counts as tc

def test_deltas(spark):
    path = common.scratch(spark, "rollup-test")
    r = tc.Rollup(spark, path)
    rows = lambda *x: spark.createDataFrame(x, "source string, lang string, tokenizer string, n_tokens long")
    assert r.totals().count() == 0
    assert r.commit("a", tc.inserts(rows(("s", "en", "v1", 10), ("s", "en", "v1", 10), ("t", None, "v1", 3))))
    assert not r.commit("a", tc.inserts(rows(("s", "en", "v1", 10))))
    assert r.commit("b", tc.deletes(rows(("t", None, "v1", 3))))
    assert r.commit("c", tc.revisions(rows(("s", "en", "v1", 10)).withColumn("new", tc.F.lit(4)), "n_tokens", "new"))
    assert r.commit("d", tc.inserts(rows(("s", "en", "v1", 1)).limit(0)))
    assert [tuple(x) for x in r.totals().collect()] == [("s", "en", "v1", 2, 14)]
    assert r.committed() == ["a", "b", "c", "d"]


def brute(rows):
    """Totals by the public library: repeated lines go, then all but one of equal texts."""
    from privcube import _tokenizer_assets

    own = {v: tiktoken.Encoding(v, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.load_ranks(p), special_tokens={}) for v, p in tc.vocabularies().items()}
    kept, out = {}, collections.defaultdict(lambda: [0, 0])
    for doc_id, text, source, lang in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, str(r[2]), str(r[3]))):
        kept.setdefault(text or "", (source, lang))
    for text, key in kept.items():
        for v, e in own.items():
            out[(*key, v)][0] += 1
            out[(*key, v)][1] += len(e.encode_ordinary("\n".join(dict.fromkeys(text.split("\n")))))
    return sorted(((*k, *v) for k, v in out.items()), key=str)


def test_query_against_the_library(spark, sf):
    rows = common.table(spark, sf, "documents").select("doc_id", "text", "source", "lang").collect()
    assert sorted(map(tuple, tc.op5_token_counts(spark, sf).collect()), key=str) == brute(map(tuple, rows))


def test_edges(spark):
    rows = [
        (1, None, "s", None), (2, "a b-c 12", "s", "en"), (2, "a b-c 12", "s", "en"), (3, "a b-c 12", "t", "en"), (4, "", "s", "de"), (None, "don't   stop\n\n x", None, "en"),
        (None, "a b-c 12", None, None), (5, "l1\nl2\nl1\n", "s", "en"), (6, "l1\nl2\nl1\n", "s", "en"), (7, "word " * 100_000, "s", "en"), (None, "only null ids", "u", "en"), (None, "only null ids", "u", "en"),
    ]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, source string, lang string, tokenizer int").selectExpr("*", "1 as n_tokens", "2 as later", "'x' as text_key")
    got = tc.maintained(docs, common.scratch(spark, "r"))
    assert sorted(map(tuple, got.totals().collect()), key=str) == brute(rows)
    assert got.committed() == ["0001-insert", "0002-revise", "0003-copies"]
    assert tc.maintained(docs.limit(0), common.scratch(spark, "r")).totals().count() == 0


def test_only_changed_documents_are_revised(spark):
    docs = spark.createDataFrame([(1, "a\nb", "s", "en"), (2, "a\na", "s", "en")], "doc_id long, text string, source string, lang string")
    got = {(r.doc_id, r.tokenizer): r.n_revised for r in tc.counts(docs, tc.REVISED).collect()}
    assert all((n is None) == (i == 1) for (i, _), n in got.items())


def test_compaction_and_two_writers(spark):
    rows = lambda *x: spark.createDataFrame(x, "source string, lang string, tokenizer string, n_tokens long")
    path = common.scratch(spark, "rollup-test")
    one, two = tc.Rollup(spark, path), tc.Rollup(spark, path)
    one.commit("a", tc.inserts(rows(("s", "en", "v", 5))))
    one.commit("b", tc.inserts(rows(("s", "en", "v", 7))))
    total = lambda r: [tuple(x) for x in r.totals().collect()]
    before = total(one)
    assert one.compact() and not two.compact() and total(two) == before == [("s", "en", "v", 2, 12)]
    assert not two.commit("a", tc.inserts(rows(("s", "en", "v", 5)))) and two.committed() == ["a", "b"]
    two.commit("c", tc.deletes(rows(("s", "en", "v", 5))))
    assert two.compact(remove=True) and total(one) == [("s", "en", "v", 1, 7)] and one.committed() == ["a", "b", "c"]
    # a second writer that has not seen the batch loses the rename, and nothing is nested in the first one's folder
    late = tc.Rollup(spark, path)
    late.committed = lambda: []
    one.commit("d", tc.inserts(rows(("s", "en", "v", 1))))
    assert not late.commit("d", tc.inserts(rows(("s", "en", "v", 1)))) and total(one) == [("s", "en", "v", 2, 8)]
    assert not any(n.startswith("_") for n in one.files.names(path + "/batch=d") if n != "_SUCCESS")
