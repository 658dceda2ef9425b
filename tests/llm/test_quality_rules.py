import re
from collections import Counter

import duckdb
import numpy as np
import pytest

from privcube.llm import common, quality_rules as q

ROWS = [
    (1, None, "en"), (2, "", None), (3, "a b c d e a b c d e a b c d e x", "en"), (4, "The | the *** <x> é ü €\n\nThe | the *** <x> é ü €\n \t\n", "fr"),
    (5, "word " * 20_000, "en"), (5, "one two three four five six seven eight nine ten eleven", "en"), (5, "one two three four five six seven eight nine ten eleven", "en"), (6, "a\x0bb\x0cc\rd", "en"),
]


def brute(text):
    ws = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = Counter(tuple(ws[i : i + 5]) for i in range(len(ws) - 4))
    hit = {j for i in range(len(ws) - 4) if grams[tuple(ws[i : i + 5])] > 1 for j in range(i, i + 5)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(ws), sum(map(len, ws)), sum(c in q.SYMBOLS for c in text or ""), len(lines) - len(set(lines)), len(hit)


def test_counts(spark):
    docs = spark.createDataFrame([(*r, 1) for r in ROWS], "doc_id long, text string, lang string, n_words int")
    got = sorted(tuple(r)[:6] for r in q.judged(docs).collect())
    assert got == sorted((i, *brute(t)) for i, t, _ in ROWS)
    assert q.judged(docs.limit(0)).count() == 0
    assert all(r.base_failed and not r.kept for r in q.judged(docs).where("doc_id in (1, 2, 3)").collect())


def test_distance():
    share = np.array([[0.5, 0.5, 0.0], [0.0, 0.0, 1.0]])
    d = q.distances(np.array([1, 1, 0]), share)
    assert d[0] == 0 and d[1] == pytest.approx(1)
    assert q.class_counts(["aZ9 \t.,#|é中"]).tolist() == [[1, 1, 1, 2, 2, 2, 1, 1]]


def test_sql(spark, sf):
    got = sorted(map(tuple, q.op1_quality_rules(spark, sf).collect()))
    documents = duckdb.read_parquet(f"{sf}/documents.parquet")  # noqa: F841
    assert got == sorted(duckdb.sql(q.OP1_SQL).fetchall())


def test_keeps_prose_and_drops_junk(spark):
    sf = "/root/testdata/sf0.01"
    labels = common.table(spark, sf, "labels")
    p = q.op1_quality_rules(spark, sf).join(labels, "doc_id").where("not base_failed").toPandas()
    assert p[p.quality == 1].kept.mean() > 0.97 and p[p.quality == 0].kept.mean() < 0.15
