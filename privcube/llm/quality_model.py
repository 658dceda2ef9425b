"""Quality classifier: ordinal regression with cumulative links on graded ratings.

A text's latent score is the mean over its words of the weights of their hashed features (the word,
its shape, its ending) and the weights of three features of the whole text (how far its words, its
lines and neighbouring words repeat); all grades share these weights. Ordered thresholds t1 < t2 < ... turn the
score s into grades: P(grade <= k) = logistic(t(k+1) - s). Results: the expected grade and the tail
probability of at least a wanted grade, which selects.

Training: at most SAMPLE rated texts of each grade, in the order of a hash of their ids, none of the
held-out fold; texts are taken whole, and none of more than SAMPLE_CHARS characters. Full-batch Adam
in numpy on the driver.

Edge cases: a text without words, null included, has expected grade 0 and tail 0 and is not kept;
with fewer than two grades among the ratings every text is kept with the one grade there is, or 0;
null ids are never rated and keep their null; repeated rows give repeated results; of several ratings
of a text the least counts; texts of any length are scored whole; an empty table
gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

BUCKETS, SAMPLE, SAMPLE_CHARS, ITERATIONS, RATE, DECAY = 1 << 15, 1500, 200_000, 120, 0.05, 1e-4
#: The least grade that selects, and the least tail probability.
GRADE, CUT = 1, 0.5
CACHE_WORDS = 300_000
#: Means of features are small numbers; the latent score is SCALE times them, and
#: WHOLE times the weights of the features of the whole text.
SCALE, WHOLE = 8.0, 2.0
SHAPE = bytes.maketrans(b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ123456789", b"a" * 26 + b"A" * 26 + b"0" * 9)
_SAME = re.compile(rb"(.)\1+", re.S)


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").split()


def buckets(w: bytes) -> tuple[int, int, int]:
    return zlib.crc32(w) % BUCKETS, zlib.crc32(b"shape " + _SAME.sub(rb"\1", w.translate(SHAPE))) % BUCKETS, zlib.crc32(b"end " + w[-3:]) % BUCKETS


def whole(text: str | None, ws: list[bytes]) -> list[int]:
    """Buckets of the text as a whole: how much its words, its lines and neighbouring words repeat."""
    lines = [x for x in (text or "").split("\n") if x]
    parts = (
        b"words %d" % int(2 * math.log2(max(1, len(ws)) / max(1, len(set(ws))))),
        b"lines %d" % int(2 * math.log2(max(1, len(lines)) / max(1, len(set(lines))))),
        b"pairs %d" % min(5, 20 * sum(map(eq, ws, ws[1:])) // max(1, len(ws))),
    )
    return [zlib.crc32(x) % BUCKETS for x in parts]


@dataclass
class Ordinal:
    weights: np.ndarray
    thresholds: np.ndarray

    def above(self, s: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1, 2, ...; rows by text."""
        return 0.5 * np.tanh(0.5 * (s[:, None] - self.thresholds)) + 0.5


def train(texts: list[str], grades: list[int]) -> Ordinal:
    """Grades 0, 1, ...; balanced by grade."""
    y = np.array(grades, np.int64)
    top = int(y.max()) if len(y) else 0
    n = np.bincount(y, minlength=top + 1)
    if (n > 0).sum() < 2:
        return Ordinal(np.zeros(BUCKETS), np.array([-np.inf] * top))
    seen: dict[bytes, tuple] = {}
    rows, cols, vals = [], [], []
    for i, t in enumerate(texts):
        ws = words(t)
        flat = np.array([b for w in ws for b in (seen.get(w) or seen.setdefault(w, buckets(w)))], np.int64)
        b, c = np.unique(flat, return_counts=True)
        rows.append(np.full(len(b), i))
        cols.append(b)
        vals.append(c * (SCALE / max(1, len(ws))))
        rows.append(np.full(3, i))
        cols.append(np.array(whole(t, ws)))
        vals.append(np.full(3, WHOLE))
    rows, cols, vals = map(np.concatenate, (rows, cols, vals))
    weight = (1 / n[y]) / (1 / n[y]).sum()
    w, m, v = np.zeros(BUCKETS), np.zeros(BUCKETS), np.zeros(BUCKETS)
    share = np.cumsum(np.full(top + 1, 1 / (top + 1)))[:-1]
    t0 = np.log(share / (1 - share))
    gap = np.concatenate([t0[:1], np.log(np.diff(t0))])
    gm, gv = np.zeros(top), np.zeros(top)
    at = np.arange(len(y))
    for k in range(1, ITERATIONS + 1):
        th = np.cumsum(np.concatenate([gap[:1], np.exp(gap[1:])]))
        s = np.bincount(rows, weights=vals * w[cols], minlength=len(y))
        f = np.concatenate([np.zeros((len(y), 1)), 0.5 * np.tanh(0.5 * (th - s[:, None])) + 0.5, np.ones((len(y), 1))], 1)
        low, high = f[at, y], f[at, y + 1]
        p = np.maximum(high - low, 1e-9)
        ds = weight * (1 - low - high)
        g = np.bincount(cols, weights=vals * ds[rows], minlength=BUCKETS) + DECAY * w
        dth = np.zeros(top + 2)
        np.add.at(dth, y + 1, -weight * high * (1 - high) / p)
        np.add.at(dth, y, weight * low * (1 - low) / p)
        tail = np.cumsum(dth[1:-1][::-1])[::-1]
        dgap = np.concatenate([tail[:1], tail[1:] * np.exp(gap[1:])])
        for x, gx, mx, vx in ((w, g, m, v), (gap, dgap, gm, gv)):
            mx += 0.1 * (gx - mx)
            vx += 0.001 * (gx * gx - vx)
            x -= RATE * (mx / (1 - 0.9**k)) / (np.sqrt(vx / (1 - 0.999**k)) + 1e-8)
    return Ordinal(w, np.cumsum(np.concatenate([gap[:1], np.exp(gap[1:])])))


class Weights(dict):
    """word -> the sum of its features' weights"""

    def __init__(self, weights: np.ndarray):
        self.weights = weights.tolist()

    def __missing__(self, w: bytes) -> float:
        if len(self) >= CACHE_WORDS:
            self.clear()
        a, b, c = buckets(w)
        out = self[w] = self.weights[a] + self.weights[b] + self.weights[c]
        return out


def fit(docs: DataFrame, ratings: DataFrame) -> Ordinal:
    """ratings: doc_id, grade (0, 1, ...)."""
    rated = ratings.where("grade is not null and grade >= 0 and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("rated")).agg(F.min(F.col("grade").cast("int")).alias("grade"))
    rated = rated.where(~common.held_out_column("rated"))
    grades = sorted(r.grade for r in rated.select("grade").distinct().collect())
    few = None
    for k in grades:
        part = rated.where(F.col("grade") == k).orderBy(F.xxhash64("rated")).limit(SAMPLE)
        few = part if few is None else few.unionByName(part)
    if few is None:
        return Ordinal(np.zeros(BUCKETS), np.empty(0))
    rows = sorted(tuple(r) for r in common.doc_text(docs).join(F.broadcast(few), F.col("doc_id") == F.col("rated")).where(F.length("text") <= SAMPLE_CHARS).select("doc_id", "text", "grade").collect())
    return train([r[1] for r in rows], [r[2] for r in rows])


def graded(docs: DataFrame, model: Ordinal, grade: int = GRADE, cut: float = CUT) -> DataFrame:
    """doc_id, expected_grade, tail_probability (of at least `grade`), kept"""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = "doc_id long, expected_grade double, tail_probability double, kept boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        of = Weights(own.weights)
        for batch in batches:
            for a, b in common.pieces(batch):
                texts = common.values(batch, "text", a, b)
                split = [words(t) for t in texts]
                some = np.fromiter(map(len, split), np.int64, len(split)) > 0
                s = np.array([SCALE * sum(map(of.__getitem__, ws)) / max(1, len(ws)) + WHOLE * own.weights[whole(t, ws)].sum() for t, ws in zip(texts, split, strict=True)])
                p = own.above(s) * some[:, None]
                tail = p[:, grade - 1] if p.shape[1] >= grade else some * (0.0 if own.thresholds.size else 1.0)
                columns = [pa.array(common.values(batch, "doc_id", a, b), pa.int64()), pa.array(p.sum(1)), pa.array(tail.astype(float)), pa.array((tail >= cut) & some)]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "expected_grade", "tail_probability", "kept"])

    return common.map_arrow(common.doc_text(docs), run, schema)


def ratings_of(labels: DataFrame) -> DataFrame:
    """Grades from the two labels that there are, as no table holds graded ratings: 0 poor; 1 good but
    toxic; 2 good and clean. Selection asks for grade 1, which is the quality label alone."""
    return labels.where("quality is not null").select("doc_id", F.expr("case when quality = 0 then 0 when toxic = 1 then 1 else 2 end").alias("grade"))


def op2_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels")
    return graded(docs, fit(docs, ratings_of(labels))).withColumn("held_out", common.held_out_column())
