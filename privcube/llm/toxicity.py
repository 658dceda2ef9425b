"""Toxicity: a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word's input is the embedding of its hash bucket plus the mean embedding of its letter trigrams;
the first component starts from the bucket's log-odds among the labelled texts. Windows of WINDOW
words overlap by half; attention pools both directions' states; a text's score is that of its worst
window, calibrated on the sample. Every window of every text is scored.

Training: at most SAMPLE texts of label 1 and twice as many of label 0, in the order of a hash of their ids, none of
the held-out fold (crc32 of the id as text, modulo 4, is 2); texts are taken whole, and none of more
than SAMPLE_CHARS characters. Inputs are texts alone. Each epoch scores all windows of the sample and learns from each text's worst one.

Edge cases: a text without words, null included, scores 0; repeated rows give repeated results; with
no labels, or labels of one kind only, every score is 0; an empty table gives no rows; of several
labels of a text the largest counts; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

WINDOW, STEP = 16, 8
WORDS, LETTERS, DIM, HIDDEN = 1 << 14, 1 << 12, 8, 8
#: Texts of label 1 that training takes at most; of label 0 twice as many. Longer texts than
#: SAMPLE_CHARS are not taken, so that the driver holds a bounded sample.
SAMPLE, SAMPLE_CHARS = 1600, 200_000
EPOCHS, RATE, CUT = 12, 0.02, 0.3
#: Words a worker keeps inputs of; beyond it the cache starts anew.
CACHE_WORDS = 150_000
EDGE = b".,!?;:\"'()|#$%&*<>"


def words(text: str | None) -> list[bytes]:
    return [w.strip(EDGE) for w in (text or "").encode("utf-8", "surrogatepass").lower().split()]


def features(distinct: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word buckets; trigram buckets of all words in a row; how many each word has."""
    bucket = np.fromiter(map(zlib.crc32, distinct), np.int64, len(distinct)) % WORDS
    block = np.frombuffer(b"".join(b"^" + w + b"$ " for w in distinct) + b"  ", np.uint8).astype(np.int64)
    size = np.fromiter(map(len, distinct), np.int64, len(distinct))
    first = np.cumsum(size + 3) - (size + 3)
    n = np.maximum(size, 1)
    at = np.repeat(first - np.cumsum(n) + n, n) + np.arange(n.sum())
    tri = (block[at] * 65_599 + block[at + 1]) * 65_599 + block[at + 2]
    return bucket.astype(np.int32), ((tri * 2_654_435_761 >> 7) % LETTERS).astype(np.int16), n


def windows(n_words: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Over texts laid end to end: place of each window's words, which are words at all, and its text."""
    starts, texts, ends, at = [], [], [], 0
    for i, n in enumerate(n_words):
        if n:
            own = [*range(0, max(1, n - WINDOW + 1), STEP)]
            if own[-1] + WINDOW < n:
                own.append(n - WINDOW)
            starts += [at + s for s in own]
            texts += [i] * len(own)
            ends += [at + n] * len(own)
        at += n
    place = np.array(starts, np.int32)[:, None] + np.arange(WINDOW, dtype=np.int32)
    real = place < np.array(ends, np.int32)[:, None]
    place[~real] = -1
    return place, real, np.array(texts, np.int32)


def sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """Parameters: embeddings, for each direction W (input), U (state), b (bias), then attention and output."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        f = lambda *s, k=0.3: (r.standard_normal(s) * k).astype(np.float32)
        self.p = {
            "word": f(WORDS, DIM, k=0.02), "letter": f(LETTERS, DIM, k=0.02),
            "W": f(2, DIM, 3 * HIDDEN, k=0.5), "U": f(2, HIDDEN, 3 * HIDDEN), "b": np.zeros((2, 1, 3 * HIDDEN), np.float32),
            "look": f(2 * HIDDEN, k=0.5), "out": f(2 * HIDDEN, k=0.5), "bias": np.zeros(1, np.float32),
        }
        self.slope, self.shift = 1.0, 0.0

    def inputs(self, bucket, tri, n) -> np.ndarray:
        """Input vectors of distinct words."""
        if not len(bucket):
            return np.zeros((0, DIM), np.float32)
        out, first = self.p["word"][bucket], np.cumsum(n) - n
        for i in range(0, len(n), 10_000):  # trigrams of so many words at a time
            own = slice(first[i], first[i + 10_000] if i + 10_000 < len(n) else None)
            letters = np.add.reduceat(self.p["letter"][tri[own]], first[i : i + 10_000] - first[i], axis=0)
            out[i : i + 10_000] += letters / n[i : i + 10_000, None].astype(np.float32)
        return out

    def projected(self, x: np.ndarray) -> np.ndarray:
        """Input's share of the gates, both directions: (2, words + 1, 3 HIDDEN), the last row for padding."""
        x = np.concatenate([x, np.zeros((1, DIM), np.float32)])
        return x @ self.p["W"] + self.p["b"]

    def forward(self, gates: np.ndarray, ids: np.ndarray, real: np.ndarray, keep: bool = False):
        """Logit of each window; ids: rows of gates by window and place. keep: also what backward needs."""
        n, H, U = len(ids), HIDDEN, self.p["U"]
        h = np.zeros((2, n, H), np.float32)
        states, saved = np.empty((WINDOW, 2, n, H), np.float32), []
        for t in range(WINDOW):
            g = np.stack([gates[0][ids[:, t]], gates[1][ids[:, WINDOW - 1 - t]]])
            u = h @ U
            zr = sigmoid(g[..., : 2 * H] + u[..., : 2 * H])
            z, r = zr[..., :H], zr[..., H:]
            c = np.tanh(g[..., 2 * H :] + r * u[..., 2 * H :])
            if keep:
                saved.append((h, z, r, c, u[..., 2 * H :]))
            h = c + z * (h - c)
            states[t] = h
        both = np.concatenate([states[:, 0], states[::-1, 1]], axis=2)  # place, window, 2H
        a = np.where(real.T, both @ self.p["look"], -1e9)
        a = np.exp(a - a.max(0))
        a /= a.sum(0)
        value = both @ self.p["out"]
        logit = (a * value).sum(0) + self.p["bias"]
        return (logit, (both, a, value, saved)) if keep else logit

    def gradient(self, ids, kept, d: np.ndarray) -> dict[str, np.ndarray]:
        """d: derivative by each logit. Gradients of all but the embeddings, and of the gates' rows used."""
        both, a, value, saved = kept
        H, U, n = HIDDEN, self.p["U"], len(ids)
        out = {"bias": d.sum(keepdims=True), "out": np.einsum("tn,tnk->k", a * d, both)}
        da = a * d * (value - (a * value).sum(0))
        out["look"] = np.einsum("tn,tnk->k", da, both)
        dboth = (a * d)[..., None] * self.p["out"] + da[..., None] * self.p["look"]
        dgates = np.empty((WINDOW, 2, n, 3 * H), np.float32)
        dU, dh = np.zeros_like(U), np.zeros((2, n, H), np.float32)
        for t in reversed(range(WINDOW)):
            h, z, r, c, uc = saved[t]
            dh = dh + np.stack([dboth[t, :, :H], dboth[WINDOW - 1 - t, :, H:]])
            dc = dh * (1 - z) * (1 - c * c)
            dz = dh * (h - c) * z * (1 - z)
            dr = dc * uc * r * (1 - r)
            dgates[t] = np.concatenate([dz, dr, dc], axis=2)
            du = np.concatenate([dz, dr, dc * r], axis=2)
            dU += h.transpose(0, 2, 1) @ du
            dh = dh * z + du @ U.transpose(0, 2, 1)
        return out | {"U": dU, "gates": dgates}

    def probability(self, logit: np.ndarray) -> np.ndarray:
        return sigmoid(self.slope * logit + self.shift)


def worst(logit: np.ndarray, text: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Largest logit of each text and its window; -inf and -1 without windows."""
    top, at = np.full(n, -np.inf, np.float32), np.full(n, -1)
    order = np.lexsort((logit, text))
    last = np.flatnonzero(np.diff(text[order], append=-1))
    top[text[order[last]]], at[text[order[last]]] = logit[order[last]], order[last]
    return top, at


def train(texts: list[str], labels: list[int], share: float | None = None, epochs: int = EPOCHS) -> Network | None:
    """share: of label 1 among all labelled texts, to which the scores are calibrated; that of labels if None."""
    y = np.array(labels, np.float32)
    if not len(y) or y.min() == y.max():
        return None
    share = float(y.mean()) if share is None else min(max(share, 1e-3), 1 - 1e-3)
    net = Network()
    # words become numbers text by text: the words themselves are kept once
    seen: dict[bytes, int] = {}
    numbers = [np.fromiter((seen.setdefault(w, len(seen)) for w in words(t)), np.int32) for t in texts]
    del texts
    bucket, tri, n_tri = features(list(seen))
    n_words = len(seen)
    del seen
    # log-odds of the buckets: texts of each label that hold one
    counts = np.zeros((2, WORDS))
    for own, k in zip(numbers, labels, strict=True):
        counts[k, np.unique(bucket[own])] += 1
    odds = np.log((counts[1] + 0.5) / (y.sum() + 1)) - np.log((counts[0] + 0.5) / ((1 - y).sum() + 1))
    net.p["word"][:, 0] = np.clip(odds, -3, 3) * np.minimum(1, counts.sum(0) / 5)
    place, real, text = windows(list(map(len, numbers)))
    ids = np.where(real, np.append(np.concatenate(numbers), np.int32(0))[place], np.int32(n_words))
    del numbers, place
    moment = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.p.items()}
    rng, steps = np.random.default_rng(11), 0
    weight = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    for _ in range(epochs):
        logit = scored(net, net.projected(net.inputs(bucket, tri, n_tri)), ids, real)
        _, top = worst(logit, text, len(y))
        chosen = rng.permutation(np.flatnonzero(top >= 0))
        for part in np.array_split(chosen, max(1, len(chosen) // 256)):
            own = ids[top[part]]
            used, back = np.unique(np.append(own.ravel(), n_words), return_inverse=True)
            used, local = used[:-1], back[:-1].reshape(own.shape)
            own_bucket, own_n = bucket[used], n_tri[used]
            first = (np.cumsum(n_tri) - n_tri)[used]
            own_tri = tri[np.repeat(first - np.cumsum(own_n) + own_n, own_n) + np.arange(own_n.sum())]
            x = net.inputs(own_bucket, own_tri, own_n)
            logit, kept = net.forward(net.projected(x), local, real[top[part]], keep=True)
            grad = net.gradient(local, kept, (sigmoid(logit) - y[part]) * weight[part].astype(np.float32) / len(part))
            dg = np.zeros((2, len(used) + 1, 3 * HIDDEN), np.float32)
            gates = grad.pop("gates")
            for t in range(WINDOW):
                np.add.at(dg[0], local[:, t], gates[t, 0])
                np.add.at(dg[1], local[:, WINDOW - 1 - t], gates[t, 1])
            grad["b"] = dg.sum(1, keepdims=True)
            grad["W"] = x.T @ dg[:, :-1]
            dx = (dg[:, :-1] @ net.p["W"].transpose(0, 2, 1)).sum(0)
            grad["word"], grad["letter"] = np.zeros_like(net.p["word"]), np.zeros_like(net.p["letter"])
            np.add.at(grad["word"], own_bucket, dx)
            np.add.at(grad["letter"], own_tri, np.repeat(dx / own_n[:, None].astype(np.float32), own_n, axis=0))
            steps += 1
            for k, g in grad.items():
                m, v = moment[k]
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                net.p[k] -= RATE * (m / (1 - 0.9**steps)) / (np.sqrt(v / (1 - 0.99**steps)) + 1e-8)
    top, _ = worst(scored(net, net.projected(net.inputs(bucket, tri, n_tri)), ids, real), text, len(y))
    fine = np.isfinite(top)
    net.slope, net.shift = calibrated(top[fine].astype(float), y[fine].astype(float), np.where(y == 1, share / y.mean(), (1 - share) / (1 - y.mean()))[fine])
    return net


def calibrated(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic curve through worst logits, by Newton's method with a small penalty."""
    a = np.array([1.0, 0.0])
    X = np.stack([x, np.ones_like(x)], 1)
    for _ in range(30):
        p = sigmoid(X @ a)
        g = X.T @ (weight * (p - y)) + 0.5 * (a - [1, 0])
        h = (X * (weight * p * (1 - p))[:, None]).T @ X + 0.5 * np.eye(2)
        a = a - np.clip(np.linalg.solve(h, g), -2, 2)
    return float(a[0]), float(a[1])


def scored(net: Network, gates: np.ndarray, ids: np.ndarray, real: np.ndarray, step: int = 4096) -> np.ndarray:
    return np.concatenate([net.forward(gates, ids[i : i + step], real[i : i + step]) for i in range(0, len(ids), step)] or [np.empty(0, np.float32)])


class Inputs(dict):
    """word -> its row of the gates, computed once for the new words of a piece of texts."""

    def __init__(self, net: Network):
        self.net, self.new = net, []
        self.rows = np.zeros((2, CACHE_WORDS // 4, 3 * HIDDEN), np.float32)

    def __missing__(self, w: bytes) -> int:
        self.new.append(w)
        i = self[w] = len(self)
        return i

    def gates(self) -> np.ndarray:
        """Rows up to the last word seen; row -1 is the padding's."""
        if self.new:
            fresh, n = self.net.projected(self.net.inputs(*features(self.new))), len(self)
            if n + 1 > self.rows.shape[1]:
                self.rows = np.concatenate([self.rows, np.zeros((2, max(n + 1, self.rows.shape[1]) - self.rows.shape[1] + 4096, 3 * HIDDEN), np.float32)], 1)
            self.rows[:, n - len(self.new) : n] = fresh[:, :-1]
            self.rows[:, n] = fresh[:, -1]
            self.new = []
        return self.rows[:, : len(self) + 1]

    def room(self) -> None:
        if len(self) > CACHE_WORDS:
            self.clear()
            self.rows = self.rows[:, :CACHE_WORDS].copy()


def score_texts(net: Network | None, texts: list[str | None], known: Inputs | None = None) -> np.ndarray:
    out = np.zeros(len(texts))
    if net is None:
        return out
    known = Inputs(net) if known is None else known
    split = [words(t) for t in texts]
    flat = np.fromiter((known[w] for ws in split for w in ws), np.int64)
    if len(flat):
        gates = known.gates()
        place, real, text = windows(list(map(len, split)))
        top, _ = worst(scored(net, gates, np.where(real, flat[place], gates.shape[1] - 1), real), text, len(texts))
        fine = np.isfinite(top)
        out[fine] = net.probability(top[fine].astype(float))
    known.room()
    return out


def fit(docs: DataFrame, labels: DataFrame) -> Network | None:
    said = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("labelled")).agg(F.max(F.col("toxic").cast("int")).alias("label"))
    said = said.where(~common.held_out_column("labelled"))
    n = {r.label: r["count"] for r in said.groupBy("label").count().collect()}
    order = F.xxhash64("labelled")
    few = said.where("label = 0").orderBy(order).limit(2 * SAMPLE).unionByName(said.where("label = 1").orderBy(order).limit(SAMPLE))
    got = common.doc_text(docs).join(F.broadcast(few), F.col("doc_id") == F.col("labelled")).where(F.length("text") <= SAMPLE_CHARS).select("doc_id", "text", "label").toArrow()
    got = got.sort_by([("doc_id", "ascending"), ("text", "ascending")])
    return train(got["text"].to_pylist(), got["label"].to_pylist(), n.get(1, 0) / max(1, sum(n.values())))


def score(docs: DataFrame, net: Network | None) -> DataFrame:
    """doc_id, score"""
    model = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = model.value
        known = Inputs(own) if own else None
        for batch in batches:
            for a, b in common.pieces(batch, limit=common.CHUNK_CHARS // 2):
                scores = score_texts(own, common.values(batch, "text", a, b), known)
                yield pa.RecordBatch.from_arrays([pa.array(common.values(batch, "doc_id", a, b), pa.int64()), pa.array(scores, pa.float64())], ["doc_id", "score"])

    return common.map_arrow(common.doc_text(docs), run, "doc_id long, score double")


def filtered(docs: DataFrame, net: Network | None, cut: float = CUT) -> DataFrame:
    """docs, all columns, without the texts that score `cut` or more; nothing is shuffled, and each
    row goes by its own text, whatever its id."""
    model = docs.sparkSession.sparkContext.broadcast(net)

    def keep(parts: Iterator[list[str]]) -> Iterator[list[bool]]:
        own = model.value
        known = Inputs(own) if own else None
        for texts in parts:
            yield (score_texts(own, texts, known) < cut).tolist()

    return common.where_text(docs, keep)


def judged(docs: DataFrame, labels: DataFrame, cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score, predicted"""
    return score(docs, fit(docs, labels)).select("doc_id", common.held_out_column().alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))
