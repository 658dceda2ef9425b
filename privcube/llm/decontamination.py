"""Benchmark decontamination with spaced seeds.

A mask reads some of the positions of a span of words and ignores the others, so that a passage
whose words were changed at ignored places still gives an equal hash. Hashes of the benchmark's
items (the test side) meet those of all documents; every hit names a diagonal, item word i against
document word i + offset, and the overlap around the hit is verified there word by word.

A stretch of a diagonal counts if it begins and ends with an equal word and, widened within the
overlap to `least` words if it is shorter, has SHARE of equal words; least is STRETCH, or all of a
shorter item. Items of every length have masks of their own that miss no such stretch, wherever the
substitutions stand; false hits are left to the verification.

The benchmark goes to the executors in blocks of items of bounded size, whatever its own size: a
block's matches are written and the block is dropped before the next one comes. The documents are
read once per block and never shuffled.

Edge cases: null or empty texts have no words, and match nothing on either side; null and repeated
ids are carried as they are, so repeated documents give repeated rows; repeated items are items of
their own; very short items match wherever their words stand; an empty table on either side gives no
rows; texts of any length are read whole; other columns are ignored.
"""

from __future__ import annotations

import bisect
import math
from collections import defaultdict
from collections.abc import Iterator
from functools import reduce
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

#: Masks by the least number of an item's words: 1 reads a word, 0 ignores it. Wherever the
#: substitutions that STRETCH and SHARE allow stand, one of them fits on equal words alone; a test
#: enumerates that.
MASKS = {
    1: ("1",), 2: ("11",), 3: ("111",), 4: ("1111",),
    5: ("1111", "11011", "10111", "11101"),
    9: ("1110111", "110100111", "1111101", "10011111", "1101010011"),
    13: ("1101111", "11010001011", "1101100011", "1011111"),
}
#: Length that a verified stretch needs, at most, and its share of equal words.
STRETCH, SHARE = 13, 0.8
#: Words of a block of the benchmark: what a broadcast holds is a few times this.
BLOCK_WORDS = 2_000_000
_MIX = np.uint64(0x9E3779B97F4A7C15)
FOUND = "doc_id long, item_id long, doc_start int, doc_end int, item_start int, n_equal int, n_words int"


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def seeds(ids: np.ndarray, mask: str) -> tuple[np.ndarray, np.ndarray]:
    """Where a mask fits on known words only (id 0: not a word of the benchmark), and its hashes there."""
    read = [i for i, c in enumerate(mask) if c == "1"]
    n = len(ids) - len(mask) + 1
    if n <= 0:
        return np.empty(0, np.int64), np.empty(0, np.uint64)
    known = ids != 0
    at = np.flatnonzero(reduce(np.logical_and, (known[i : i + n] for i in read)))
    h = np.zeros(len(at), np.uint64)
    for i in read:
        h = (h ^ (h >> np.uint64(31))) * _MIX + ids[at + i].astype(np.uint64)
    return at, h ^ (h >> np.uint64(29))


def masks_for(n_words: int) -> tuple[str, ...]:
    """The masks of items of so many words."""
    return MASKS[max(k for k in MASKS if k <= n_words)]


class Benchmark:
    """A block of items: vocabulary, words of every item, and the hashes of its masks."""

    def __init__(self, items: list[tuple[int | None, str | None]]):
        split = [(i, w) for i, t in items if (w := words(t))]
        self.vocabulary = {w: k + 1 for k, w in enumerate(sorted({w for _, ws in split for w in ws}))}
        self.items = [(i, np.array([self.vocabulary[w] for w in ws], np.int64)) for i, ws in split]
        by_mask = defaultdict(list)
        for k, (_, ids) in enumerate(self.items):
            for mask in masks_for(len(ids)):
                by_mask[mask].append(k)
        self.tables = []
        for mask, own in by_mask.items():
            parts = [(h, np.full(len(h), k), at) for k in own for at, h in [seeds(self.items[k][1], mask)]]
            h, k, at = (np.concatenate(x) for x in zip(*parts, strict=True))
            order = np.argsort(h, kind="stable")
            bits = np.zeros(1 << 20, bool)
            bits[(h & np.uint64((1 << 20) - 1)).astype(np.int64)] = True
            self.tables.append((mask, h[order], k[order], at[order], bits))

    def hits(self, ids: np.ndarray) -> set[tuple[int, int]]:
        """(item's place, offset) of every diagonal that a seed names."""
        out = set()
        for mask, keys, item, place, bits in self.tables:
            at, h = seeds(ids, mask)
            if len(at):
                keep = bits[(h & np.uint64((1 << 20) - 1)).astype(np.int64)]
                at, h = at[keep], h[keep]
            if not len(at):
                continue
            low, high = np.searchsorted(keys, h), np.searchsorted(keys, h, "right")
            n = high - low
            k = np.repeat(low, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            out.update(zip(item[k].tolist(), (np.repeat(at, n) - place[k]).tolist(), strict=True))
        return out

    def diagonals(self, ids: np.ndarray) -> Iterator[tuple[int, int, int, list[tuple[int, int, int]]]]:
        """item's place, its first word of the overlap, offset, and the stretches there."""
        for k, offset in sorted(self.hits(ids)):
            own = self.items[k][1]
            a, b = max(0, -offset), min(len(own), len(ids) - offset)
            if found := stretches(own[a:b] == ids[a + offset : b + offset], len(own)):
                yield k, a, offset, found

    def meets(self, ids: np.ndarray) -> bool:
        return next(self.diagonals(ids), None) is not None

    def verified(self, ids: np.ndarray) -> list[tuple]:
        """All verified stretches of each item that share no word of the document, the better ones
        first: item, doc start and end, item start, equal words, words."""
        found = defaultdict(list)
        for k, a, offset, parts in self.diagonals(ids):
            found[k] += [(self.items[k][0], a + offset + s, a + offset + e, a + s, n, e - s) for s, e, n in parts]
        out = []
        for rows in found.values():
            kept: list[tuple] = []
            starts: list[int] = []  # of the kept stretches, in order, which are apart
            ends: list[int] = []
            for r in sorted(rows, key=lambda r: -r[4]):
                at = bisect.bisect_left(starts, r[1])
                if (at == 0 or ends[at - 1] <= r[1]) and (at == len(starts) or r[2] <= starts[at]):
                    starts.insert(at, r[1])
                    ends.insert(at, r[2])
                    kept.append(r)
            out += kept
        return out


def stretches(equal: np.ndarray, item_words: int) -> list[tuple[int, int, int]]:
    """The longest stretch, and those on both sides of it."""
    out, open_ = [], [(0, len(equal))]
    while open_:
        a, b = open_.pop()
        if found := stretch(equal[a:b], item_words):
            s, e, n = found
            out.append((a + s, a + e, n))
            open_ += [(a, a + s), (a + e, b)]
    return out


def stretch(equal: np.ndarray, item_words: int) -> tuple[int, int, int] | None:
    """Start, end and equal words of the longest stretch of an overlap that counts."""
    least = min(STRETCH, item_words)
    need = math.ceil(SHARE * least - 1e-9)
    at = np.flatnonzero(equal)
    if len(at) < need or len(equal) < least:
        return None
    if best := _longest(at):
        if best[1] - best[0] >= least:
            return best
    # none of `least` words: one that is shorter, but has the equal words that so many need
    i = np.arange(len(at) - need + 1)
    size = at[i + need - 1] - at[i] + 1
    if size.min() > least:
        return None
    ends = np.searchsorted(at, at[i] + least) - 1  # the last equal word within reach of each start
    size = np.where(ends - i + 1 >= need, at[ends] - at[i] + 1, 0)
    k = int(np.argmax(size))
    return int(at[k]), int(at[ends[k]]) + 1, int(ends[k]) - k + 1


def _longest(at: np.ndarray) -> tuple[int, int, int] | None:
    """The longest stretch with SHARE of equal words by itself; at: places of the equal words."""
    # a stretch from at[i] to at[j] is good if f(j) - g(i) >= 0; the farthest j for the least i by running extremes
    rank = np.arange(len(at))
    f = (rank + 1) - SHARE * (at + 1)
    g = rank - SHARE * at
    lowest = np.minimum.accumulate(g)
    best, i, top = None, 0, np.maximum.accumulate(f[::-1])[::-1]
    for j0 in range(len(at)):
        if g[j0] > lowest[j0]:
            continue
        j = max(i, j0)
        while j + 1 < len(at) and top[j + 1] >= g[j0] - 1e-9:
            j += 1
        while j >= j0 and f[j] < g[j0] - 1e-9:
            j -= 1
        i = max(i, j)
        if j >= j0 and (best is None or at[j] - at[j0] > best[1] - 1 - best[0]):
            best = (int(at[j0]), int(at[j]) + 1, j - j0 + 1)
    return best


def blocks_of(benchmark: DataFrame) -> Iterator[Benchmark]:
    """The benchmark in blocks of about BLOCK_WORDS words; one at a time is on the driver."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    total = items.agg(F.sum(F.coalesce(F.length("text"), F.lit(0)))).first()[0] or 0
    blocks = max(1, math.ceil(total / 5 / BLOCK_WORDS))
    for b in range(blocks):
        yield Benchmark([tuple(r) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect()])


def numbered(own: Benchmark, text: str | None) -> np.ndarray:
    w = words(text)
    return np.fromiter(map(own.vocabulary.get, w, repeat(0)), np.int64, len(w))


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """FOUND: a row for every verified stretch of an item in a document; those of one item share no word."""
    text, parts, last = common.doc_text(docs), [], None
    for own in blocks_of(benchmark):
        if last is not None:  # there is a further block: what the last one found is kept as a table
            parts.append(_kept(text, last))
        last = own
    own = _against(text, docs.sparkSession.sparkContext.broadcast(last))
    return reduce(DataFrame.unionByName, parts, own)


def _kept(text: DataFrame, own: Benchmark) -> DataFrame:
    block = text.sparkSession.sparkContext.broadcast(own)
    out = common.written(_against(text, block), "contaminated")
    block.destroy()
    return out


def _against(text: DataFrame, block) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = block.value
        for batch in batches:
            for a, b in common.pieces(batch):
                rows = []
                for doc_id, t in zip(common.values(batch, "doc_id", a, b), common.values(batch, "text", a, b), strict=True):
                    rows += [(doc_id, *x) for x in own.verified(numbered(own, t))]
                if rows:
                    columns = list(zip(*rows, strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64() if i < 2 else pa.int32()) for i, c in enumerate(columns)], ["doc_id", "item_id", "doc_start", "doc_end", "item_start", "n_equal", "n_words"])

    return common.map_arrow(text, run, FOUND)


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs, all columns, without the contaminated ones. Each row is judged on its own text, whatever
    its id; what a block leaves is a table before the next block comes."""
    spark, last = docs.sparkSession, None
    for own in blocks_of(benchmark):
        if last is not None:
            docs = common.written(_free(docs, spark.sparkContext.broadcast(last)), "decontaminated")
        last = own
    return _free(docs, spark.sparkContext.broadcast(last))


def _free(docs: DataFrame, block) -> DataFrame:
    def keep(parts: Iterator[list[str]]) -> Iterator[list[bool]]:
        own = block.value
        for texts in parts:
            yield [not own.meets(numbered(own, t)) for t in texts]

    return common.where_text(docs, keep)


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
