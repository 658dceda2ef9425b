"""Exact self-join of documents by the Jaccard similarity of their n-gram sets, and its groups.

Set relations keep the work below all pairs:
- equal sets are one class, represented by its least doc_id; only representatives are joined;
- an inverted index holds each set's prefix in one global order of n-grams, frequent ones last
  (any order is right; frequencies only make lists short). Lists of up to LIGHT sets are walked in
  blocks of equal place in the prefix, by size: from sizes and places alone follows the range of
  sizes that a set can be linked with in a block, and blocks without any are skipped as a whole;
- in longer lists sets are compared with a few pivots, if what they can share there is enough. A set
  linked with a pivot is answered by the pivot's group. Only sets outside a list's largest group are
  still open: of two linked sets of different groups in a list at least one is;
- open sets meet the others of their lists by signatures. Linked sets of sizes a, b differ in at most
  D n-grams, so of D + 1 parts of the n-grams, dealt by hash, one holds the same of both. Sets that
  agree in a part are candidates if the bits of their parity sketches allow so small a difference.
Candidates are verified on the texts. Links go through alternating star contractions to groups.
ngram_links gives all links, where a set's answers are derived from its pivot's.

Words are runs of characters other than space and U+0009 to U+000D, A-Z in lower case. N-grams are
64-bit mixes of 64-bit word hashes; classes of equal sets go by 128-bit keys.

Edge cases: null texts and texts without words have the empty set and no links; with fewer words
than n the whole sequence is the one n-gram; repeated rows each get a result, their doc_id's group;
rows of one doc_id with different texts are one node; rows without a doc_id are counted under the
least id of their class, or under none (null) if it has none, and link nothing by themselves; an
empty table gives no rows; texts of any length are read whole; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

#: Sets up to which a list is compared pair by pair; pivots of a longer list in the first round.
LIGHT, PIVOTS = 96, 3
#: Frequent n-grams that the executors are sent for the global order (16 bytes each).
FREQUENT = 1_000_000
#: N-grams that a task counts together.
BLOCK_GRAMS = 2_000_000
CACHE_WORDS = 150_000
#: Representatives up to which their ids are broadcast to the texts; beyond it both are shuffled.
BROADCAST_ROWS = 1_000_000
SALTS = 16
#: Signatures of open sets up to which they are broadcast (48 bytes each).
SIGNATURES = 500_000
#: Sets of one signature that are worth a task of their own.
SIGNATURE_ROWS = 4096
#: Rows of links or entries that are worth a task of their own.
ROWS_PER_TASK = 250_000
_K = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]


class Words(dict):
    """word -> 64-bit hash"""

    def __missing__(self, w: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        out = self[w] = xxhash.xxh3_64_intdigest(w)
        return out


def gram_set(text: str | None, n: int, known: Words) -> np.ndarray:
    """Sorted distinct n-grams."""
    ws = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not ws:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(known.__getitem__, ws), np.uint64, len(ws))
    if len(ws) < n:
        whole = np.array([len(ws)], np.uint64)
        for k in range(len(ws)):
            whole = (whole ^ (whole >> np.uint64(29))) * _K[1] + h[k : k + 1]
        return whole * _K[2]
    out = np.zeros(len(h) - n + 1, np.uint64)
    for k in range(n):
        out = (out ^ (out >> np.uint64(29))) * _K[1] + h[k : len(h) - n + 1 + k]
    return np.unique((out ^ (out >> np.uint64(32))) * _K[0])


def set_key(grams: np.ndarray) -> tuple[int, int]:
    d = np.frombuffer(xxhash.xxh3_128_digest(grams.tobytes()), np.int64)
    return int(d[0]), int(d[1])


def sketch(grams: np.ndarray) -> np.ndarray:
    """Parities of the n-grams in 128 places, as two integers: sets differ in at least as many n-grams as
    their sketches in bits."""
    odd = np.bincount(((grams >> np.uint64(50)) & np.uint64(127)).astype(np.int64), minlength=128) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if not len(a) or not len(b):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def prefix_size(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1


def keyed(docs: DataFrame, n: int) -> DataFrame:
    """Rows of two kinds: doc_id, n_shingles, k1, k2 and the sketch b0, b1 for each document (keys null
    for the empty set); gram, df for n-grams frequent among the sets that a task has counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, seen, waiting, total = Words(), set(), [], 0
        names = ["doc_id", "n_shingles", "k1", "k2", "b0", "b1", "gram", "df"]

        def out(*columns):
            size = len(next(c for c in columns if c is not None))
            return pa.RecordBatch.from_arrays([pa.nulls(size, pa.int64()) if c is None else pa.array(c, pa.int64()) for c in columns], names)

        def frequent():
            u, c = np.unique(np.concatenate(waiting), return_counts=True)
            often = c >= 2
            return out(*[None] * 6, u[often].view(np.int64), c[often])

        for batch in batches:
            for a, b in common.pieces(batch):
                sizes, keys, bits = [], [], []
                for t in common.values(batch, "text", a, b):
                    g = gram_set(t, n, known)
                    sizes.append(len(g))
                    keys.append(key := set_key(g) if len(g) else (None, None))
                    bits.append(sketch(g).tolist())
                    if len(g) and key not in seen:
                        seen.add(key)
                        waiting.append(g)
                        total += len(g)
                yield out(common.values(batch, "doc_id", a, b), sizes, *zip(*keys, strict=True), *zip(*bits, strict=True), None, None)
                if total > BLOCK_GRAMS:
                    yield frequent()
                    waiting, total, seen = [], 0, set()
        if waiting:
            yield frequent()

    return common.map_arrow(common.doc_text(docs), run, "doc_id long, n_shingles long, k1 long, k2 long, b0 long, b1 long, gram long, df long")


def frequencies(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The most frequent n-grams, sorted, and how often they were counted: those from the least count
    on that leaves FREQUENT at most. The counts' histogram says which; nothing is sorted in one task."""
    counts = common.written(rows.where("gram is not null").groupBy("gram").agg(F.sum("df").alias("df")), "gram-counts")
    # classes of counts: each below 1024, powers of two from there
    size = F.when(F.col("df") < 1024, F.col("df")).otherwise(F.pow(F.lit(2), F.floor(F.log2("df"))).cast("long"))
    histogram = counts.groupBy(size.alias("df")).count().collect()
    total, cut = 0, None
    for r in sorted(histogram, key=lambda r: -r.df):
        if total + r["count"] > FREQUENT:
            break
        total, cut = total + r["count"], r.df
    top = counts.where(F.lit(False) if cut is None else F.col("df") >= cut).toArrow()
    common.removed(rows.sparkSession, counts)
    gram, df = top["gram"].to_numpy().view(np.uint64), top["df"].to_numpy()
    order = np.argsort(gram)
    return gram[order], df[order].astype(np.int64)


def postings(docs: DataFrame, n: int, percent: int, frequent: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """gram, salt, id (first half of the set's key), size, place: the prefix of every set, once per
    task. Lists known to be long are salted; salt 0 is a whole list."""
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        often, df = shared.value
        known, seen = Words(), set()
        for batch in batches:
            for a, b in common.pieces(batch):
                parts = []
                for t in common.values(batch, "text", a, b):
                    g = gram_set(t, n, known)
                    if not len(g) or (key := set_key(g)) in seen:
                        continue
                    seen.add(key)
                    k = prefix_size(len(g), percent)
                    f = np.zeros(len(g), np.int64)
                    if len(often):
                        at = np.minimum(np.searchsorted(often, g), len(often) - 1)
                        f = np.where(often[at] == g, df[at], 0)
                    order = np.argsort(f, kind="stable")[:k]
                    f = f[order]
                    salt = np.where(f > 8 * LIGHT, 1 + key[1] % np.maximum(1, f // LIGHT), 0)
                    parts.append((g[order].view(np.int64), salt, np.full(k, key[0]), np.full(k, len(g)), np.arange(k)))
                if parts:
                    columns = [np.concatenate(c) for c in zip(*parts, strict=True)]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32()), strict=True)], ["gram", "salt", "id", "size", "place"])

    return common.map_arrow(common.doc_text(docs), run, "gram long, salt int, id long, size int, place int")


#: Blocks that sets are held against in one step.
STEP_BLOCKS = 250_000


def block_pairs(lists: np.ndarray, ids: np.ndarray, size: np.ndarray, place: np.ndarray, percent: int) -> tuple[np.ndarray, ...]:
    """Pairs a < b, and their sizes, that share an entry of one of the lists (numbered, in order) and are
    within reach of each other there. Entries of a list with one place are a block, by size. For a set
    of size s at place p, and a block at q, partners of size t from s on are
    - not too large in all: percent * t <= 100 * s;
    - not too large for what s has left: shared n-grams are at most min(p, q) before and s - p from here on;
    - not too small for what they have left themselves: min(p, q) and t - q.
    So they are a range of the block; blocks where it is empty are skipped, and no pair is made."""
    order = np.lexsort((ids, size, place, lists))
    lists, ids, size, place = lists[order], ids[order], size[order].astype(np.int64), place[order].astype(np.int64)
    twice = np.zeros(len(ids), bool)
    twice[1:] = (ids[1:] == ids[:-1]) & (lists[1:] == lists[:-1]) & (place[1:] == place[:-1])
    if twice.any():
        lists, ids, size, place = (x[~twice] for x in (lists, ids, size, place))
    new_list = np.append(True, lists[1:] != lists[:-1])
    new_block = new_list | np.append(True, place[1:] != place[:-1])
    block, of_list = np.cumsum(new_block) - 1, np.cumsum(new_list) - 1
    first, at = block[new_list], place[new_block]  # each list's first block, each block's place
    blocks = np.diff(np.append(first, len(at)))
    key = (block << 32) + size
    per_set = blocks[of_list]
    out, start, ends = [], 0, np.cumsum(per_set)
    while start < len(ids):
        end = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + STEP_BLOCKS, "right")))
        n = per_set[start:end]
        i = np.repeat(np.arange(start, end), n)
        b = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + first[of_list[i]]
        s, p, q = size[i], place[i], at[b]
        before = np.minimum(p, q)
        least = np.maximum(s, -(-(percent * s + (100 + percent) * (q - before)) // 100))
        most = np.minimum(100 * s // percent, (100 + percent) * (before + s - p) // percent - s)
        ok = least <= most
        i, b, least, most = i[ok], b[ok], least[ok], most[ok]
        low, high = np.searchsorted(key, (b << 32) + least), np.searchsorted(key, (b << 32) + most, "right")
        n = np.maximum(0, high - low)
        x = np.repeat(i, n)
        y = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
        ok = (ids[x] != ids[y]) & ((size[x] < size[y]) | (ids[x] < ids[y]))
        x, y = x[ok], y[ok]
        swap = ids[x] > ids[y]
        x, y = np.where(swap, y, x), np.where(swap, x, y)
        out.append((ids[x], ids[y], size[x], size[y]))
        start = end
    return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.empty(0, np.int64),) * 4


def listed(entries: DataFrame, percent: int) -> DataFrame:
    """Pairs a < b of the light lists with their sizes (gram null), a row for each n-gram that they
    share there, and the entries of the other lists: a is the set, size_a its size."""
    names, types = ["a", "b", "gram", "size_a", "size_b"], (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs(found):
            a, b, x, y = (np.concatenate([f[k] for f in found]) for k in range(4))
            return pa.RecordBatch.from_arrays([pa.array(c, t) if c is not None else pa.nulls(len(a), t) for c, t in zip((a, b, None, x, y), types, strict=True)], names)

        def heavy(gram, ids, size):
            columns = (ids, None, np.full(len(ids), gram), size, None)
            return pa.RecordBatch.from_arrays([pa.array(c, t) if c is not None else pa.nulls(len(ids), t) for c, t in zip(columns, types, strict=True)], names)

        held, long_list = None, None  # the last, unfinished list; the list that has turned out long
        for batch in common.gathered(batches):
            gram, salt, ids, size, place = (batch.column(k).to_numpy() for k in range(5))
            if held is not None:
                gram, salt, ids, size, place = (np.concatenate(x) for x in zip(held, (gram, salt, ids, size, place), strict=True))
            cuts = np.flatnonzero((gram[1:] != gram[:-1]) | (salt[1:] != salt[:-1])) + 1
            starts, ends = np.append(0, cuts), np.append(cuts, len(gram))
            n = ends - starts
            short = (n > 1) & (n <= LIGHT) & (salt[starts] == 0)
            short[-1] = False  # it may go on
            if long_list is not None:
                short[0] &= (gram[0], salt[0]) != long_list
            held = None
            for r in np.flatnonzero((salt[starts] > 0) | (n > LIGHT) | ((starts == 0) & ~short) | (ends == len(gram))).tolist():
                s, e = starts[r], ends[r]
                mark, last = (gram[s], salt[s]), e == len(gram)
                if salt[s] > 0 or mark == long_list or e - s > LIGHT:
                    u, first = np.unique(ids[s:e], return_index=True)
                    if salt[s] > 0 or mark == long_list or len(u) > LIGHT:
                        long_list = mark
                        yield heavy(gram[s], u, size[s:e][first])
                    elif last:
                        held = tuple(x[s:e][first] for x in (gram, salt, ids, size, place))
                    else:
                        short[r] = True  # few sets, several times each
                elif last:
                    held = tuple(x[s:e] for x in (gram, salt, ids, size, place))
            own = np.repeat(short, n)
            if own.any():
                found = block_pairs(np.repeat(np.arange(len(starts)), n)[own], ids[own], size[own], place[own], percent)
                if len(found[0]):
                    yield pairs([found])
        if held is not None and len(held[0]) > 1:
            yield pairs([block_pairs(np.zeros(len(held[0]), np.int64), *held[2:], percent)])

    sorted_ = entries.repartition("gram", "salt").sortWithinPartitions("gram", "salt")
    return common.map_arrow(sorted_.select("gram", "salt", "id", "size", "place"), run, "a long, b long, gram long, size_a int, size_b int")


def promising(found: DataFrame, heavy: DataFrame, percent: int) -> DataFrame:
    """a, b of the light lists' pairs that may be linked by how many n-grams of their prefixes they
    share. Up to where the shorter-reaching prefix ends all common n-grams are among the shared ones,
    or in long lists; behind it there is the rest of that set."""
    shared = found.where("gram is null").groupBy("a", "b").agg(F.count("*").alias("shared"), F.first("size_a").alias("size_a"), F.first("size_b").alias("size_b"))
    long_ = heavy.groupBy("id").agg(F.count("*").alias("n"))
    for c in ("a", "b"):
        shared = shared.join(long_.select(F.col("id").alias(f"id_{c}"), F.col("n").alias(f"n_{c}")), F.col(c) == F.col(f"id_{c}"), "left")
    most = F.col("shared") + F.least(F.coalesce("n_a", F.lit(0)), F.coalesce("n_b", F.lit(0))) + F.expr(_rest_sql(percent)("greatest(size_a, size_b)"))
    return shared.where(most >= F.expr(_need_sql(percent)("size_a + size_b"))).select("a", "b")


def plausible(pairs: DataFrame, representatives: DataFrame, percent: int) -> DataFrame:
    """The pairs a, b whose sketches allow a link."""
    for c in ("a", "b"):
        own = representatives.select(F.col("k1").alias(f"k_{c}"), F.col("size").alias(f"size_{c}"), F.col("b0").alias(f"b0_{c}"), F.col("b1").alias(f"b1_{c}"))
        pairs = pairs.join(own, F.col(c) == F.col(f"k_{c}"))
    return pairs.where(f"bit_count(b0_a ^ b0_b) + bit_count(b1_a ^ b1_b) <= {100 - percent} * (size_a + size_b) div {100 + percent}").select("a", "b")


def verified(docs: DataFrame, pairs: DataFrame, representatives: DataFrame, n: int, percent: int) -> DataFrame:
    """u, v (doc_ids of representatives, u > v) of the pairs that are linked, judged on the texts."""
    spark = docs.sparkSession
    pairs = common.written(plausible(pairs, representatives, percent), "join-pairs")
    needed = common.written(
        pairs.select(F.explode(F.array("a", "b")).alias("k")).distinct().join(representatives.select("k1", "rep"), F.col("k") == F.col("k1")).select("k", "rep"), "join-needed"
    )
    few = needed.count() <= BROADCAST_ROWS
    texts = common.doc_text(docs).join(F.broadcast(needed) if few else needed, F.col("doc_id") == F.col("rep")).select("k", "rep", "text")
    texts = common.written(texts.dropDuplicates(["k", "rep", "text"]), "join-texts")
    left = texts.select(F.col("k").alias("a"), F.col("rep").alias("rep_a"), F.col("text").alias("text_a"))
    right = texts.select(F.col("k").alias("b"), F.col("rep").alias("rep_b"), F.col("text").alias("text_b"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, last = Words(), {}
        for batch in batches:
            u, v = [], []
            for x, y, s, t in zip(*(batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("rep_a", "rep_b", "text_a", "text_b")), strict=True):
                own = []
                for doc, text in ((x, s), (y, t)):
                    if (key := (doc, hash(text))) not in last:
                        if len(last) >= 64:
                            last.clear()
                        last[key] = gram_set(text, n, known)
                    own.append(last[key])
                if x != y and linked(*own, percent):
                    u.append(max(x, y))
                    v.append(min(x, y))
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    both = pairs.join(left, "a").join(right, "b").select("rep_a", "rep_b", "text_a", "text_b")
    links = common.map_arrow(both, run, "u long, v long").distinct().checkpoint()
    for used in (pairs, needed, texts):
        common.removed(spark, used)
    return links


def tasks_for(rows: int) -> int:
    """Tasks that a small relation is worth; each stage of many tasks leaves as many files."""
    return max(1, -(-rows // ROWS_PER_TASK))


def components(links: DataFrame) -> DataFrame:
    """node, component (least node that links reach) of all nodes of links u > v, by alternating
    large and small stars: every node turns its larger neighbours, then its smaller ones, to the least."""
    edges = links.select("u", "v").distinct().checkpoint()
    before, rows = None, edges.count()
    while True:
        few, n = rows <= BROADCAST_ROWS, tasks_for(2 * rows)
        near = F.broadcast if few else (lambda d: d)
        edges = edges.coalesce(n)
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))).coalesce(n)
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("n"), F.least("u", "m").alias("m")).coalesce(n)
        large = both.join(near(least), F.col("u") == F.col("n")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct().coalesce(n).checkpoint()
        least = large.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("n"), "m").coalesce(n)
        small = large.join(near(least), F.col("u") == F.col("n")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v")
        edges = small.unionByName(least.select(F.col("n").alias("u"), F.col("m").alias("v"))).coalesce(n).distinct().coalesce(n).checkpoint()
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == before:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component"))).distinct()
        before, rows = now, now[0]


def hopeful(heavy: DataFrame, percent: int) -> DataFrame:
    """heavy (gram, id, size) with `held`, a set's number of long lists, without entries that no
    other set of the list can be linked with through long lists alone. (Sets that share a light list
    have been judged there.) What two sets share is at most their common long lists and the rest
    behind the prefix; what they need grows with their sizes."""
    rest, need = _rest_sql(percent), _need_sql(percent)
    held = heavy.groupBy("id").agg(F.count("*").alias("held"))
    sizes = heavy.groupBy("gram").agg(F.min("size").alias("low"), F.max("size").alias("high"))
    out = heavy.join(held, "id").join(sizes, "gram")
    partner = f"greatest(low, ({percent} * size + 99) div 100)"
    return out.where(f"held + {rest('greatest(size, high)')} >= {need(f'size + {partner}')}").drop("low", "high")


def _rest_sql(percent: int):
    """SQL: how many n-grams a set of a size has behind its prefix."""
    return lambda size: f"(({percent} * ({size}) + 99) div 100 - 1)"


def _need_sql(percent: int):
    """SQL: what two sets of a total size must share."""
    return lambda total: f"(({percent} * ({total}) + {99 + percent}) div {100 + percent})"


@cache
def size_classes(percent: int) -> np.ndarray:
    """Least sizes of classes such that linked sets are in one class or in two that follow each other."""
    out = [1, 2]
    while out[-1] < 1 << 40:
        out.append(max(out[-1] + 1, 100 * (out[-1] - 1) // percent + 1))
    return np.array(out, np.int64)


def most_apart(total, percent: int):
    """How many n-grams two linked sets of this size together have that the other lacks, at most."""
    return (100 - percent) * total // (100 + percent)


def signature_rows(grams: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of a set, and its parity sketch of 128 bits. A set of class c is in the pools c and c + 1,
    so linked sets share one; in a pool all sets have the same number of parts, one more than any two
    linked ones may differ in. A signature hashes pool, part and the n-grams in it, none included."""
    classes = size_classes(percent)
    c = int(np.searchsorted(classes, len(grams), "right")) - 1
    mixed, out = (grams ^ (grams >> np.uint64(29))) * _K[2], []
    for pool in (c, c + 1):
        parts = int(most_apart(2 * (classes[pool + 1] - 1), percent)) + 1
        part = ((grams >> np.uint64(7)) % np.uint64(parts)).astype(np.int64)
        order = np.argsort(part, kind="stable")
        first = np.flatnonzero(np.append(True, np.diff(part[order]) != 0))
        sums = np.zeros(parts, np.uint64)
        sums[part[order][first]] = np.add.reduceat(mixed[order], first)
        h = sums ^ (np.arange(pool << 40, (pool << 40) + parts, dtype=np.uint64) * _K[0])
        h = (h ^ (h >> np.uint64(31))) * _K[1]
        out.append((h ^ (h >> np.uint64(33))) * _K[0])
    return np.concatenate(out).view(np.int64), sketch(grams)


def signed(batches: Iterator[pa.RecordBatch], n: int, percent: int) -> Iterator[tuple[int, int, int, np.ndarray, np.ndarray]]:
    """id, group, size, signatures and sketch of the sets in rows of k, group, text."""
    known = Words()
    for batch in batches:
        for a, b in common.pieces(batch, limit=common.CHUNK_CHARS // 4):
            for k, group, t in zip(*(common.values(batch, c, a, b) for c in ("k", "group", "text")), strict=True):
                g = gram_set(t, n, known)
                if len(g) and set_key(g)[0] == k:  # a doc_id may have other texts
                    yield k, group, len(g), *signature_rows(g, percent)


def signatures(texts: DataFrame, n: int, percent: int) -> DataFrame:
    """sig, id, group, size, b0, b1 of the sets in texts (k, group, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, rows = [], 0

        def out():
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*parts, strict=True)], ["sig", "id", "group", "size", "b0", "b1"])

        for k, group, size, sig, bits in signed(batches, n, percent):
            parts.append((sig, *(np.full(len(sig), x) for x in (k, group, size, bits[0], bits[1]))))
            rows += len(sig)
            if rows > 100_000:
                yield out()
                parts, rows = [], 0
        if parts:
            yield out()

    return common.map_arrow(texts, run, "sig long, id long, group long, size long, b0 long, b1 long")


def agreeing(docs: DataFrame, sets: DataFrame, representatives: DataFrame, n: int, percent: int) -> DataFrame:
    """Pairs a < b of sets (id, group, open) of different groups, one of them open, that share a signature
    and whose sketches allow a link. If the open sets have up to SIGNATURES signatures they are sent to
    the tasks, each of which holds its texts' sets against all of them; beyond it both sides are
    shuffled by signature, and one of many sets is dealt to several tasks."""
    spark = docs.sparkSession
    needed = common.written(sets.join(representatives.select("k1", "rep"), F.col("id") == F.col("k1")).select(F.col("id").alias("k"), "group", "open", "rep"), "signature-needed")

    def texts(of: DataFrame) -> DataFrame:
        few = of.count() <= BROADCAST_ROWS
        return common.doc_text(docs).join(F.broadcast(of) if few else of, F.col("doc_id") == F.col("rep")).select("k", "group", "text")

    rows = common.written(signatures(texts(needed.where("open")), n, percent).dropDuplicates(["sig", "id"]), "signatures")
    if rows.count() <= SIGNATURES:
        out = _against(texts(needed), spark.sparkContext.broadcast(_sorted(rows)), n, percent)
    else:
        out = _by_signature(texts(needed), rows, n, percent)
    out = common.written(out.distinct(), "signature-pairs")
    for used in (needed, rows):
        common.removed(spark, used)
    return out


def _sorted(rows: DataFrame) -> list[np.ndarray]:
    """sig in order, and the columns that go with it."""
    own = [c.to_numpy() for c in rows.select("sig", "id", "group", "size", "b0", "b1").toArrow().columns]
    order = np.argsort(own[0], kind="stable")
    return [c[order] for c in own]


def _against(texts: DataFrame, opened, n: int, percent: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, ids, groups, sizes, b0, b1 = opened.value
        opens = np.unique(ids)
        a, b = [], []
        for k, group, size, sig, bits in signed(batches, n, percent):
            low, high = np.searchsorted(keys, sig), np.searchsorted(keys, sig, "right")
            m = high - low
            at = np.repeat(low, m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            apart = np.bitwise_count(b0[at] ^ bits[0]) + np.bitwise_count(b1[at] ^ bits[1])
            near = 100 * np.minimum(sizes[at], size) >= percent * np.maximum(sizes[at], size)
            at = at[near & (groups[at] != group) & (apart <= most_apart(sizes[at] + size, percent))]
            found = np.unique(ids[at])
            place = np.searchsorted(opens, k)
            if place < len(opens) and opens[place] == k:  # an open pair comes twice
                found = found[found < k]
            a.append(np.minimum(found, k))
            b.append(np.maximum(found, k))
            if len(a) >= 1000:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], ["a", "b"])
                a, b = [], []
        if a:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], ["a", "b"])

    return common.map_arrow(texts, run, "a long, b long")


def _by_signature(texts: DataFrame, opened: DataFrame, n: int, percent: int) -> DataFrame:
    every = common.written(signatures(texts, n, percent).dropDuplicates(["sig", "id"]), "signatures-all")
    counts = every.groupBy("sig").agg(F.count("*").alias("n"), F.min("group").alias("low"), F.max("group").alias("high")).where("low != high")
    left = every.join(counts.select("sig", F.ceil(F.col("n") / SIGNATURE_ROWS).cast("int").alias("deal")), "sig").withColumn("salt", F.pmod(F.xxhash64("id"), F.col("deal")).cast("int"))
    right = opened.join(counts.select("sig", F.ceil(F.col("n") / SIGNATURE_ROWS).cast("int").alias("deal")), "sig").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("deal") - 1)))
    right = right.select("sig", "salt", *[F.col(c).alias(f"{c}_2") for c in ("id", "group", "size", "b0", "b1")])
    apart = f"bit_count(b0 ^ b0_2) + bit_count(b1 ^ b1_2) <= {100 - percent} * (size + size_2) div {100 + percent}"
    near = f"100 * least(size, size_2) >= {percent} * greatest(size, size_2)"
    return left.join(right, ["sig", "salt"]).where(f"group != group_2 and {near} and {apart}").select(F.least("id", "id_2").alias("a"), F.greatest("id", "id_2").alias("b"))


def by_pivots(docs: DataFrame, heavy: DataFrame, links: DataFrame, representatives: DataFrame, n: int, percent: int) -> DataFrame:
    """links and those that the heavy lists (gram, id, size) hold between different groups. Pivots
    are the sets in most long lists: copies differ from their source by rare n-grams, so the set with
    fewest of its own is the one that most are near to."""
    rest, need = _rest_sql(percent), _need_sql(percent)
    heavy = hopeful(heavy, percent).checkpoint()
    k = tasks_for(heavy.count())
    heavy = heavy.coalesce(k)
    ids = heavy.select("id").distinct().coalesce(k)
    nodes = representatives.select(F.col("k1").alias("id"), F.col("rep").alias("node")).join(ids, "id", "left_semi").coalesce(k).checkpoint()

    def open_entries(links: DataFrame) -> tuple[DataFrame, DataFrame]:
        """id, group of all sets; gram, id, held of the entries outside their list's largest group."""
        groups = components(links).withColumnRenamed("node", "n2")
        named = nodes.join(groups, F.col("node") == F.col("n2"), "left").select("id", F.coalesce("component", "node").alias("group")).coalesce(k).checkpoint()
        at = heavy.join(named, "id").select("gram", "id", "held", "group").coalesce(k)
        largest = at.groupBy("gram", "group").count().coalesce(k).groupBy("gram").agg(F.max_by("group", F.struct("count", "group")).alias("main")).coalesce(k)
        return named, at.join(largest, "gram").where("group != main").select("gram", "id", "held").coalesce(k).checkpoint()

    _, open_ = open_entries(links)
    if open_.isEmpty():
        return links
    # one list of each set: with its pivots most sets of the other lists come into one group
    first = open_.join(open_.groupBy("id").agg(F.min("gram").alias("gram")).select("gram").distinct().coalesce(k), "gram", "left_semi").coalesce(k)
    picks = [F.min(F.struct((-F.col("held")).alias("o"), F.xxhash64("id", F.lit(j)).alias("h"), F.col("id").alias("id")))["id"] for j in range(PIVOTS)]
    chosen = first.groupBy("gram").agg(F.array_distinct(F.array(*picks)).alias("pivots")).select("gram", F.explode("pivots").alias("id")).coalesce(k)
    own = heavy.select("id", F.col("size").alias("size_p"), F.col("held").alias("held_p")).distinct().coalesce(k)
    salted = chosen.join(own, "id").select("gram", F.col("id").alias("pivot"), "size_p", "held_p", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt")).coalesce(k)
    reach = f"least(held, held_p) + {rest('greatest(size, size_p)')} >= {need('size + size_p')}"
    pairs = (
        heavy.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int"))
        .join(salted, ["gram", "salt"])
        .where(f"id != pivot and {reach}")
        .select(F.least("id", "pivot").alias("a"), F.greatest("id", "pivot").alias("b"))
        .coalesce(k)
        .distinct()
        .coalesce(k)
    )
    links = links.unionByName(verified(docs, pairs, representatives, n, percent)).coalesce(max(k, 8)).distinct().checkpoint()
    named, open_ = open_entries(links)
    if open_.isEmpty():
        return links
    at = heavy.join(open_.select("gram").distinct(), "gram", "left_semi").select("id").distinct()
    sets = named.join(at, "id", "left_semi").join(open_.select("id").distinct().withColumn("open", F.lit(True)), "id", "left").select("id", "group", F.coalesce("open", F.lit(False)).alias("open")).coalesce(k).checkpoint()
    return links.unionByName(verified(docs, agreeing(docs, sets, representatives, n, percent), representatives, n, percent)).coalesce(max(k, 8)).distinct().checkpoint()


def joined(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id for every row."""
    spark = docs.sparkSession
    common.shared_dir(spark)
    rows = common.written(keyed(docs, n), "join-sets")
    sets = rows.where("gram is null").drop("gram", "df", "b0", "b1")
    same = [F.first(c).alias(n) for c, n in (("n_shingles", "size"), ("b0", "b0"), ("b1", "b1"))]
    classes = rows.where("k1 is not null").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), *same)
    entries = postings(docs, n, percent, frequencies(rows))
    found = common.written(listed(entries, percent), "join-lists")
    heavy = found.where("gram is not null").select("gram", F.col("a").alias("id"), F.col("size_a").alias("size")).distinct()
    pairs = promising(found, heavy, percent)
    links = verified(docs, pairs, classes, n, percent)
    if not found.where("gram is not null").isEmpty():
        links = by_pivots(docs, heavy.checkpoint(), links, classes, n, percent)
    groups = components(links)
    # copies find their representative; single documents need no join. A third of all rows may be
    # one class, so its row is there once per salt.
    several = classes.where("copies > 1").select(F.col("k1").alias("c1"), F.col("k2").alias("c2"), "rep", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("s2"))
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")
    out = sets.withColumn("salt", salt).join(several, (F.col("k1") == F.col("c1")) & (F.col("k2") == F.col("c2")) & (F.col("salt") == F.col("s2")), "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("rep", "doc_id").alias("own"))
    return out.join(groups, F.col("own") == F.col("node"), "left").select("doc_id", "n_shingles", F.coalesce("component", "own").alias("component_id"))


def deduplicated(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """docs, all columns, with one document of each group: that of the least doc_id. Of equal rows of one
    doc_id and text one stays; other texts under the same doc_id stay too. Documents without words
    stay, and so do rows without a doc_id, which no other could be told from."""
    groups = common.written(joined(docs, n, percent).select(F.col("doc_id").alias("id_"), "component_id"), "join-groups")
    out = without(docs, groups.where("id_ != component_id").select("id_").distinct())
    several = common.written(groups.where("id_ = component_id").groupBy("id_").count().where("count > 1").select("id_"), "join-repeats")
    if several.isEmpty():
        return out
    repeats = out.join(several, out["doc_id"] == several["id_"], "left_semi").dropDuplicates(["doc_id", "text"])
    return without(out, several).unionByName(repeats)


def without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """docs whose doc_id is not in the one column of ids; ids are broadcast only if their number, counted, is small."""
    ids = common.written(ids.toDF("id_"), "ids")
    few = ids.count() <= BROADCAST_ROWS
    return docs.join(F.broadcast(ids) if few else ids, docs["doc_id"] == ids["id_"], "left_anti")


def op6_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return joined(common.table(spark, sf_dir, "documents"), n=4, percent=85)
