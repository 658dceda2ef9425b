"""Byte-level BPE encoding and decoding without a regular expression.

Text is cut as the usual byte-level pattern cuts it (contractions, letter, number and other runs
with one leading blank, white space whose last character goes to what follows). Each code point
becomes a class symbol; a finite automaton over the symbols says where pieces begin. Its
transition functions compose associatively, so the states come from a scan: nearly all functions
are constant and settle at once, the few around apostrophes are composed by pointer jumping.
Pieces go through a cache of merged pairs.

Edge cases: null or empty text gives no ids; text is encoded whole, however long; repeated rows
give repeated results; other columns of the input are ignored.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

L, N, O, SP, WS, A2, A3, END = range(8)
#: States: the class last seen, contraction letters still to come (1 or 2), contraction just ended, nothing yet.
K1, K2, KE, START = 5, 6, 7, 8
#: Cached pieces of a worker; beyond it the cache starts anew, so that its memory is bounded.
CACHE_PIECES = 400_000


def _transitions() -> np.ndarray:
    """to[symbol, state]"""
    to = np.empty((8, 9), np.uint8)
    for sym in (L, N, O, SP, WS):
        to[sym] = sym
    to[A2], to[A3] = K1, K2
    to[A2, [O, SP]] = to[A3, [O, SP]] = O
    to[:, K2], to[:, K1] = K1, KE
    to[END] = START
    return to


def _begins() -> np.ndarray:
    """begins[symbol, state before]: a piece begins at the symbol, but for the rule on the last blank of a run."""
    b = np.ones((8, 9), bool)
    for sym in (L, N, O, A2, A3):
        b[sym, SP] = False
        b[sym, {L: L, N: N}.get(sym, O)] = False
    b[[SP, WS], SP] = b[[SP, WS], WS] = False
    b[:END, K1] = b[:END, K2] = False
    return b


TO, BEGINS = _transitions(), _begins()


@cache
def class_table() -> np.ndarray:
    """Class of every code point, by the Unicode tables of the library whose output is to be met."""
    import tiktoken

    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    out = np.full(0x110000, O, np.uint8)
    for sym, pattern in ((L, r"\p{L}"), (N, r"\p{N}"), (WS, r"\s")):
        one = tiktoken.Encoding("class", pat_str=pattern, mergeable_ranks={bytes([i]): i for i in range(256)}, special_tokens={})
        out[np.frombuffer(bytes(one.encode_ordinary(every)).decode().encode("utf-32-le"), "<u4")] = sym
    out[0x20] = SP
    return out


def symbols(cp: np.ndarray, ends: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """Class symbols; an apostrophe that a contraction could start has its own, by the letters that follow."""
    sym = classes[cp]
    sym[ends] = END
    at = np.flatnonzero(cp == 0x27)
    if at.size:
        after = np.concatenate([cp, np.zeros(3, cp.dtype)])
        x, y = after[at + 1], after[at + 2]
        one = np.isin(x, [ord(c) for c in "stmd"])
        two = ((x == ord("r")) | (x == ord("v"))) & (y == ord("e")) | (x == ord("l")) & (y == ord("l"))
        sym[at[one]], sym[at[two & ~one]] = A2, A3
        sym[ends] = END
    return sym


def scan_states(sym: np.ndarray) -> np.ndarray:
    """State after each symbol, as the scan of the transition functions has it."""
    st = TO[sym, START]
    a = np.flatnonzero((sym == A2) | (sym == A3))
    if not a.size:
        return st
    at = np.unique(np.concatenate([a, a + 1, a + 2]))
    at = at[at < len(sym)]
    fn, left, open_ = TO[sym[at]], at - 1, np.ones(len(at), bool)
    while True:
        k = np.searchsorted(at, left)
        k[k == len(at)] = 0
        waits = open_ & (left >= 0) & (at[k] == left) & open_[k]
        ready = np.flatnonzero(open_ & ~waits)
        st[at[ready]] = fn[ready, np.where(left[ready] >= 0, st[left[ready]], START)]
        open_[ready] = False
        w = np.flatnonzero(waits)
        if not w.size:
            return st
        fn[w], left[w] = np.take_along_axis(fn[w], fn[k[w]].astype(np.intp), 1), left[k[w]]


def cut(texts: list[str], classes: np.ndarray) -> tuple[str, np.ndarray, np.ndarray]:
    """The texts as one string, where its pieces begin, and where each text ends (its separator's place)."""
    big = "\n".join(texts) + "\n"
    cp = np.frombuffer(big.encode("utf-32-le", "surrogatepass"), "<u4")
    ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1) - 1
    sym = symbols(cp, ends, classes)
    st = scan_states(sym)
    before = np.concatenate([np.array([START], np.uint8), st[:-1]])
    begins = BEGINS[sym, before]
    blank = (sym == SP) | (sym == WS)
    blank_before = (before == SP) | (before == WS)
    solid_next = np.concatenate([(sym[1:] != SP) & (sym[1:] != WS) & (sym[1:] != END), [False]])
    begins |= blank & blank_before & solid_next
    return big, np.flatnonzero(begins), ends


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, filter(None, map(bytes.strip, f)))}


def merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of a piece: the pair of lowest rank merges first, the leftmost of equals."""
    if (whole := ranks.get(piece)) is not None:
        return [whole]
    if len(piece) > 256:
        return _merge_long(piece, ranks)
    parts, none = [piece[i : i + 1] for i in range(len(piece))], 1 << 60
    rank = [ranks.get(parts[i] + parts[i + 1], none) for i in range(len(parts) - 1)]
    while rank and (low := min(rank)) < none:
        i = rank.index(low)
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
        del rank[i]
        if i < len(rank):
            rank[i] = ranks.get(parts[i] + parts[i + 1], none)
        if i:
            rank[i - 1] = ranks.get(parts[i - 1] + parts[i], none)
    return [ranks[p] for p in parts]


def _merge_long(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """The same with a heap and a linked list: a piece of any length in n log n."""
    n = len(piece)
    parts: list[bytes | None] = [piece[i : i + 1] for i in range(n)]
    nxt, prv = [*range(1, n), -1], [*range(-1, n - 1)]
    heap = [(r, i, 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, size = heapq.heappop(heap)
        j = nxt[i] if parts[i] is not None else -1
        if j < 0 or len(parts[i]) + len(parts[j]) != size:
            continue
        parts[i], parts[j], nxt[i] = parts[i] + parts[j], None, nxt[j]
        if nxt[i] >= 0:
            prv[nxt[i]] = i
        for a, b in ((prv[i], i), (i, nxt[i])):
            if a >= 0 and b >= 0 and (r := ranks.get(joined := parts[a] + parts[b])) is not None:
                heapq.heappush(heap, (r, a, len(joined)))
    return [ranks[p] for p in parts if p is not None]


class Merger(dict):
    """piece -> its ids as little-endian unsigned 32-bit integers"""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks

    def __missing__(self, piece: str) -> bytes:
        if len(self) >= CACHE_PIECES:
            self.clear()
        out = np.array(merge(piece.encode("utf-8", "surrogatepass"), self.ranks), "<u4").tobytes()
        if len(piece) <= 64:
            self[piece] = out
        return out


class Vocabulary:
    """Bytes of every id as one block with offsets."""

    def __init__(self, ranks: dict[bytes, int]):
        by_id = [b""] * (max(ranks.values()) + 1)
        for b, i in ranks.items():
            by_id[i] = b
        self.size = np.fromiter(map(len, by_id), np.int64, len(by_id))
        self.start = np.cumsum(self.size) - self.size
        self.block = np.frombuffer(b"".join(by_id), np.uint8)

    def ends(self, ids: np.ndarray) -> np.ndarray:
        return np.cumsum(self.size[ids])

    def text(self, ids: np.ndarray, ends: np.ndarray) -> bytes:
        """The ids' bytes, each copied to the place that its end offset gives."""
        size = self.size[ids]
        return self.block[np.repeat(self.start[ids] - ends + size, size) + np.arange(ends[-1] if len(ends) else 0)].tobytes()


@cache
def _loaded(path: str) -> tuple[Merger, Vocabulary]:
    ranks = load_ranks(path)
    return Merger(ranks), Vocabulary(ranks)


def encode_texts(texts: list[str], merger: Merger, classes: np.ndarray) -> list[bytes]:
    big, starts, ends = cut(texts, classes)
    at = np.searchsorted(starts, ends).tolist()
    where, out, first = starts.tolist(), [], 0
    for last in at:
        out.append(b"".join([merger[big[where[i] : where[i + 1]]] for i in range(first, last)]))
        first = last + 1  # the separator is a piece
    return out


ENCODED = "doc_id long, ids binary, ends binary"


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids and ends: ids and the byte offset where each id's bytes end, both as packed
    little-endian unsigned 32-bit integers. path: rank file, there on every executor."""
    classes = class_table()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merger, vocabulary = _loaded(path)
        for batch in batches:
            for a, b in common.pieces(batch):
                ids = encode_texts(common.strings(batch, "text", a, b), merger, classes)
                ends = [vocabulary.ends(np.frombuffer(x, "<u4")).astype("<u4").tobytes() for x in ids]
                yield pa.RecordBatch.from_arrays([pa.array(common.values(batch, "doc_id", a, b), pa.int64()), pa.array(ids, pa.binary()), pa.array(ends, pa.binary())], ["doc_id", "ids", "ends"])

    return common.map_arrow(common.doc_text(docs), run, ENCODED)


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """ENCODED rows with their bytes: doc_id, ids, decoded. Null ids give null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, vocabulary = _loaded(path)
        for batch in batches:
            for a, b in common.pieces(batch, "ids", 4 * common.CHUNK_CHARS):
                ids, ends = common.values(batch, "ids", a, b), common.values(batch, "ends", a, b)
                out = [None if x is None else vocabulary.text(np.frombuffer(x, "<u4"), np.frombuffer(y, "<u4").astype(np.int64)) for x, y in zip(ids, ends, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(common.values(batch, "doc_id", a, b), pa.int64()), pa.array(ids, pa.binary()), pa.array(out, pa.binary())], ["doc_id", "ids", "decoded"])

    return common.map_arrow(encoded.select("doc_id", "ids", "ends"), run, "doc_id long, ids binary, decoded binary")


def vocabulary_path() -> str:
    from privcube import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256"""
    path = path or vocabulary_path()
    return decode(encode(docs, path), path).select(
        "doc_id",
        F.expr("bigint(octet_length(ids) div 4)").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(common.table(spark, sf_dir, "documents"))
