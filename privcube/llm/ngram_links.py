"""All links of the n-gram join, not only their groups.

`members` maps every document to the representative of its class of equal sets, and `links` holds
every pair of representatives with the wanted similarity, with what they share. Between them they
are the whole join: two documents are linked if they have one representative or two linked ones.

Lists and pruning are those of ngram_join, but in a long list every pair within reach is judged.
Each of its sets is compared with one pivot, and the differences (what the pivot lacks, what the set
lacks) are kept; pairs around one pivot are then judged exactly on their differences, which are
small for near copies: shared = |p| - |lacks_a or lacks_b| + |more_a and more_b|. All other pairs
are judged on their sets. The result grows with the square of a group of near copies, as the links do.

Edge cases: as in ngram_join; documents without words are members of no class.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.llm import common
from privcube.llm import ngram_join as J

LINKS = "u long, v long, shared long, size_u long, size_v long"


def members(docs: DataFrame, n: int = 5) -> DataFrame:
    """doc_id, rep of every document with words."""
    rows = common.written(J.keyed(docs, n).where("k1 is not null"), "link-members")
    return rows.join(_classes(rows), ["k1", "k2"]).select("doc_id", "rep")


def _classes(rows: DataFrame) -> DataFrame:
    return rows.where("k1 is not null").groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"))


def _grams(docs: DataFrame, needed: DataFrame, n: int) -> DataFrame:
    """k, rep, grams (8 bytes each) of the classes needed (k, k2, rep)."""
    few = needed.count() <= J.BROADCAST_ROWS
    texts = common.doc_text(docs).join(F.broadcast(needed) if few else needed, F.col("doc_id") == F.col("rep")).select("k", "k2", "rep", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = J.Words()
        for batch in batches:
            for a, b in common.pieces(batch):
                # a doc_id may stand for several texts: only the one with the class's set counts
                own = [(k, r, g.tobytes()) for k, k2, r, t in zip(*(common.values(batch, c, a, b) for c in ("k", "k2", "rep", "text")), strict=True) if J.set_key(g := J.gram_set(t, n, known)) == (k, k2)]
                k, r, g = zip(*own, strict=True) if own else ((), (), ())
                yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(r, pa.int64()), pa.array(g, pa.binary())], ["k", "rep", "grams"])

    return common.written(common.map_arrow(texts, run, "k long, rep long, grams binary").dropDuplicates(["k", "rep"]), "link-grams")


def _rows(batch: pa.RecordBatch, *columns: str):
    return zip(*(batch.column(batch.schema.get_field_index(c)).to_pylist() for c in columns), strict=True)


def _set(x: bytes) -> np.ndarray:
    return np.frombuffer(x, np.uint64)


def _judged(rows, percent: int) -> pa.RecordBatch:
    """rows: rep_a, rep_b, shared, size_a, size_b"""
    out = [(x, y, s, p, q) if x > y else (y, x, s, q, p) for x, y, s, p, q in rows if x != y and 100 * s >= percent * (p + q - s)]
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out, strict=True) if out else [()] * 5)], ["u", "v", "shared", "size_u", "size_v"])


def links(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """LINKS: u > v are representatives; shared counts the n-grams of both, size_u and size_v those of each."""
    common.shared_dir(docs.sparkSession)
    rows = common.written(J.keyed(docs, n), "link-sets")
    classes = _classes(rows)
    found = common.written(J.listed(J.postings(docs, n, percent, J.frequencies(rows)), percent), "link-lists")
    heavy = found.where("gram is not null").select("gram", F.col("a").alias("id"), F.col("size_a").alias("size")).distinct().checkpoint()
    lists = J.hopeful(heavy, percent).checkpoint()
    rest, need = J._rest_sql(percent), J._need_sql(percent)
    salt = F.pmod(F.xxhash64("id"), F.lit(J.SALTS)).cast("int")
    every = lists.select("gram", F.col("id").alias("b"), F.col("size").alias("size_b"), F.col("held").alias("held_b"), F.explode(F.sequence(F.lit(0), F.lit(J.SALTS - 1))).alias("salt"))
    near = f"100 * least(size, size_b) >= {percent} * greatest(size, size_b) and least(held, held_b) + {rest('greatest(size, size_b)')} >= {need('size + size_b')}"
    long_ = lists.withColumn("salt", salt).join(every, ["gram", "salt"]).where(f"id < b and {near}").select(F.col("id").alias("a"), "b")
    pairs = common.written(J.promising(found, heavy, percent).unionByName(long_).distinct(), "link-pairs")
    # of the sets that head its lists, the one in most lists is a set's pivot
    heads = lists.groupBy("gram").agg(F.min(F.struct((-F.col("held")).alias("o"), F.xxhash64("id").alias("h"), F.col("id").alias("pivot"))).alias("head"))
    pivots = common.written(lists.join(heads, "gram").groupBy("id").agg(F.min("head")["pivot"].alias("pivot")), "link-pivots")
    ids = pairs.select(F.explode(F.array("a", "b")).alias("k")).unionByName(pivots.select(F.col("pivot").alias("k"))).distinct()
    needed = common.written(ids.join(classes, F.col("k") == F.col("k1")).select("k", "k2", "rep"), "link-needed")
    grams = _grams(docs, needed, n)

    def differences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for k, r, pivot, x, p in _rows(batch, "k", "rep", "pivot", "grams", "of_pivot"):
                x, p = _set(x), _set(p)
                out.append((k, r, pivot, len(x), len(p), np.setdiff1d(p, x, True).tobytes(), np.setdiff1d(x, p, True).tobytes()))
            columns = zip(*out, strict=True) if out else [()] * 7
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if i > 4 else pa.int64()) for i, c in enumerate(columns)], ["k", "rep", "pivot", "size", "size_p", "lacks", "more"])

    # a pivot's key that stands for two classes would mix their differences: such pivots are left out
    one = grams.groupBy("k").agg(F.count("*").alias("classes"), F.first("grams").alias("of_pivot")).where("classes = 1").select(F.col("k").alias("pivot"), "of_pivot")
    around = common.map_arrow(
        grams.join(pivots, F.col("k") == F.col("id")).join(one, "pivot").select("k", "rep", "pivot", "grams", "of_pivot"), differences, "k long, rep long, pivot long, size long, size_p long, lacks binary, more binary"
    )
    around = common.written(around, "link-differences")
    place = around.select("k", "pivot").distinct()
    named = pairs.join(place.toDF("a", "pivot_a"), "a", "left").join(place.toDF("b", "pivot_b"), "b", "left")
    same = F.coalesce(F.col("pivot_a") == F.col("pivot_b"), F.lit(False))

    def derived(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = _rows(batch, "rep_a", "rep_b", "size_p_a", "lacks_a", "lacks_b", "more_a", "more_b", "size_a", "size_b")
            yield _judged(((x, y, p - len(np.union1d(_set(l), _set(m))) + len(np.intersect1d(_set(s), _set(t), True)), g, h) for x, y, p, l, m, s, t, g, h in rows), percent)

    def direct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = _rows(batch, "rep_a", "rep_b", "grams_a", "grams_b")
            yield _judged(((x, y, len(np.intersect1d(_set(s), _set(t), True)), len(s) // 8, len(t) // 8) for x, y, s, t in rows), percent)

    side = lambda df, end: df.toDF(*[end if c == "k" else f"{c}_{end}" for c in df.columns])
    by_pivot = named.where(same).select("a", "b").join(side(around.drop("pivot"), "a"), "a").join(side(around.drop("pivot"), "b"), "b")
    by_sets = named.where(~same).select("a", "b").join(side(grams, "a"), "a").join(side(grams, "b"), "b")
    return common.map_arrow(by_pivot, derived, LINKS).unionByName(common.map_arrow(by_sets, direct, LINKS)).distinct()


def link_counts(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_links of every document with words: other documents with an equal set or a linked one."""
    own = common.written(members(docs, n), "link-own")
    size = own.groupBy("rep").agg(F.count("*").alias("copies"))
    found = common.written(links(docs, n, percent).select("u", "v"), "links")
    both = found.unionByName(found.select(F.col("v").alias("u"), F.col("u").alias("v")))
    reached = both.join(size, F.col("v") == F.col("rep")).groupBy("u").agg(F.sum("copies").alias("reached"))
    counts = size.join(reached, F.col("rep") == F.col("u"), "left").select("rep", (F.col("copies") - 1 + F.coalesce("reached", F.lit(0))).alias("n_links"))
    return own.join(counts, "rep").select("doc_id", "n_links")
