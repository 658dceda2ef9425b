"""Delta-maintained token-count rollups.

Totals of documents and tokens by source, language and tokenizer version are sums of signed
contributions: an insert adds, a delete takes away, a revised count adds the difference. A batch is
made from the documents that changed alone, and reduced to one row per key before it is stored.
Batches live in folders named by their id in the shared folder; a batch is written aside and put in
place by a rename that only one writer can win, so a repeated commit, or a second writer's, changes
nothing. Totals add up the batches; a compaction folds those there are into one table that knows
their ids, and the folded ones may then go.

Tokens are those of byte-level BPE vocabularies, counted by the encoder of bpe: a text is cut once,
and each piece's ids are counted once per vocabulary and kept.

Edge cases: null text has no tokens; null source or language is a key of its own; repeated rows
count as often as they come, and of rows with one text all but one are copies, whatever their ids;
null ids come last; texts of any length are counted whole; an empty table commits empty batches;
other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import bpe, common
from privcube.sources.sinks import Files

KEYS = ["source", "lang", "tokenizer"]
DELTA = "source string, lang string, tokenizer string, n_docs long, n_tokens long"
#: Tokenizer versions: rank files of the public tokenizers.
VERSIONS = ("byte_bpe_50k", "byte_bpe_multi_50k")


def vocabularies() -> dict[str, str]:
    """Version -> path of its rank file, there on every executor."""
    from privcube import _tokenizer_assets

    return {v: _tokenizer_assets.path(f"{v}.tiktoken") for v in VERSIONS}


class Counter(dict):
    """piece -> its numbers of tokens, one vocabulary's in each 40 bits of an integer"""

    def __init__(self, paths: tuple[str, ...]):
        self.ranks = [bpe.load_ranks(p) for p in paths]

    def __missing__(self, piece: str) -> int:
        if len(self) >= bpe.CACHE_PIECES:
            self.clear()
        raw = piece.encode("utf-8", "surrogatepass")
        out = sum(len(bpe.merge(raw, r)) << (40 * k) for k, r in enumerate(self.ranks))
        if len(piece) <= 64:
            self[piece] = out
        return out


@cache
def _counter(paths: tuple[str, ...]) -> Counter:
    return Counter(paths)


def n_tokens(texts: list[str], counter: Counter, classes) -> list[list[int]]:
    """Of each text, its tokens by vocabulary."""
    big, starts, ends = bpe.cut(texts, classes)
    where, at = starts.tolist(), starts.searchsorted(ends).tolist()
    out, first, low = [], 0, (1 << 40) - 1
    for last in at:
        total = sum([counter[big[where[i] : where[i + 1]]] for i in range(first, last)])
        out.append([total >> (40 * k) & low for k in range(len(counter.ranks))])
        first = last + 1  # the separator is a piece
    return out


def counts(docs: DataFrame, revised: str | None = None, versions: dict[str, str] | None = None) -> DataFrame:
    """doc_id, source, lang, text_key (half a SHA-256 of the text), tokenizer, n_tokens, n_revised: a row
    per document and tokenizer version. revised: SQL of the text's later form; n_revised counts it where it
    differs, and is null elsewhere."""
    versions = vocabularies() if versions is None else versions
    later = F.lit(None).cast("string") if revised is None else F.expr(f"coalesce({revised}, '')")
    text = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), later.alias("later")
    )
    text = text.select("doc_id", "source", "lang", F.unhex(F.substring(F.sha2("text", 256), 1, 32)).alias("text_key"), "text", F.when(F.col("later") != F.col("text"), F.col("later")).alias("later"))
    kept, classes = text.columns[:4], bpe.class_table()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(tuple(versions.values()))
        for batch in batches:
            for a, b in common.pieces(batch):
                now = n_tokens(common.strings(batch, "text", a, b), counter, classes)
                after = common.values(batch, "later", a, b)
                changed = iter(n_tokens([t for t in after if t is not None], counter, classes) if any(t is not None for t in after) else ())
                then = [None if t is None else next(changed) for t in after]
                own = [batch.column(batch.schema.get_field_index(c)).slice(a, b - a) for c in kept]
                for k, name in enumerate(versions):
                    columns = [*own, pa.array([name] * (b - a), pa.string()), pa.array([n[k] for n in now], pa.int64()), pa.array([n and n[k] for n in then], pa.int64())]
                    yield pa.RecordBatch.from_arrays(columns, [*kept, "tokenizer", "n_tokens", "n_revised"])

    return common.map_arrow(text, run, "doc_id long, source string, lang string, text_key binary, tokenizer string, n_tokens long, n_revised long")


def inserts(rows: DataFrame, n: str = "n_tokens") -> DataFrame:
    return rows.select(*KEYS, F.lit(1).cast("long").alias("n_docs"), F.col(n).alias("n_tokens"))


def deletes(rows: DataFrame, n: str = "n_tokens", times: str | None = None) -> DataFrame:
    """times: the column that says how often a row goes."""
    k = F.lit(1).cast("long") if times is None else F.col(times)
    return rows.select(*KEYS, (-k).alias("n_docs"), (-k * F.col(n)).alias("n_tokens"))


def revisions(rows: DataFrame, old: str, new: str) -> DataFrame:
    """rows whose count was `old` and is `new`."""
    return rows.select(*KEYS, F.lit(0).cast("long").alias("n_docs"), (F.col(new) - F.col(old)).alias("n_tokens"))


def added(deltas: DataFrame) -> DataFrame:
    return deltas.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))


class Rollup:
    """Totals in a folder that all executors share: batch=<id> folders, and compact=<number> folders
    that each hold the sum of the batches listed next to it."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path, self.files = spark, path.rstrip("/"), Files(spark, path)
        self.files.make(self.path)

    def _compacted(self) -> tuple[int, list[str]]:
        """Number of the last compaction (0: none) and the batches in it."""
        last = max((int(n.removeprefix("compact=")) for n in self.files.names(self.path) if n.startswith("compact=")), default=0)
        return last, self.files.get(f"{self.path}/compact={last}/ids.json") if last else []

    def _open(self, folded: list[str]) -> list[str]:
        """Batches that no compaction holds."""
        return sorted({n.removeprefix("batch=") for n in self.files.names(self.path) if n.startswith("batch=")} - set(folded))

    def committed(self) -> list[str]:
        folded = self._compacted()[1]
        return sorted([*folded, *self._open(folded)])

    def commit(self, batch: str, deltas: DataFrame) -> bool:
        """Store a batch under its id, once. False if it was there."""
        if batch in self.committed():
            return False
        aside = f"{self.path}/_writing-{uuid.uuid4().hex}"
        added(deltas).write.parquet(aside)
        if batch in self._compacted()[1]:  # it came and was folded meanwhile
            self.files.remove(aside)
            return False
        return self.files.move_once(aside, f"{self.path}/batch={batch}")

    def compact(self, remove: bool = False) -> bool:
        """Fold all batches into one table. remove: drop the folded folders then, which a reader that
        began before may still want. False if there was nothing to fold, or another compaction won."""
        last, folded = self._compacted()
        more = self._open(folded)
        if not more:
            return False
        aside = f"{self.path}/_writing-{uuid.uuid4().hex}"
        added(self._read(last, more)).write.parquet(f"{aside}/sums")
        self.files.put(f"{aside}/ids.json", sorted([*folded, *more]))
        won = self.files.move_once(aside, f"{self.path}/compact={last + 1}")
        if won and remove:
            for n in [*[f"batch={b}" for b in more], *([f"compact={last}"] if last else [])]:
                self.files.remove(f"{self.path}/{n}")
        return won

    def _read(self, last: int, batches: list[str]) -> DataFrame:
        paths = [*([f"{self.path}/compact={last}/sums"] if last else []), *[f"{self.path}/batch={b}" for b in batches]]
        return self.spark.read.schema(DELTA).parquet(*paths) if paths else self.spark.createDataFrame([], DELTA)

    def totals(self) -> DataFrame:
        """Keys that hold documents, or tokens of revisions not matched by documents."""
        last, folded = self._compacted()
        return added(self._read(last, self._open(folded))).where("n_docs != 0 or n_tokens != 0")


#: The later form of a text: a line that stood before goes.
REVISED = r"array_join(array_distinct(split(text, '\n', -1)), '\n')"


def copies(exact: DataFrame) -> DataFrame:
    """Of rows with one text all but one, that of the least id: KEYS, the count now, and how many such
    rows. A text may be a third of all rows: it is summed up before any shuffle."""
    now = F.coalesce("n_revised", "n_tokens")
    place = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id"), F.col("source"), F.col("lang"))
    rows = exact.groupBy("text_key", *KEYS).agg(F.count("*").alias("n"), F.max(now).alias("n_now"), F.min(place).alias("first"))
    kept = rows.groupBy(F.col("text_key").alias("k2"), F.col("tokenizer").alias("t2")).agg(F.min("first").alias("kept"), F.sum("n").alias("all_")).where("all_ > 1")
    both = rows.join(kept, (F.col("text_key") == F.col("k2")) & (F.col("tokenizer") == F.col("t2")))
    own = F.col("first").eqNullSafe(F.col("kept")).cast("long")
    return both.select(*KEYS, "n_now", (F.col("n") - own).alias("times")).where("times > 0")


def maintained(docs: DataFrame, path: str, versions: dict[str, str] | None = None) -> Rollup:
    """A rollup over documents in three batches: all documents come in; those with repeated lines lose
    them, and only these are counted anew; exact copies go. The second batch comes twice, which
    changes nothing, and a compaction folds the first two."""
    rollup = Rollup(docs.sparkSession, path)
    exact = common.written(counts(docs, REVISED, versions), "token-counts")
    rollup.commit("0001-insert", inserts(exact))
    changed = exact.where("n_revised is not null")
    rollup.commit("0002-revise", revisions(changed, "n_tokens", "n_revised"))
    rollup.compact(remove=True)
    rollup.commit("0003-copies", deletes(copies(exact), "n_now", "times"))
    rollup.commit("0002-revise", revisions(changed, "n_tokens", "n_revised"))
    return rollup


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maintained(common.table(spark, sf_dir, "documents"), common.scratch(spark, "token-rollup")).totals()
