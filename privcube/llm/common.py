"""Shared plumbing of the training-data operators: table access, tables in the shared folder, Arrow
batches cut into pieces of bounded size."""

from __future__ import annotations

import ctypes
import zlib
from collections import deque
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.sources.sinks import scratch, shared_dir  # noqa: F401

#: Characters of text that one numpy step works on; bounds a Python worker's memory.
CHUNK_CHARS = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def written(df: DataFrame, what: str) -> DataFrame:
    """df as a table in the shared folder: its lineage ends there and a lost executor loses nothing."""
    spark = df.sparkSession
    path = scratch(spark, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def removed(spark: SparkSession, df: DataFrame) -> None:
    """Delete the files of a table that `written` made, once nothing reads it any more."""
    jvm = spark.sparkContext._jvm
    for f in {p.rsplit("/", 1)[0] for p in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(f)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def doc_text(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id (long), text (string, null as empty) and the columns named, whatever else docs has."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"),
        *[F.col(c) for c in more],
    )


def pieces(batch: pa.RecordBatch, column: str = "text", limit: int = CHUNK_CHARS) -> Iterator[tuple[int, int]]:
    """Row ranges of a batch whose texts hold about `limit` bytes; a longer text stands alone."""
    col = batch.column(batch.schema.get_field_index(column))
    sizes = pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False)
    start, total = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if total and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n + 1
    if start < len(sizes):
        yield start, len(sizes)


def strings(batch: pa.RecordBatch, column: str, a: int, b: int) -> list[str]:
    return [x or "" for x in batch.column(batch.schema.get_field_index(column)).slice(a, b - a).to_pylist()]


def values(batch: pa.RecordBatch, column: str, a: int, b: int) -> list:
    return batch.column(batch.schema.get_field_index(column)).slice(a, b - a).to_pylist()


#: Bytes of an Arrow batch. Texts are long, and the JVM's and Python's buffers hold whole batches.
BATCH_BYTES = "4m"


def bounded(spark: SparkSession) -> None:
    """Bound the session's Arrow batches by bytes, if nobody has: the bound must be there when a plan
    runs, so it stays. It changes no result, only memory."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(key) == "67108864b":  # the default
        spark.conf.set(key, BATCH_BYTES)


def give_back() -> None:
    """Return free memory to the system: a worker lives on between tasks, and so would what it held."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # another C library


def gathered(batches: Iterator[pa.RecordBatch], rows: int = 50_000) -> Iterator[pa.RecordBatch]:
    """Small batches of narrow rows put together."""
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]


def map_arrow(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    bounded(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from fn(batches)
        finally:
            give_back()

    return df.mapInArrow(run, schema)


def where_text(docs: DataFrame, keep: Callable[[Iterator[list[str]]], Iterator[list[bool]]]) -> DataFrame:
    """The rows of docs, all columns, whose text `keep` accepts (null as empty). Only the text goes to
    Python, and one boolean comes back; each row is judged by itself, so ids may be null or repeated.
    keep gets pieces of bounded size and yields their verdicts."""
    bounded(docs.sparkSession)

    def judged(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        waiting: deque[list[str]] = deque()
        verdicts = keep(iter(waiting.popleft, None))
        try:
            for own in batches:
                batch, out = pa.RecordBatch.from_arrays([own], ["text"]), []
                for a, b in pieces(batch, limit=CHUNK_CHARS // 2):
                    waiting.append(strings(batch, "text", a, b))
                    out += next(verdicts)
                yield pa.array(out, pa.bool_())
        finally:
            give_back()

    judged.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    test = F.arrow_udf(judged, "boolean")
    return docs.where(test(F.coalesce(docs["text"].cast("string"), F.lit(""))))


def held_out(doc_id) -> bool:
    """The fold that no model learns from: crc32 of the id as text, modulo 4, is 2."""
    return zlib.crc32(str(doc_id).encode()) % 4 == 2


def held_out_column(c: str = "doc_id"):
    return F.crc32(F.col(c).cast("string").cast("binary")) % 4 == 2
