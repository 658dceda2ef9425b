"""The corpus pipeline: STAGES in order, each a function (spark, docs, sf_dir) -> DataFrame.

All but the last return the columns of documents. Each stage sees all that its predecessor kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import bpe, common, decontamination, ngram_join, pii, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the network does not reject.

    Each row is judged by its own text: null or empty texts score 0 and stay, null and repeated ids and
    repeated rows are carried through, texts of any length are scored whole, an empty table stays
    empty, and without labels of both kinds nothing goes.
    """
    return toxicity.filtered(docs, toxicity.fit(docs, common.table(spark, sf_dir, "labels")))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, similarity of 0.8 or more).

    The least doc_id of a group stays. Texts without words are in no group and stay; rows without a
    doc_id stay; of rows equal in doc_id and text one stays, and other texts under one doc_id stay too.
    """
    return ngram_join.deduplicated(docs, n=5, percent=80)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without passages of the benchmark.

    Each row is judged by its own text, whatever its id; null or empty texts, and all rows where the
    benchmark is empty, stay; repeated rows go or stay together.
    """
    return decontamination.clean(docs, common.table(spark, sf_dir, "benchmark"))


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by its kind, n_chars counted anew.

    No row goes: null text stays null (n_chars 0), empty text empty, null and repeated ids and repeated
    rows are carried through; of overlapping spans the first names the kind.
    """
    return pii.redact(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, and the ids with their byte offsets, packed.

    A row for each row: null or empty text has no tokens, null and repeated ids are carried through.
    """
    return bpe.encode(docs, bpe.vocabulary_path()).select("doc_id", F.expr("bigint(octet_length(ids) div 4)").alias("n_tokens"), "ids", "ends")


STAGES = [("toxicity", drop_toxic), ("ngram_join", drop_copies), ("decontamination", drop_leaks), ("pii", redact), ("byte_bpe", encode)]

#: No SQL: the stages are models, an iterative join and an encoder; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """STAGES over documents; each stage's result is a table in the shared folder that the next reads."""
    docs = common.table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = common.written(docs, f"pipeline-{name}")
    return docs
