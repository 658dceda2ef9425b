"""The lattice of cuboids as relations, and fan-ins as matrices for the planners."""

from __future__ import annotations

from collections.abc import Iterable
from math import prod

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.plans.schema import CubeSchema


def is_coarser(child, parent):
    """Columns or integers: child can be read from parent."""
    both = child.bitwiseAND(parent) if isinstance(child, Column) else child & parent
    return both == child


def meet(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b)


def join_(a: Column, b: Column) -> Column:
    return a.bitwiseOR(b)


def _product(schema: CubeSchema, mask: Column) -> Column:
    """Product of the cardinalities of the dimensions in mask."""
    cards = F.array(*[F.lit(c).cast("long") for c in schema.cards])
    each = F.transform(cards, lambda c, i: F.when(F.call_function("getbit", mask, i) == 1, c).otherwise(F.lit(1).cast("long")))
    return F.aggregate(each, F.lit(1).cast("long"), lambda a, x: a * x)


def lattice_nodes(spark: SparkSession, schema: CubeSchema) -> DataFrame:
    """cuboid, dim_count, cell_count"""
    mask = F.col("id").cast("int")
    return spark.range(1 << schema.d).select(mask.alias("cuboid"), F.bit_count(mask).alias("dim_count"), _product(schema, mask).alias("cell_count"))


def lattice_edges(spark: SparkSession, schema: CubeSchema) -> DataFrame:
    """child, parent, fan_in for every pair where child can be read from parent, itself included."""
    nodes = spark.range(1 << schema.d).select(F.col("id").cast("int").alias("m"))
    child, parent = nodes.select(F.col("m").alias("child")), nodes.select(F.col("m").alias("parent"))
    pairs = child.join(F.broadcast(parent), is_coarser(F.col("child"), F.col("parent")))
    return pairs.withColumn("fan_in", _product(schema, F.col("parent").bitwiseXOR(F.col("child"))))


def lattice_pairs(spark: SparkSession, schema: CubeSchema) -> DataFrame:
    """a, b with their meet and join."""
    nodes = spark.range(1 << schema.d).select(F.col("id").cast("int").alias("m"))
    both = nodes.select(F.col("m").alias("a")).crossJoin(nodes.select(F.col("m").alias("b")))
    return both.select("a", "b", meet(F.col("a"), F.col("b")).alias("meet"), join_(F.col("a"), F.col("b")).alias("join_"))


def coverage(edges: DataFrame, theta: float, epsilon: float, s: int) -> DataFrame:
    """parent, child: what each cuboid covers at variance theta if s sources share epsilon."""
    return edges.where(F.col("fan_in") <= theta * epsilon**2 / (2 * s * s)).select("parent", "child")


def fan_in_matrix(schema: CubeSchema, masks: Iterable[int], sources: Iterable[int] | None = None) -> np.ndarray:
    """By parent (of sources, by default all masks) and child (of masks); infinite where child cannot be read."""
    parents = np.arange(1 << schema.d)[:, None] if sources is None else np.array(list(sources), np.int64)[:, None]
    children = np.array(list(masks), np.int64)[None, :]
    out = np.ones((parents.size, children.size))
    for i, c in enumerate(schema.cards):
        out *= np.where((parents >> i & 1 == 1) & (children >> i & 1 == 0), float(c), 1.0)
    out[(children & ~parents) != 0] = np.inf
    return out


def submasks(mask: int) -> list[int]:
    out, s = [], mask
    while True:
        out.append(s)
        if not s:
            return out
        s = (s - 1) & mask


def derivable(sources: Iterable[int]) -> list[int]:
    """Masks that some source can answer."""
    return sorted({m for s in sources for m in submasks(s)})


def total_cells(schema: CubeSchema, masks: Iterable[int]) -> int:
    return sum(prod(schema.cards[i] for i in schema.kept(m)) for m in masks)
