"""Sweeps over all cuboids at once, block by block.

Every cell of every cuboid has one number: mixed radix with one digit more per dimension than it has
values, the last for "rolled away". A linear step along one dimension then mixes only cells that
differ in that digit, and steps along a group of dimensions only cells of one block, which share the
digits of all others. Dimensions are dealt into groups whose blocks are small; rows are shuffled to
the blocks of a group, a task holds a few blocks as arrays and takes all steps of the group, and the
next group follows. A sweep costs one shuffle of the cells per group, whatever the number of cuboids
and sources.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from functools import cache
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.operators.cells import BROADCAST_EDGES, tasks_for
from privcube.plans.lattice import derivable
from privcube.plans.schema import CubeSchema

#: Cells that a block may have at most, unless one dimension alone has more; cells held by a step.
BLOCK_CELLS, STEP_CELLS = 1 << 16, 1 << 20


def groups(cards: Iterable[int], most: int = BLOCK_CELLS) -> list[tuple[int, int]]:
    """Runs of dimensions (first, end): as few as blocks of at most `most` cells allow, the largest as small as can be."""
    radix = [c + 1 for c in cards]
    d = len(radix)

    @cache
    def best(first: int, k: int) -> tuple[int, tuple[int, ...]]:
        """Largest block, and ends of k runs from `first` on."""
        if k == 1:
            return prod(radix[first:]), (d,)
        each = ((max(prod(radix[first:e]), best(e, k - 1)[0]), (e, *best(e, k - 1)[1])) for e in range(first + 1, d - k + 2))
        return min(each)

    ends = next(ends for k in range(1, d + 1) for size, ends in [best(0, k)] if size <= max(most, *radix))
    return list(zip((0, *ends[:-1]), ends, strict=True))


class Group:
    """Numbers of a group's blocks (context) and of the cells in them (inner)."""

    def __init__(self, schema: CubeSchema, first: int, end: int):
        self.schema, self.first, self.end = schema, first, end
        self.radix = [c + 1 for c in schema.cards]
        self.shape = self.radix[first:end]
        self.inner, self.low = prod(self.shape), prod(self.radix[end:])

    def columns(self) -> tuple[str, str]:
        """SQL of context and inner from `ext`."""
        return f"(ext div {self.inner * self.low}) * {self.low} + ext % {self.low}", f"(ext div {self.low}) % {self.inner}"

    def ext(self, context: np.ndarray) -> np.ndarray:
        """Numbers of all cells of the blocks, by context and inner."""
        high, low = context // self.low, context % self.low
        return (high * (self.inner * self.low) + low)[:, None] + np.arange(self.inner, dtype=np.int64) * self.low

    def inner_masks(self) -> np.ndarray:
        n, out, stride = np.arange(self.inner), np.zeros(self.inner, np.int64), self.inner
        for i in range(self.first, self.end):
            stride //= self.radix[i]
            out |= (n // stride % self.radix[i] < self.schema.cards[i]).astype(np.int64) << i
        return out

    def context_masks(self, context: np.ndarray) -> np.ndarray:
        out, stride = np.zeros(len(context), np.int64), 1
        for i in reversed(range(self.schema.d)):
            if self.first <= i < self.end:
                continue
            out |= (context // stride % self.radix[i] < self.schema.cards[i]).astype(np.int64) << i
            stride *= self.radix[i]
        return out

    def down(self, x: np.ndarray, take_off: bool) -> None:
        """x: blocks by context. The mean along each dimension goes to the cell that lacks it; take_off:
        and is taken off the cells that it is a mean of."""
        own = x.reshape(len(x), *self.shape)
        for axis, radix in enumerate(self.shape, 1):
            kept = own[(slice(None),) * axis + (slice(radix - 1),)]
            mean = kept.mean(axis, keepdims=True)
            own[(slice(None),) * axis + (slice(radix - 1, None),)] += mean
            if take_off:
                kept -= mean

    def up(self, x: np.ndarray) -> None:
        """What a cell that lacks a dimension has is added to the cells that it is coarser than."""
        own = x.reshape(len(x), *self.shape)
        for axis, radix in enumerate(self.shape, 1):
            own[(slice(None),) * axis + (slice(radix - 1),)] += own[(slice(None),) * axis + (slice(radix - 1, None),)]


def numbered(cells: DataFrame, schema: CubeSchema, weight: dict[int, float]) -> DataFrame:
    """ext, value of the cells of the cuboids in weight, times it."""
    ends, rows = [c + 1 for c in schema.cards], []
    for m, w in weight.items():
        s = schema.strides(m)
        rows.append((m, float(w), *[s.get(i, 1) for i in range(schema.d)]))
    table = cells.sparkSession.createDataFrame(rows, ", ".join(["c_ int, w_ double", *[f"s{i} long" for i in range(schema.d)]]))
    digits = [f"if((c_ >> {i}) & 1 = 1, (cell div s{i}) % {c}, {c}) * {prod(ends[i + 1 :])}L" for i, c in enumerate(schema.cards)]
    own = cells.join(F.broadcast(table) if len(rows) <= BROADCAST_EDGES else table, F.col("cuboid") == F.col("c_"))
    return own.select(F.expr(" + ".join(digits)).alias("ext"), (F.col("value").cast("double") * F.col("w_")).alias("value"))


def swept(rows: DataFrame, group: Group, step: Callable[[np.ndarray, np.ndarray], None], wanted: np.ndarray, decode: bool = False) -> DataFrame:
    """rows (ext, value) after `step` on the blocks of a group. step gets blocks by context, and the
    cuboids of their cells, and changes the blocks. wanted: by cuboid, whether its cells are returned.
    decode: as cuboid, cell, value."""
    context, inner = group.columns()
    schema = group.schema
    names = ["cuboid", "cell", "value"] if decode else ["ext", "value"]
    dealt = rows.select(F.expr(context).alias("context"), F.expr(inner).cast("int").alias("inner"), "value").repartition(tasks_for(schema.n_cells), "context").sortWithinPartitions("context")

    def solved(context: np.ndarray, inner: np.ndarray, value: np.ndarray) -> Iterator[pa.RecordBatch]:
        own, at = np.unique(context, return_inverse=True)
        own_masks = group.inner_masks()
        many = max(1, STEP_CELLS // group.inner)
        cuts = np.searchsorted(at, np.arange(0, len(own) + many, many))
        for k, first in enumerate(range(0, len(own), many)):
            part, rows = own[first : first + many], slice(cuts[k], cuts[k + 1])
            x = np.zeros((len(part), group.inner))
            x[at[rows] - first, inner[rows]] = value[rows]
            masks = group.context_masks(part)[:, None] | own_masks
            step(x, masks)
            keep = wanted[masks]
            ext = group.ext(part)[keep]
            columns = [*place(ext, schema), x[keep]] if decode else [ext, x[keep]]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            held.append([batch.column(i).to_numpy() for i in range(3)])
            n += batch.num_rows
            if n >= STEP_CELLS and held[-1][0][-1] != held[0][0][0]:
                all_ = [np.concatenate(c) for c in zip(*held, strict=True)]
                end = np.searchsorted(all_[0], all_[0][-1])  # the last block may go on
                yield from solved(*(c[:end] for c in all_))
                held = [[c[end:] for c in all_]]
                n = len(held[0][0])
        if n:
            yield from solved(*(np.concatenate(c) for c in zip(*held, strict=True)))

    return dealt.mapInArrow(run, "cuboid int, cell long, value double" if decode else "ext long, value double")


def place(ext: np.ndarray, schema: CubeSchema) -> tuple[np.ndarray, np.ndarray]:
    """Cuboid and cell of numbered cells."""
    cuboid, cell, stride = np.zeros(len(ext), np.int32), np.zeros(len(ext), np.int64), prod(c + 1 for c in schema.cards)
    for i, c in enumerate(schema.cards):
        stride //= c + 1
        digit = ext // stride % (c + 1)
        kept = digit < c
        cuboid |= kept.astype(np.int32) << i
        cell = np.where(kept, cell * c + digit, cell)
    return cuboid, cell


def _flags(schema: CubeSchema, masks: Iterable[int]) -> np.ndarray:
    out = np.zeros(1 << schema.d, bool)
    out[list(masks)] = True
    return out


def downward(cells: DataFrame, schema: CubeSchema, weight: dict[int, float], masks: Iterable[int]) -> DataFrame:
    """cuboid, cell, value of the masks: the sum over the cuboids in weight of weight times the mean
    over the cells that fall into the cell."""
    runs, rows = groups(schema.cards), numbered(cells, schema, weight)
    below = _flags(schema, derivable(weight))
    for k, (a, b) in enumerate(runs):
        g, last = Group(schema, a, b), k == len(runs) - 1
        rows = swept(rows, g, lambda x, masks, g=g: g.down(x, False), _flags(schema, masks) if last else below, last)
    return rows


def consistent(cells: DataFrame, schema: CubeSchema, weight: dict[int, float]) -> DataFrame:
    """cuboid, cell, value of all cuboids that the ones in weight derive: the weighted least-squares
    fit of consistent cells to the cells given. Down: means go to the coarser cells and are taken
    off, which leaves orthogonal components; each is divided by the weight of all sources that hold
    it; up: a cell is the sum of the components of all coarser cells that it falls into."""
    masks = derivable(weight)
    below = _flags(schema, masks)
    total, size = np.ones(len(below)), np.array([float(schema.free_multiplicity(m)) for m in range(len(below))])
    for m in masks:
        total[m] = sum(w * size[c] for c, w in weight.items() if m & ~c == 0)
    runs, rows = [Group(schema, a, b) for a, b in groups(schema.cards)], numbered(cells, schema, weight)
    for g in runs[:-1]:
        rows = swept(rows, g, lambda x, masks, g=g: g.down(x, True), below)
    turn = runs[-1]

    def both(x: np.ndarray, masks: np.ndarray) -> None:
        turn.down(x, True)
        x /= total[masks]
        turn.up(x)
        if len(runs) == 1:
            x *= size[masks]

    rows = swept(rows, turn, both, below, len(runs) == 1)
    for g in reversed(runs[:-1]):
        first = g is runs[0]

        def up(x: np.ndarray, masks: np.ndarray, g=g, first=first) -> None:
            g.up(x)
            if first:
                x *= size[masks]

        rows = swept(rows, g, up, below, first)
    return rows
