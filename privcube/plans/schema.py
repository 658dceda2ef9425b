"""Cube schema: dimensions with public domains, and the mixed-radix numbers of their cells.

A cuboid is a bitmask (bit i set: dimension i kept). A cell of a cuboid is the mixed-radix number of
the kept ordinals, the first dimension most significant. All arithmetic is plain SQL on integers, so
it stays inside generated code.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import cached_property
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _literal(v) -> str:
    if isinstance(v, bool):
        return "true" if v else "false"
    return str(v) if isinstance(v, int | float) else "'" + str(v).replace("'", "''") + "'"


@dataclass(frozen=True)
class Dimension:
    """A nominal dimension: a SQL expression over the facts and its public domain.

    values: the domain in order, or for a range of integers its first and how many there are as
    (first, count) in `integers`. nulls: 'reject' (null is out of domain), 'drop' (as reject, but
    not counted as a violation), or 'member' (null is one more value, the last).
    """

    name: str
    expr: str
    values: tuple = ()
    integers: tuple[int, int] | None = None
    nulls: str = "reject"
    #: The expression for the reference engine where it differs.
    other_expr: str | None = None

    def __post_init__(self):
        if self.nulls not in ("reject", "drop", "member"):
            raise ValueError(f"{self.name}: nulls is reject, drop or member")
        if self.card < 1:
            raise ValueError(f"{self.name}: an empty domain")
        if len(set(self.values)) < len(self.values):
            raise ValueError(f"{self.name}: a value given twice")

    @property
    def card(self) -> int:
        return (self.integers[1] if self.integers else len(self.values)) + (self.nulls == "member")

    @property
    def members(self) -> list:
        own = list(range(self.integers[0], self.integers[0] + self.integers[1])) if self.integers else list(self.values)
        return own + [None] * (self.nulls == "member")

    def ordinal_sql(self, other: bool = False) -> str:
        """The ordinal of the expression; null outside the domain. The same text serves both engines."""
        e = self.other_expr if other and self.other_expr else self.expr
        if self.integers:
            first, n = self.integers
            inside = f"case when ({e}) between {first} and {first + n - 1} then cast(({e}) - {first} as bigint)"
        else:
            inside = f"case ({e}) " + " ".join(f"when {_literal(v)} then {i}" for i, v in enumerate(self.values))
        if self.nulls == "member":
            inside = f"case when ({e}) is null then {self.card - 1} else {inside} end"
        return f"{inside} end"

    def decode(self, ordinal: Column) -> Column:
        """The value of an ordinal, as text."""
        return F.element_at(F.array(*[F.lit(None if v is None else str(v)) for v in self.members]), (ordinal + 1).cast("int"))


@dataclass(frozen=True)
class CubeSchema:
    dims: tuple[Dimension, ...]
    #: True if a domain was read from private facts, which leaks presence; such releases are for experiments.
    data_dependent_domain: bool = False

    def __post_init__(self):
        if not self.dims:
            raise ValueError("a cube has one dimension at least")
        if len(self.dims) > 30:
            raise ValueError("masks are 32-bit integers")

    @property
    def d(self) -> int:
        return len(self.dims)

    @cached_property
    def cards(self) -> tuple[int, ...]:
        return tuple(x.card for x in self.dims)

    @property
    def finest(self) -> int:
        return (1 << self.d) - 1

    @property
    def masks(self) -> list[int]:
        return list(range(1 << self.d))

    @property
    def n_cells(self) -> int:
        """Cells of all cuboids together."""
        return prod(c + 1 for c in self.cards)

    def kept(self, mask: int) -> list[int]:
        return [i for i in range(self.d) if mask >> i & 1]

    def cell_count(self, mask: int) -> int:
        return prod(self.cards[i] for i in self.kept(mask))

    def free_multiplicity(self, mask: int) -> int:
        """Product of the cardinalities that the cuboid does not keep."""
        return self.cell_count(self.finest & ~mask)

    def fan_in(self, child: int, parent: int) -> float:
        """Cells of parent in one of child; infinite if child cannot be read from parent."""
        return self.cell_count(parent & ~child) if child & ~parent == 0 else float("inf")

    def strides(self, mask: int) -> dict[int, int]:
        out, s = {}, 1
        for i in reversed(self.kept(mask)):
            out[i] = s
            s *= self.cards[i]
        return out

    def project_sql(self, frm: int, to: int, cell: str = "cell", other: bool = False) -> str:
        """SQL of the cell of `to` that a cell of `frm` falls into. other: the reference engine's integer division."""
        if to & ~frm:
            raise ValueError("only a coarser cuboid can be read from a cuboid")
        if frm == to:
            return cell
        a, b = self.strides(frm), self.strides(to)
        div = "//" if other else "div"
        return " + ".join(f"({cell} {div} {a[i]}) % {self.cards[i]} * {b[i]}" for i in self.kept(to)) or "0"

    def cell_sql(self, mask: int | None = None, other: bool = False) -> str:
        """SQL of a fact's cell; null if a dimension is out of its domain."""
        s = self.strides(self.finest if mask is None else mask)
        return " + ".join(f"({self.dims[i].ordinal_sql(other)}) * {s[i]}" for i in s) or "0"

    def encode(self, facts: DataFrame, *more: str) -> DataFrame:
        """cell of the finest cuboid and the columns of `more`; facts out of domain are left out."""
        return facts.select(F.expr(self.cell_sql()).cast("long").alias("cell"), *more).where("cell is not null")

    def violations(self, facts: DataFrame) -> DataFrame:
        """How many facts are outside each domain: a private diagnostic, never published."""
        out = []
        for x in self.dims:
            bad = F.expr(f"({x.ordinal_sql()}) is null" + (f" and ({x.expr}) is not null" if x.nulls == "drop" else ""))
            out.append(F.count_if(bad).alias(x.name))
        return facts.agg(*out)

    def decode(self, cells: DataFrame) -> DataFrame:
        """cells with a text column per dimension, null where the cuboid does not keep it."""
        out = []
        for i, x in enumerate(self.dims):
            by_later = F.lit(1).cast("long")
            for k in range(i + 1, self.d):
                by_later = by_later * F.when(F.col("cuboid").bitwiseAND(1 << k) != 0, self.cards[k]).otherwise(1)
            ordinal = F.expr(f"cell div s_{i} % {x.card}")
            cells = cells.withColumn(f"s_{i}", by_later)
            out.append(F.when(F.col("cuboid").bitwiseAND(1 << i) != 0, x.decode(ordinal)).alias(x.name))
        return cells.select(*[c for c in cells.columns if not c.startswith("s_")], *out)

    def cell_of(self, mask: int, ordinals: Sequence[int]) -> int:
        """The number of a cell by the ordinals of its kept dimensions, in order."""
        s = self.strides(mask)
        return sum(o * s[i] for o, i in zip(ordinals, self.kept(mask), strict=True))


def code(text: str) -> int:
    """The mask of a cuboid written first dimension first: '110' keeps the first two."""
    return sum(1 << i for i, c in enumerate(text) if c == "1")


def shown(mask: int, d: int) -> str:
    return "".join("1" if mask >> i & 1 else "0" for i in range(d))
