"""SQL functions and table functions for SQL users, for one schema at a time."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import LongType, StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from privcube.plans.schema import CubeSchema


@udtf(returnType="cuboid int, dim_count int, cell_count bigint")
class LatticeUdtf:
    """The cuboids of dimensions of these cardinalities, given as '2,7,5'."""

    def eval(self, cards: str):
        own = [int(c) for c in cards.split(",")]
        for m in range(1 << len(own)):
            n = 1
            for i, c in enumerate(own):
                n *= c if m >> i & 1 else 1
            yield m, m.bit_count(), n


@udtf
class BaseCellsUdtf:
    """The finest cells that a cell of a cuboid is the total of: other_cell, and the ordinals x0, x1 and
    so on of as many dimensions as there are cardinalities."""

    @staticmethod
    def analyze(cards: AnalyzeArgument, mask: AnalyzeArgument, cell: AnalyzeArgument) -> AnalyzeResult:
        if not cards.isConstantExpression or not isinstance(cards.value, str):
            raise ValueError("the cardinalities are a constant text such as '2,7,5'")
        out = StructType().add("other_cell", LongType())
        for i, _ in enumerate(cards.value.split(",")):
            out = out.add(f"x{i}", LongType())
        return AnalyzeResult(out)

    def eval(self, cards: str, mask: int, cell: int):
        own = [int(c) for c in cards.split(",")]
        stride, at, fixed = {}, 1, {}
        for i in reversed(range(len(own))):
            stride[i] = at
            at *= own[i]
            if mask >> i & 1:
                fixed[i], cell = cell % own[i], cell // own[i]

        def walk(i: int, base: int, at: tuple):
            if i == len(own):
                yield (base, *at)
                return
            for o in [fixed[i]] if i in fixed else range(own[i]):
                yield from walk(i + 1, base + o * stride[i], (*at, o))

        yield from walk(0, 0, ())


def register(spark: SparkSession, schema: CubeSchema) -> None:
    """cube_fan_in(child, parent), cube_project(cell, frm, to) and laplace_of(u, scale) as SQL functions, and the table functions."""
    fan = " * ".join(f"if((parent & ~child) >> {i} & 1 = 1, {c}L, 1L)" for i, c in enumerate(schema.cards))
    cases = " ".join(f"when frm = {a} and to = {b} then {schema.project_sql(a, b)}" for a in schema.masks for b in schema.masks if b & ~a == 0) if schema.d <= 5 else ""
    spark.sql(f"create or replace temporary function cube_fan_in(child int, parent int) returns bigint return if(child & parent = child, {fan}, null)")
    if cases:
        spark.sql(f"create or replace temporary function cube_project(cell bigint, frm int, to int) returns bigint return case {cases} end")
    spark.sql("create or replace temporary function laplace_of(u double, scale double) returns double return -scale * sign(u - 0.5D) * ln(1 - 2 * abs(u - 0.5D))")
    spark.udtf.register("lattice_udtf", LatticeUdtf)
    spark.udtf.register("base_cells_udtf", BaseCellsUdtf)
