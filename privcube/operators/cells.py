"""Cells as relations: exact cuboids, dense domains, roll-ups.

The stacked relation is cells(cuboid INT, cell BIGINT, value). Facts are aggregated once, on the
finest cells; everything coarser is read from there. Moving cells from one cuboid to another is
integer arithmetic with the strides of a broadcast edge table of at most 3^d rows.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.plans.lattice import submasks, total_cells
from privcube.plans.schema import CubeSchema
from privcube.sources.sinks import frozen

#: Cells that one row of a dense domain's first stage stands for.
CHUNK = 1 << 16
#: Cells of a task that makes or sweeps dense cells.
TASK_CELLS = 1 << 19
#: Edges up to which the edge table is broadcast: 3^13 rows of a few dozen bytes.
BROADCAST_EDGES = 1_600_000
#: Cells to be moved from which strategies are weighed, and levels become tables.
LARGE_ROWS = 20_000_000
CELLS = "cuboid int, cell long"
#: The virtual machine never compiles a generated method of more bytes than this; Spark would run it
#: interpreted up to its own, larger limit.
HUGE_METHOD, HUGE_BYTES = "spark.sql.codegen.hugeMethodLimit", 8000


def exact_finest(facts: DataFrame, schema: CubeSchema, value: str | None = None) -> DataFrame:
    """cell, value of the non-empty finest cells: the one aggregation that reads facts. value: SQL
    of the summed measure; rows are counted if None. Sets HUGE_METHOD in the session if it has Spark's
    default: the cell numbers of nine dimensions make a method that large."""
    if facts.sparkSession.conf.get(HUGE_METHOD) == "65535":
        facts.sparkSession.conf.set(HUGE_METHOD, str(HUGE_BYTES))
    if value is None:
        return schema.encode(facts).groupBy("cell").agg(F.count("*").alias("value"))
    measure = facts.select("*", F.expr(value).alias("measure_"))
    return schema.encode(measure, "measure_").groupBy("cell").agg(F.sum("measure_").alias("value"))


def observed(facts: DataFrame, schema: CubeSchema) -> CubeSchema:
    """The schema with the domains that the facts have. Such domains are private: for experiments only."""
    ordinals = facts.agg(*[F.array_sort(F.collect_set(F.expr(x.ordinal_sql()))).alias(x.name) for x in schema.dims]).first()
    dims = []
    for x, own in zip(schema.dims, ordinals, strict=True):
        members = [x.members[k] for k in own]
        dims.append(replace(x, values=tuple(v for v in members if v is not None), integers=None, nulls="member" if None in members else "reject"))
    return CubeSchema(tuple(dims), data_dependent_domain=True)


def exact_cuboid(facts: DataFrame, schema: CubeSchema, mask: int) -> DataFrame:
    """cuboid, cell, cnt of one cuboid's non-empty cells, straight from the facts."""
    out = schema.encode(facts).select(F.expr(schema.project_sql(schema.finest, mask)).cast("long").alias("cell"))
    return out.groupBy("cell").agg(F.count("*").alias("cnt")).select(F.lit(mask).alias("cuboid"), "cell", "cnt")


def exact_cube(facts: DataFrame, schema: CubeSchema, masks: Iterable[int] | None = None, strategy: str = "rollup_from_finest") -> DataFrame:
    """cuboid, cell, cnt of the non-empty cells of several cuboids.

    strategy: 'rollup_from_finest' reads the facts once and rolls up; 'cube' and 'grouping_sets'
    leave it to Spark's operators, which copy every row once per cuboid; 'per_mask' scans once per cuboid.
    """
    own = sorted(set(schema.masks if masks is None else masks))
    if strategy == "per_mask":
        return reduce(DataFrame.unionByName, [exact_cuboid(facts, schema, m) for m in own])
    if strategy == "rollup_from_finest":
        finest = exact_finest(facts, schema).withColumn("cuboid", F.lit(schema.finest))
        return roll_up(finest, schema, {m: schema.finest for m in own}).select("cuboid", "cell", F.col("value").alias("cnt"))
    names = [f"o{i}" for i in range(schema.d)]
    ordinals = facts.select(*[F.expr(x.ordinal_sql()).cast("long").alias(n) for x, n in zip(schema.dims, names, strict=True)])
    ordinals = ordinals.where(" and ".join(f"{n} is not null" for n in names))
    if strategy == "cube":
        grouped = ordinals.cube(*names)
    elif strategy == "grouping_sets":
        grouped = ordinals.groupingSets([[F.col(names[i]) for i in schema.kept(m)] for m in own], *names)
    else:
        raise ValueError(f"unknown strategy {strategy}")
    # grouping_id has the first column in its highest bit, and 1 where a column is not kept
    mask = sum((1 - F.grouping(n).cast("int")) * (1 << i) for i, n in enumerate(names))
    out = grouped.agg(mask.alias("cuboid"), F.count("*").alias("cnt"))
    cell = F.lit(None).cast("long")
    for m in own:
        s = schema.strides(m)
        cell = F.when(F.col("cuboid") == m, F.expr(" + ".join(f"o{i} * {s[i]}" for i in s) or "0L")).otherwise(cell)
    return out.where(F.col("cuboid").isin(own)).select("cuboid", cell.alias("cell"), "cnt")


def edge_table(spark: SparkSession, schema: CubeSchema, pairs: list[tuple[int, int]]) -> DataFrame:
    """frm, to and the strides that take a cell of frm to one of to: a<i> (in frm), b<i> (in to, 0 where rolled away)."""
    rows = []
    for frm, to in pairs:
        a, b = schema.strides(frm), schema.strides(to)
        rows.append((frm, to, *[a.get(i, 1) for i in range(schema.d)], *[b.get(i, 0) for i in range(schema.d)]))
    fields = ", ".join(["frm int", "to int", *[f"a{i} long" for i in range(schema.d)], *[f"b{i} long" for i in range(schema.d)]])
    table = spark.createDataFrame(rows, fields)
    return F.broadcast(table) if len(rows) <= BROADCAST_EDGES else table


def moved_sql(schema: CubeSchema, cell: str = "cell") -> str:
    """The cell of `to`, from a cell of `frm` and an edge's strides."""
    return " + ".join(f"({cell} div a{i}) % {c} * b{i}" for i, c in enumerate(schema.cards))


def moved(cells: DataFrame, schema: CubeSchema, pairs: list[tuple[int, int]]) -> DataFrame:
    """cells copied along every (frm, to): columns of cells with cuboid and cell of `to`, and frm."""
    edges = edge_table(cells.sparkSession, schema, pairs)
    out = cells.join(edges, F.col("cuboid") == F.col("frm"))
    return out.select("frm", F.col("to").alias("cuboid"), F.expr(moved_sql(schema)).cast("long").alias("cell"), *[c for c in cells.columns if c not in ("cuboid", "cell")])


def roll_up(cells: DataFrame, schema: CubeSchema, parents: dict[int, int], strategy: str = "auto") -> DataFrame:
    """cuboid, cell, value of every child in parents, summed from its parent's cells."""
    return roll_ups(cells, schema, [(p, m) for m, p in parents.items()], strategy).select("cuboid", "cell", "value")


def roll_ups(cells: DataFrame, schema: CubeSchema, pairs: Iterable[tuple[int, int]], strategy: str = "auto") -> DataFrame:
    """frm, cuboid, cell, value of every pair (finer, coarser), summed from the finer one's cells.

    'direct' moves each finer cell to all its children in one job. 'levels' goes one dimension at a
    time inside the family of each finer cuboid: as many jobs as there are levels, each on the cells
    of the level above, which is less work when families are large. 'auto' goes by levels where the
    direct way would move many more cells, by their public numbers.
    """
    own = sorted(set(pairs))
    if strategy == "auto":
        direct = direct_rows(schema, own)
        strategy = "levels" if direct > LARGE_ROWS and direct > 3 * level_rows(schema, own) else "direct"
    if strategy == "direct":
        return moved(cells.select("cuboid", "cell", "value"), schema, own).groupBy("frm", "cuboid", "cell").agg(F.sum("value").alias("value"))
    if strategy != "levels":
        raise ValueError(f"unknown strategy {strategy}")
    steps = family_steps(schema, own)
    start = cells.select(F.col("cuboid").alias("family"), "cuboid", "cell", "value")
    spark, out, level = cells.sparkSession, [], None
    keep = F.broadcast(spark.createDataFrame(own, "family int, cuboid int"))
    large = level_rows(schema, own) > LARGE_ROWS
    sources = {p for p, _ in own}
    for dims in range(max(m.bit_count() for m in sources), -1, -1):
        here = [m for m in sources if m.bit_count() == dims]
        if here:
            held = start.where(F.col("cuboid").isin(here))
            level = held if level is None else level.unionByName(held)
        if level is None:
            continue
        if large:  # read by the next level and by the result
            level = frozen(level, f"level-{dims}")
        out.append(level.join(keep, ["family", "cuboid"], "left_semi"))
        down = [(f, p, m, *one_step(schema, p, m)) for f, m, p in steps if p.bit_count() == dims]
        if not down:
            level = None
            continue
        edges = F.broadcast(spark.createDataFrame(down, "family int, cuboid int, to int, stride long, card long"))
        moved_ = level.join(edges, ["family", "cuboid"]).select("family", F.col("to").alias("cuboid"), F.expr("cell div (stride * card) * stride + cell % stride").alias("cell"), "value")
        level = moved_.groupBy("family", "cuboid", "cell").agg(F.sum("value").alias("value"))
    return reduce(DataFrame.unionByName, out).select(F.col("family").alias("frm"), "cuboid", "cell", "value")


def direct_rows(schema: CubeSchema, pairs: Iterable[tuple[int, int]]) -> int:
    """Cells that the direct strategy moves."""
    return sum(schema.cell_count(p) for p, _ in pairs)


def level_rows(schema: CubeSchema, pairs: Iterable[tuple[int, int]]) -> int:
    """Cells that the level-wise strategy moves."""
    return sum(schema.cell_count(p) for _, _, p in family_steps(schema, pairs))


def one_step(schema: CubeSchema, parent: int, child: int) -> tuple[int, int]:
    """Stride and cardinality, in parent, of the one dimension that child lacks."""
    i = (parent & ~child).bit_length() - 1
    return schema.strides(parent)[i], schema.cards[i]


def family_steps(schema: CubeSchema, pairs: Iterable[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """(family, child, parent) of one-dimension steps that reach every coarser cuboid of a family, each
    from its smallest parent already there."""
    families = defaultdict(set)
    for p, m in pairs:
        families[p].add(m)
    steps = []
    for source, children in families.items():
        need, todo = {}, set(children) - {source}
        while todo:
            m = min(todo)
            todo.discard(m)
            if m in need or m == source:
                continue
            i = min((i for i in schema.kept(source & ~m)), key=lambda i: schema.cards[i])
            need[m] = m | 1 << i
            todo.add(need[m])
        steps += [(source, m, p) for m, p in need.items()]
    return steps


def tasks_for(cells: int) -> int:
    return max(1, -(-cells // TASK_CELLS))


def dense_domain(spark: SparkSession, schema: CubeSchema, masks: Iterable[int]) -> DataFrame:
    """cuboid, cell of every cell of the cuboids, empty ones too: chunks first, then their cells, so
    that a cuboid of 10^9 cells is made by many tasks."""
    own = sorted(set(masks))
    rows = [(m, schema.cell_count(m)) for m in own]
    nodes = spark.createDataFrame(rows, "cuboid int, n long")
    chunks = nodes.select("cuboid", "n", F.explode(F.expr(f"sequence(0L, (n - 1) div {CHUNK})")).alias("chunk"))
    if (tasks := tasks_for(total_cells(schema, own))) > 1:
        # a number of tasks by cells: by the bytes of their chunks they would all be one
        chunks = chunks.repartition(tasks, "cuboid", "chunk")
    return chunks.select("cuboid", F.explode(F.expr(f"sequence(chunk * {CHUNK}, least(n, (chunk + 1) * {CHUNK}) - 1)")).alias("cell"))


def densified(exact: DataFrame, schema: CubeSchema, masks: Iterable[int], value: str = "value") -> DataFrame:
    """exact (cuboid, cell, value) with the empty cells at 0."""
    own = sorted(set(masks))
    known = exact.where(F.col("cuboid").isin(own)).select(F.col("cuboid").alias("c2"), F.col("cell").alias("e2"), F.col(value).alias("v2"))
    kind = dict(exact.dtypes)[value]
    domain = dense_domain(exact.sparkSession, schema, own)
    return domain.join(known, (F.col("cuboid") == F.col("c2")) & (F.col("cell") == F.col("e2")), "left").select("cuboid", "cell", F.coalesce("v2", F.lit(0).cast(kind)).alias(value))


def domain_cross(spark: SparkSession, schema: CubeSchema, mask: int) -> DataFrame:
    """The same domain as a cross join of the dimensions' ordinals: for small cuboids and for comparison."""
    out = spark.range(1).select(F.lit(0).cast("long").alias("cell"))
    s = schema.strides(mask)
    for i in schema.kept(mask):
        out = out.crossJoin(spark.range(schema.cards[i]).select((F.col("id") * s[i]).alias("x"))).select((F.col("cell") + F.col("x")).alias("cell"))
    return out.select(F.lit(mask).alias("cuboid"), "cell")


def base_cells(spark: SparkSession, schema: CubeSchema, mask: int, cell: int) -> DataFrame:
    """other_cuboid, other_cell: the finest cells that a cell is the total of."""
    domain = domain_cross(spark, schema, schema.finest)
    return domain.where(F.expr(schema.project_sql(schema.finest, mask)) == cell).select(F.col("cuboid").alias("other_cuboid"), F.col("cell").alias("other_cell"))


def coarser_cells(spark: SparkSession, schema: CubeSchema, mask: int, cell: int) -> DataFrame:
    """other_cuboid, other_cell: the cells of all coarser cuboids, its own too, that a cell falls into."""
    one = spark.createDataFrame([(mask, cell)], CELLS)
    return moved(one, schema, [(mask, m) for m in submasks(mask)]).select(F.col("cuboid").alias("other_cuboid"), F.col("cell").alias("other_cell"))


def cube_lookup(cells: DataFrame, schema: CubeSchema, mask: int, **fixed) -> DataFrame:
    """Cells of a cuboid whose dimensions have the values given, decoded: a slice, or one cell."""
    s, out = schema.strides(mask), cells.where(F.col("cuboid") == mask)
    for name, v in fixed.items():
        i = next(i for i, x in enumerate(schema.dims) if x.name == name)
        out = out.where(F.expr(f"cell div {s[i]} % {schema.cards[i]}") == schema.dims[i].members.index(v))
    return schema.decode(out)
