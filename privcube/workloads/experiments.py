"""The experiments, re-expressed: seven contenders, all cuboids published, error by cuboid.

Contenders: direct_all, finest_only, min_worst, most_precise, and the reconciled forms (suffix _c)
of all but finest_only, whose cuboids agree by construction.
"""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.operators import cells as C
from privcube.operators import measures as M
from privcube.operators import reconcile as R
from privcube.operators import release as L
from privcube.operators.dense import release_errors
from privcube.plans import release_plan as P
from privcube.sources import tables as T
from privcube.sources.sinks import frozen
from privcube.workloads import sqltext as S
from privcube.workloads.core import CUBES, LI3, noise

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
METHODS = ("direct_all", "finest_only", "min_worst", "most_precise")


def contenders(schema, epsilon: float, theta_fraction: float = 0.5, methods=METHODS) -> dict[str, tuple[P.ReleasePlan, bool]]:
    """name -> (plan, whether its cells are reconciled)"""
    out = {}
    for m in methods:
        p = L.plan_for(m, schema, epsilon, theta_fraction=theta_fraction)
        out[m] = (p, False)
        if m != "finest_only":
            out[f"{m}_c"] = (p, True)
    return out


def measured(facts: DataFrame, schema, entries: dict[str, tuple[P.ReleasePlan, bool, str]]) -> DataFrame:
    """contender, cuboid, dim_count, cuboid_error; entries: name -> (plan, reconciled, release). The
    facts are counted once; the exact dense cube is a table that all contenders are held against."""
    exact = frozen(C.densified(C.exact_cube(facts, schema).withColumnRenamed("cnt", "value"), schema, schema.masks), "exact")
    parts = []
    for name, (plan, again, release) in entries.items():
        noisy = frozen(L.noisy_sources(exact.where(F.col("cuboid").isin(plan.sources)), plan, noise(release)), "noisy")
        cells = R.reconcile_l2(noisy, plan) if again else L.derived(noisy, plan)
        parts.append(M.cuboid_error(M.cell_error(cells, exact)).withColumn("contender", F.lit(name)))
    return reduce(DataFrame.unionByName, parts)


#: Cells of all cuboids up to which contenders are released next to each other, in half a gigabyte each.
SIDE_BY_SIDE = 1 << 26
#: Threads of a task that has a larger cube, and the executor's cores, to itself.
THREADS = 2


def measured_whole(spark, facts: DataFrame, schema, entries: dict[str, tuple[P.ReleasePlan, bool, str]]) -> DataFrame:
    """measured() for cubes of any size: the facts are counted in Spark, and a task releases all
    cuboids of a contender as arrays. Cubes above SIDE_BY_SIDE hold 8 bytes a cell, so their
    contenders take turns."""
    return frozen(_each_released(spark, _counted(facts, schema), schema, entries).drop("seconds"), "errors")


def _counted(facts: DataFrame, schema) -> tuple[np.ndarray, np.ndarray]:
    """Numbers and rows of the non-empty finest cells."""
    cells = C.exact_finest(facts, schema).select("cell", F.col("value").cast("long").alias("value")).toArrow()
    return cells.column("cell").to_numpy(), cells.column("value").to_numpy()


def _each_released(spark, cells: tuple[np.ndarray, np.ndarray], schema, entries: dict[str, tuple[P.ReleasePlan, bool, str]]) -> DataFrame:
    """contender, cuboid, dim_count, cuboid_error, and seconds that the contender's task took for all of its cuboids"""
    held = spark.sparkContext.broadcast((*cells, dict(entries)))
    alone = schema.n_cells > SIDE_BY_SIDE

    def run(batches):
        cell, value, own = held.value
        for batch in batches:
            for name in batch.column("contender").to_pylist():
                began = time.perf_counter()
                fine = np.zeros(schema.cell_count(schema.finest))
                fine[cell] = value
                plan, again, release = own[name]
                e = release_errors(fine, plan, again, noise(release), THREADS if alone else 1)
                took = time.perf_counter() - began
                yield pa.RecordBatch.from_pydict({"contender": [name] * len(e), "cuboid": pa.array(e, pa.int32()), "dim_count": pa.array([m.bit_count() for m in e], pa.int32()), "cuboid_error": list(e.values()), "seconds": [took] * len(e)})

    names = spark.sparkContext.parallelize([(n,) for n in entries], 1 if alone else len(entries)).toDF("contender string")
    return names.mapInArrow(run, "contender string, cuboid int, dim_count int, cuboid_error double, seconds double")


def measured_sql(cube, entries) -> list[tuple[str, str]]:
    """CTEs up to all_err: contender, cuboid, dim_count, cuboid_error."""
    ctes, parts = S.facts(cube), []
    ctes += S.errors(cube, cube.schema.masks, "truth")[:2]
    for i, (name, (plan, again, release)) in enumerate(entries.items()):
        ctes.append((f"n{i}", S.noisy(plan, f"(select * from truth where cuboid in ({', '.join(map(str, plan.sources))}))", release)))
        if again:
            own = S.reconciled(plan, f"n{i}")
            names = [n for n, _ in own]
            for n, q in own:
                for k in sorted(names, key=len, reverse=True):
                    q = q.replace(f"join {k} h", f"join {k}_{i} h").replace(f"from {k} ", f"from {k}_{i} ")
                    if q.endswith(f"from {k}"):
                        q = q + f"_{i}"
                ctes.append((f"{n}_{i}", q))
            cells = f"hat_{i}"
        else:
            ctes.append((f"r{i}", S.rolled(plan, f"n{i}")))
            cells = f"r{i}"
        parts.append(f"select '{name}' as contender, c.cuboid, bit_count(c.cuboid) as dim_count, avg(abs(cast(c.value as double) - t.value)) as cuboid_error from {cells} c join truth t on c.cuboid = t.cuboid and c.cell = t.cell group by all")
    return [*ctes, ("all_err", S.union(parts))]


def query(name: str, sql: str | None = None):
    def put(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return put


def _entries(schema, values, at, release: str):
    """Of a sweep: contender@value -> entry; at(value) gives epsilon and the share of the threshold."""
    out = {}
    for v in values:
        eps, frac = at(v)
        for n, (p, again) in contenders(schema, eps, frac).items():
            out[f"{n}@{v}"] = (p, again, f"{release}-{v}-{n.removesuffix('_c')}")
    return out


_SWEPT = "split_part(contender, '@', 1) as contender, cast(split_part(contender, '@', 2) as double) as parameter"


def _summed(errors: DataFrame) -> DataFrame:
    """contender, parameter, max_error, avg_error"""
    e = errors.select(F.split_part("contender", F.lit("@"), F.lit(1)).alias("contender"), F.split_part("contender", F.lit("@"), F.lit(2)).cast("double").alias("parameter"), "cuboid_error")
    return M.summarised(e, "contender", "parameter")


def _swept(errors: DataFrame) -> DataFrame:
    return _summed(errors).select("contender", "parameter", F.round("max_error", 3).alias("max_error"), F.round("avg_error", 3).alias("avg_error"))


def _sweep(name: str, cube, entries) -> None:
    sql = S.with_(measured_sql(cube, entries), f"select {_SWEPT}, round(max(cuboid_error), 3) as max_error, round(avg(cuboid_error), 3) as avg_error from all_err group by all")
    query(name, sql)(lambda spark, sf: _swept(measured(cube.facts(spark, sf), cube.schema, entries)))


@query("exp1_epsilon_census8")
def exp1_epsilon_census8(spark, sf):
    """Exp-I on the eight-dimensional cube: all seven contenders, measured."""
    cube = CUBES["census8"]
    return _swept(measured_whole(spark, cube.facts(spark, sf), cube.schema, _entries(cube.schema, (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1-census8")))


@query("exp2_threshold_errors_census8")
def exp2_threshold_errors_census8(spark, sf):
    """The measured part of Exp-II on the eight-dimensional cube."""
    cube = CUBES["census8"]
    entries = _entries(cube.schema, tuple(k / 10 for k in range(1, 11)), lambda v: (1.0, v), "exp2-census8")
    return _swept(measured_whole(spark, cube.facts(spark, sf), cube.schema, {k: e for k, e in entries.items() if k.startswith("most")}))


@query("exp3_by_dimensionality_whole")
def exp3_by_dimensionality_whole(spark, sf):
    """Exp-III on both eight-dimensional cubes: all seven contenders, measured."""
    parts = []
    for name in ("census8", "mixed8"):
        cube = CUBES[name]
        entries = {n: (p, again, f"exp3-{name}-{n.removesuffix('_c')}") for n, (p, again) in contenders(cube.schema, 1.0).items()}
        parts.append(M.error_by_dim_count(measured_whole(spark, cube.facts(spark, sf), cube.schema, entries), "contender").select(F.lit(name).alias("cube"), "contender", "dim_count", F.round("max_error", 3).alias("max_error")))
    return reduce(DataFrame.unionByName, parts)


_sweep("exp1_epsilon", LI3, _entries(LI3.schema, (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1"))
_sweep("exp2_threshold_errors", LI3, {k: e for k, e in _entries(LI3.schema, (0.1, 0.5, 0.9, 1.0), lambda v: (1.0, v), "exp2").items() if k.startswith("most")})


@query("exp2_threshold")
def exp2_threshold(spark, sf):
    """Precise cuboids, sources and variances of the most_precise plan as its threshold moves; metadata of the eight-dimensional cube."""
    s = CUBES["census8"].schema
    worst, rows = P.plan_min_worst(s, 1.0), []
    for k in range(1, 11):
        p = worst if k == 10 else P.plan_most_precise(s, 1.0, k / 10 * worst.worst_variance)
        hat = P.predicted_variance_l2(p)
        rows.append((k / 10, int(p.precise(k / 10 * worst.worst_variance)), len(p.sources), float(p.worst_variance), float(p.mean_variance), float(max(hat.values())), float(sum(hat.values()) / len(hat))))
    return spark.createDataFrame(rows, "fraction double, precise int, n_sources int, worst double, mean double, worst_reconciled double, mean_reconciled double")


_EXP1 = _entries(LI3.schema, (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1")
_SUMMED = ("summed", f"select {_SWEPT}, max(cuboid_error) as m, avg(cuboid_error) as a from all_err group by all")


def _reductions(errors: DataFrame) -> DataFrame:
    return M.error_reduction(_summed(errors)).select("contender", "parameter", F.round("max_reduction", 4).alias("max_reduction"), F.round("avg_reduction", 4).alias("avg_reduction"))


def _ratios(errors: DataFrame) -> DataFrame:
    return M.baseline_ratios(_summed(errors)).select("contender", "parameter", "baseline", F.round("max_ratio", 4).alias("max_ratio"), F.round("avg_ratio", 4).alias("avg_ratio"))


def _whole(cube_name: str, values, at, release: str):
    """Errors of all contenders of a sweep over a whole cube."""
    cube = CUBES[cube_name]
    return lambda spark, sf: measured_whole(spark, cube.facts(spark, sf), cube.schema, _entries(cube.schema, values, at, release))


query("error_reduction", S.with_([*measured_sql(LI3, _EXP1), _SUMMED], "select r.contender, r.parameter, round(1 - c.m / r.m, 4) as max_reduction, round(1 - c.a / r.a, 4) as avg_reduction from summed r join summed c on c.contender = r.contender || '_c' and c.parameter = r.parameter"))(
    lambda spark, sf: _reductions(measured(LI3.facts(spark, sf), LI3.schema, _EXP1))
)
query("error_ratios", S.with_([*measured_sql(LI3, _EXP1), _SUMMED], "select r.contender, r.parameter, b.contender as baseline, round(r.m / b.m, 4) as max_ratio, round(r.a / b.a, 4) as avg_ratio from summed r join summed b on b.parameter = r.parameter and b.contender in ('direct_all', 'direct_all_c', 'finest_only') and b.contender != r.contender"))(
    lambda spark, sf: _ratios(measured(LI3.facts(spark, sf), LI3.schema, _EXP1))
)
_EXP1_CENSUS = _whole("census8", (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1-census8")
query("error_reduction_census8")(lambda spark, sf: _reductions(_EXP1_CENSUS(spark, sf)))
query("error_ratios_census8")(lambda spark, sf: _ratios(_EXP1_CENSUS(spark, sf)))


_EXP3 = {n: (p, again, f"exp3-{n.removesuffix('_c')}") for n, (p, again) in contenders(LI3.schema, 1.0).items()}


@query("exp3_by_dimensionality", S.with_(measured_sql(LI3, _EXP3), "select contender, cast(dim_count as int) as dim_count, round(max(cuboid_error), 3) as max_error from all_err group by all"))
def exp3_by_dimensionality(spark, sf):
    e = measured(LI3.facts(spark, sf), LI3.schema, _EXP3)
    return M.error_by_dim_count(e, "contender").withColumn("max_error", F.round("max_error", 3))


def _sized(spark, release: str, cases) -> DataFrame:
    """Planned variances and measured errors of all contenders. cases: (parameter, schema, facts)."""
    rows, parts = [], []
    for v, schema, facts in cases:
        own = contenders(schema, 1.0)
        for n, (p, again) in own.items():
            var = P.predicted_variance_l2(p) if again else {m: p.variance(m) for m in p.published}
            rows.append((n, v, len(p.sources), float(max(var.values())), float(sum(var.values()) / len(var))))
        entries = {n: (p, again, f"{release}-{v}-{n.removesuffix('_c')}") for n, (p, again) in own.items()}
        parts.append(M.summarised(measured_whole(spark, facts, schema, entries), "contender").withColumn("parameter", F.lit(v)))
    planned = spark.createDataFrame(rows, "contender string, parameter int, n_sources int, worst_variance double, mean_variance double")
    return planned.join(reduce(DataFrame.unionByName, parts), ["contender", "parameter"], "left")


@query("exp4_dimensions")
def exp4_dimensions(spark, sf):
    """Planned variances and measured errors of all seven contenders for the first 6 to 10 dimensions."""
    cubes = [(d, T.prefix(CUBES["census10"], d)) for d in range(6, 11)]
    return _sized(spark, "exp4", [(d, c.schema, c.facts(spark, sf)) for d, c in cubes])


#: Rows of the uniform tables; errors do not depend on them.
UNIFORM_ROWS = 100_000


@query("exp5_cardinality")
def exp5_cardinality(spark, sf):
    """Planned variances and measured errors of all seven contenders over seven uniform dimensions of cardinality 2 to 10, on generated rows."""
    return _sized(spark, "exp5", [(k, T.uniform_schema(k), T.uniform_facts(spark, k, UNIFORM_ROWS)) for k in range(2, 11)])


@query("exp6_timing")
def exp6_timing(spark, sf):
    """Seconds of planning, noise injection and reconciliation by number of sources, eight dimensions,
    next to the bound on cell visits and the cells that the methods here move."""
    cube, rows = CUBES["census8"], []
    facts = cube.facts(spark, sf)
    for s in (1, 8, 24, 64, 256):
        timer = M.StageTimer()
        with timer.stage("planning"):
            own = sorted(cube.schema.masks, key=lambda m: (-m.bit_count(), -m))[:s]
            p = P.equal_noise(cube.schema, own, 1.0)
        with timer.stage("noise_injection"):
            noisy = frozen(L.noisy_sources(L.exact_sources(facts, cube.schema, p.sources), p, noise(f"exp6-{s}")), "noisy")
        with timer.stage("reconcile"):
            M.StageTimer.force(R.reconcile_l2(noisy, p))
        bound, moved = M.cost_formulas(p), M.cells_moved(p)
        rows += [(s, stage, float(sec), float(bound[k]), moved[k]) for stage, sec in timer.rows for k in ["reconcile" if stage == "reconcile" else "release"]]
    return spark.createDataFrame(rows, "n_sources int, stage string, seconds double, cell_visits double, cells_moved long")


_PAIR = {n: (P.equal_noise(LI3.schema, [7, 3], 1.0), n == "reconciled", "rows") for n in ("raw", "reconciled")}


#: Dimensions of the cubes of exp6_publishing.
PUBLISHED_DIMENSIONS = range(5, 11)


@query("exp6_publishing")
def exp6_publishing(spark, sf):
    """Seconds to plan and to publish (count, add noise, derive or reconcile, and hold against the
    exact cells) for every contender and the first 5 to 10 dimensions. The contenders of a cube share one
    count of the facts, and its seconds are part of each one's."""
    rows = []
    for d in PUBLISHED_DIMENSIONS:
        cube = T.prefix(CUBES["census10"], d)
        planned, entries = M.StageTimer(), {}
        for m in METHODS:
            with planned.stage(m):
                p = L.plan_for(m, cube.schema, 1.0)
            entries |= {m + "_c" * again: (p, again, f"exp6-{d}-{m}") for again in ((False,) if m == "finest_only" else (False, True))}
        rows += [(m, d, len(entries[m][0].sources), "planning", float(sec)) for m, sec in planned.rows]
        counting = M.StageTimer()
        with counting.stage("counting"):
            cells = _counted(cube.facts(spark, sf), cube.schema)
        took = _each_released(spark, cells, cube.schema, entries).groupBy("contender").agg(F.max("seconds").alias("seconds")).collect()
        seconds = {r.contender: r.seconds + counting.rows[0][1] for r in took}
        rows += [(n, d, len(p.sources), "publishing", float(seconds[n])) for n, (p, _, _) in entries.items()]
    return spark.createDataFrame(rows, "contender string, d int, n_sources int, stage string, seconds double")


@query(
    "row_count_invariance",
    S.with_([*measured_sql(LI3, _PAIR), ("rel", "select avg(t.value) as mean_count from truth t where cuboid = 7")], "select contender, 48.0::double as planned_worst, round(avg(cuboid_error), 3) as avg_error, round(avg(cuboid_error) / any_value(mean_count), 6) as relative from all_err cross join rel group by contender"),
)
def row_count_invariance(spark, sf):
    """Errors do not depend on the rows; relative errors fall with them."""
    e = measured(LI3.facts(spark, sf), LI3.schema, _PAIR)
    mean = LI3.schema.encode(LI3.facts(spark, sf)).agg((F.count("*") / 42).alias("mean_count"))
    out = e.crossJoin(F.broadcast(mean)).groupBy("contender").agg(F.avg("cuboid_error").alias("a"), F.first("mean_count").alias("m"))
    return out.select("contender", F.lit(48.0).alias("planned_worst"), F.round("a", 3).alias("avg_error"), F.round(F.col("a") / F.col("m"), 6).alias("relative"))


@query("error_delta", S.with_([*measured_sql(LI3, _entries(LI3.schema, (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1")), ("s", f"select {_SWEPT}, avg(cuboid_error) as a from all_err group by all")], "select contender, parameter, round(a - lag(a) over o, 3) as change, round(first_value(a) over o, 3) as first_error from s window o as (partition by contender order by parameter)"))
def error_delta(spark, sf):
    from pyspark.sql import Window as W

    entries = _entries(LI3.schema, (0.25, 0.5, 1.0, 2.0), lambda v: (v, 0.5), "exp1")
    e = measured(LI3.facts(spark, sf), LI3.schema, entries)
    e = e.select(F.split_part("contender", F.lit("@"), F.lit(1)).alias("contender"), F.split_part("contender", F.lit("@"), F.lit(2)).cast("double").alias("parameter"), "cuboid_error").groupBy("contender", "parameter").agg(F.avg("cuboid_error").alias("a"))
    o = W.partitionBy("contender").orderBy("parameter")
    return e.select("contender", "parameter", F.round(F.col("a") - F.lag("a").over(o), 3).alias("change"), F.round(F.first("a").over(o), 3).alias("first_error"))
