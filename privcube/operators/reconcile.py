"""Least-squares reconciliation: the consistent cells nearest to the noisy sources.

Two ways to one result. 'residual', the default, splits the sources into orthogonal components,
takes the weighted mean of each and adds them up again, by sweeps over blocks of cells: a few
shuffles of all cells, whatever the number of sources. 'levels' solves the normal equations by level
of the lattice. For a derivable cuboid M let D range over its meets with the sources. With w the
weight of a source C (1, or 1 / scale^2) and deg(X) the product of the cardinalities that X does not keep,

    total(M) hat(M) = sum over C of  w deg(C v M) * ( rollup of C to C ^ M  -  [C does not hold M] hat(C ^ M) )

where total(M) sums w deg(C v M) over the sources that hold M. The meets in the sum are coarser
than M, so cuboids are solved from the apex. Equal meets are merged before the join, so a cell meets
as many rows as there are distinct meets, not sources.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.operators import blocks
from privcube.operators import cells as C
from privcube.plans.lattice import derivable
from privcube.plans.release_plan import ReleasePlan
from privcube.plans.schema import CubeSchema
from privcube.sources.sinks import shared_dir


def weights_of(plan: ReleasePlan, weighted: bool = False) -> dict[int, float]:
    return {c: 1 / s**2 if weighted else 1.0 for c, s in plan.scales.items()}


def coefficients(schema: CubeSchema, weights: dict[int, float], masks: Iterable[int]) -> tuple[dict, dict, dict]:
    """take[(C, D)] -> {M: weight}; back[(M, D)] -> weight; total[M]: the constants of the formula above."""
    take, back, total = defaultdict(dict), defaultdict(float), defaultdict(float)
    for m in masks:
        for c, w in weights.items():
            k = w * schema.free_multiplicity(c | m)
            take[c, c & m][m] = k
            if m & ~c == 0:
                total[m] += k
            else:
                back[m, c & m] += k
    return dict(take), dict(back), dict(total)


def reconcile_l2(noisy: DataFrame, plan: ReleasePlan, weighted: bool = False, method: str = "residual") -> DataFrame:
    """cuboid, cell, value (double) of every derivable cuboid. noisy: source cells, absent ones count 0."""
    if method == "residual":
        return blocks.consistent(noisy, plan.schema, weights_of(plan, weighted))
    if method == "levels":
        return reconcile_levels(noisy, plan, weighted)
    raise ValueError("the method is residual or levels")


def reconcile_levels(noisy: DataFrame, plan: ReleasePlan, weighted: bool = False) -> DataFrame:
    """reconcile_l2 by level; noisy: dense source cells."""
    schema, spark = plan.schema, noisy.sparkSession
    shared_dir(spark)
    weights = weights_of(plan, weighted)
    masks = derivable(plan.sources)
    take, back, total = coefficients(schema, weights, masks)
    # sources rolled up to the meets that are needed, once
    meets = C.roll_ups(noisy, schema, sorted(take)).select(F.col("frm").alias("source"), F.col("cuboid").alias("meet"), "cell", F.col("value").cast("double").alias("value")).checkpoint()
    solved = None
    for level in range(max(m.bit_count() for m in masks) + 1):
        own = [m for m in masks if m.bit_count() == level]
        if not own:
            continue
        gains = F.broadcast(spark.createDataFrame([(c, d, m, k) for (c, d), to in take.items() for m, k in to.items() if m in own], "source int, meet int, to int, k double"))
        parts = meets.join(gains, ["source", "meet"]).select("to", "meet", "cell", (F.col("k") * F.col("value")).alias("value"))
        known = [(d, m, -k) for (m, d), k in back.items() if m in own]
        if known and solved is not None:
            losses = F.broadcast(spark.createDataFrame(known, "cuboid int, to int, k double"))
            parts = parts.unionByName(solved.join(losses, "cuboid").select("to", F.col("cuboid").alias("meet"), "cell", (F.col("k") * F.col("value")).alias("value")))
        parts = parts.groupBy("to", "meet", "cell").agg(F.sum("value").alias("value"))
        pairs = sorted({(m, d) for (c, d), to in take.items() for m in to if m in own})
        # every cell of the level next to the meets' cells that it falls into
        domain = C.dense_domain(spark, schema, own).withColumn("own", F.col("cell"))
        asks = C.moved(domain, schema, pairs).select(F.col("frm").alias("to"), F.col("cuboid").alias("meet"), "cell", "own")
        totals = F.create_map(*[F.lit(x) for m in own for x in (m, float(total[m]))])
        hat = asks.join(parts, ["to", "meet", "cell"]).groupBy("to", "own").agg(F.sum("value").alias("value"))
        hat = hat.select(F.col("to").alias("cuboid"), F.col("own").alias("cell"), (F.col("value") / totals[F.col("to")]).alias("value"))
        solved = (hat if solved is None else solved.unionByName(hat)).checkpoint()
    return solved


def rounded(cells: DataFrame) -> DataFrame:
    """Each cell to the nearest integer; roll-ups may then differ again by the rounding."""
    return cells.withColumn("value", F.round("value").cast("long"))


def rounded_from_finest(cells: DataFrame, schema: CubeSchema, masks: Iterable[int]) -> DataFrame:
    """The finest cells to the nearest integers, everything else rolled up from them: integers that agree."""
    finest = rounded(cells.where(F.col("cuboid") == schema.finest))
    return C.roll_up(finest, schema, {m: schema.finest for m in masks})


def consistency_gap(cells: DataFrame, schema: CubeSchema) -> DataFrame:
    """child, parent, max_gap: the largest difference of a cell from the total of its cells in a finer
    cuboid, for the next finer cuboids that there are: if these agree, so do all."""
    held = [r[0] for r in cells.select("cuboid").distinct().collect()]  # at most 2^d masks
    sums = C.roll_ups(cells, schema, next_finer(held)).withColumnRenamed("value", "total")
    gap = F.abs(F.col("value").cast("double") - F.col("total").cast("double"))
    return sums.join(cells.select("cuboid", "cell", "value"), ["cuboid", "cell"]).groupBy(F.col("cuboid").alias("child"), F.col("frm").alias("parent")).agg(F.max(gap).alias("max_gap"))


def next_finer(masks: Iterable[int]) -> list[tuple[int, int]]:
    """(finer, coarser) with no other of the masks between."""
    own = sorted(set(masks))
    pairs = [(p, m) for m in own for p in own if m != p and m & ~p == 0]
    above = defaultdict(set)
    for p, m in pairs:
        above[m].add(p)
    return sorted((p, m) for p, m in pairs if not any(q != p and q & ~p == 0 for q in above[m]))


def lp_distance(a: DataFrame, b: DataFrame, p: float) -> DataFrame:
    """p, distance of two measures over the same cells; p may be infinite."""
    d = F.abs(F.col("value").cast("double") - F.col("value_b").cast("double"))
    both = a.select("cuboid", "cell", "value").join(b.select("cuboid", "cell", F.col("value").alias("value_b")), ["cuboid", "cell"])
    total = F.max(d) if p == float("inf") else F.pow(F.sum(F.pow(d, F.lit(float(p)))), F.lit(1 / p))
    return both.agg(total.alias("distance")).select(F.lit(float(p)).alias("p"), "distance")
