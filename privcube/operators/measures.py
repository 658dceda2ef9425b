"""Error, accuracy and cost measures."""

from __future__ import annotations

import math
import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.operators import blocks
from privcube.operators import cells as C
from privcube.plans.lattice import derivable, total_cells
from privcube.plans.release_plan import ReleasePlan


def planned_variance(spark: SparkSession, plan: ReleasePlan) -> DataFrame:
    """child, parent, fan_in, scale, variance"""
    return plan.table(spark)


def plan_summary(spark: SparkSession, plans: dict[str, ReleasePlan], theta: float) -> DataFrame:
    """plan, worst_variance, mean_variance, precise: all by SQL over the plans' tables."""
    parts = None
    for name, p in plans.items():
        t = p.table(spark).withColumn("plan", F.lit(name))
        parts = t if parts is None else parts.unionByName(t)
    return parts.groupBy("plan").agg(F.max("variance").alias("worst_variance"), F.avg("variance").alias("mean_variance"), F.count_if(F.col("variance") <= theta).alias("precise"))


def precise_cuboids(variances: DataFrame, theta: float, weights: DataFrame | None = None) -> DataFrame:
    """cuboid, weight of the cuboids within the threshold."""
    own = variances.where(F.col("variance") <= theta).select(F.col("child").alias("cuboid"))
    return own.withColumn("weight", F.lit(1.0)) if weights is None else own.join(F.broadcast(weights), "cuboid")


def cell_error(noisy: DataFrame, exact: DataFrame) -> DataFrame:
    """cuboid, cell, err. exact is dense: empty cells count."""
    e = exact.select("cuboid", "cell", F.col("value").alias("exact_"))
    return noisy.join(e, ["cuboid", "cell"]).select("cuboid", "cell", F.abs(F.col("value").cast("double") - F.col("exact_").cast("double")).alias("err"))


def cuboid_error(errors: DataFrame) -> DataFrame:
    """cuboid, dim_count, cuboid_error: the mean over all cells of the cuboid."""
    return errors.groupBy("cuboid").agg(F.avg("err").alias("cuboid_error")).select("cuboid", F.bit_count("cuboid").alias("dim_count"), "cuboid_error")


def summarised(cuboids: DataFrame, *by: str) -> DataFrame:
    """max_error, avg_error over cuboids"""
    return cuboids.groupBy(*by).agg(F.max("cuboid_error").alias("max_error"), F.avg("cuboid_error").alias("avg_error"))


def error_by_dim_count(cuboids: DataFrame, *by: str) -> DataFrame:
    return cuboids.groupBy(*by, "dim_count").agg(F.max("cuboid_error").alias("max_error"))


def relative_error(noisy: DataFrame, exact: DataFrame, floor: float = 1.0) -> DataFrame:
    """cuboid, cell, err relative to the exact cell, which counts as `floor` at least."""
    e = exact.select("cuboid", "cell", F.col("value").cast("double").alias("exact_"))
    return noisy.join(e, ["cuboid", "cell"]).select("cuboid", "cell", (F.abs(F.col("value").cast("double") - F.col("exact_")) / F.greatest("exact_", F.lit(floor))).alias("err"))


def error_sparse(noisy: DataFrame, exact: DataFrame) -> DataFrame:
    """cell_error where either side may lack cells: a missing one counts 0."""
    e = exact.select(F.col("cuboid").alias("c2"), F.col("cell").alias("e2"), F.col("value").alias("v2"))
    on = (F.col("cuboid") == F.col("c2")) & (F.col("cell") == F.col("e2"))
    zero = F.lit(0.0)
    return noisy.join(e, on, "full").select(
        F.coalesce("cuboid", "c2").alias("cuboid"), F.coalesce("cell", "e2").alias("cell"), F.abs(F.coalesce(F.col("value").cast("double"), zero) - F.coalesce(F.col("v2").cast("double"), zero)).alias("err")
    )


def variance_of_sum(trials: DataFrame, cells: DataFrame) -> DataFrame:
    """variance over trials of the sum over a set of cells. trials: trial, cuboid, cell, value."""
    return trials.join(F.broadcast(cells), ["cuboid", "cell"], "left_semi").groupBy("trial").agg(F.sum(F.col("value").cast("double")).alias("s")).agg(F.var_samp("s").alias("variance"))


def error_reduction(errors: DataFrame) -> DataFrame:
    """contender, parameter, max_reduction, avg_reduction: the share of its error that a contender loses
    by reconciliation. errors: contender, parameter, max_error, avg_error; reconciled ones end in _c."""
    after = errors.select(F.col("contender").alias("c2"), F.col("parameter").alias("p2"), F.col("max_error").alias("m2"), F.col("avg_error").alias("a2"))
    both = errors.join(F.broadcast(after), (F.concat("contender", F.lit("_c")) == F.col("c2")) & (F.col("parameter") == F.col("p2")))
    return both.select("contender", "parameter", (1 - F.col("m2") / F.col("max_error")).alias("max_reduction"), (1 - F.col("a2") / F.col("avg_error")).alias("avg_reduction"))


def baseline_ratios(errors: DataFrame, baselines: tuple[str, ...] = ("direct_all", "direct_all_c", "finest_only")) -> DataFrame:
    """contender, parameter, baseline, max_ratio, avg_ratio: a contender's error over a baseline's."""
    base = errors.where(F.col("contender").isin(*baselines)).select(F.col("contender").alias("baseline"), F.col("parameter").alias("p2"), F.col("max_error").alias("m2"), F.col("avg_error").alias("a2"))
    both = errors.join(F.broadcast(base), F.col("parameter") == F.col("p2")).where(F.col("contender") != F.col("baseline"))
    return both.select("contender", "parameter", "baseline", (F.col("max_error") / F.col("m2")).alias("max_ratio"), (F.col("avg_error") / F.col("a2")).alias("avg_ratio"))


def bound_linf(cells: int, sources: int, epsilon: float, eta: float, integral: bool = False) -> tuple[float, float]:
    """(bound, delta): the total error over source cells is within bound with probability 1 - delta."""
    return cells * sources * eta / epsilon + integral * cells, min(1.0, cells * math.exp(-eta / 2))


def bound_l1(cells: int, sources: int, epsilon: float, eta: float, integral: bool = False) -> tuple[float, float]:
    if eta <= 2 or epsilon > 1:
        raise ValueError("the bound is for eta above 2 and epsilon up to 1")
    return cells * sources * eta / epsilon + integral * cells, math.exp(cells * (math.log(eta / 2) - eta / 2 + 1))


class StageTimer:
    """Seconds of named stages, each forced by an action into the noop sink."""

    def __init__(self):
        self.rows: list[tuple[str, float]] = []

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.rows.append((name, time.perf_counter() - began))

    @staticmethod
    def force(df: DataFrame) -> None:
        df.write.format("noop").mode("overwrite").save()

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "stage string, seconds double")


def cost_formulas(plan: ReleasePlan) -> dict[str, float]:
    """Cell visits that the methods are bounded by: N d^2 to release, N (d^2 + d s) to reconcile."""
    n, d, s = plan.schema.n_cells, plan.schema.d, len(plan.scales)
    return {"release": n * d * d, "reconcile": n * (d * d + d * s)}


def cells_moved(plan: ReleasePlan) -> dict[str, int]:
    """Cells that this library's own methods move: to release, those read by the roll-ups; to reconcile,
    those that the sweeps return, one shuffle each, whatever the number of sources."""
    schema, pairs = plan.schema, [(p, m) for m, p in plan.parents.items()]
    runs = len(blocks.groups(schema.cards))
    return {"release": min(C.direct_rows(schema, pairs), C.level_rows(schema, pairs)), "reconcile": (2 * runs - 1) * total_cells(schema, derivable(plan.sources))}
