"""Releases: exact sources, noise once per cell, and everything else read from noisy sources."""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterable
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.functions.noise import GRID, Noise, geometric, laplace, on_grid
from privcube.operators import blocks
from privcube.operators import cells as C
from privcube.operators.budget import ADD_REMOVE, BudgetLedger, binding, sensitivity
from privcube.plans.release_plan import ReleasePlan, direct_all, equal_noise, finest_only, plan_min_worst, plan_most_precise, plan_weighted
from privcube.plans.schema import CubeSchema
from privcube.sources.sinks import frozen


def exact_sources(facts: DataFrame, schema: CubeSchema, sources: Iterable[int], value: str | None = None) -> DataFrame:
    """cuboid, cell, value of the sources, dense: one aggregation of the facts on the union of the
    sources' dimensions, then roll-ups."""
    own = sorted(set(sources))
    top = reduce(int.__or__, own)
    finest = C.exact_finest(facts, schema, value)
    if top != schema.finest:
        finest = finest.groupBy(F.expr(schema.project_sql(schema.finest, top)).cast("long").alias("cell")).agg(F.sum("value").alias("value"))
    stacked = C.roll_up(finest.withColumn("cuboid", F.lit(top)), schema, {m: top for m in own})
    return C.densified(stacked, schema, own)


def noisy_sources(exact: DataFrame, plan: ReleasePlan, noise: Noise, factor: float = 1.0, mechanism: str = "laplace") -> DataFrame:
    """exact sources with noise at the plan's scales times `factor` (the sensitivity of one source).
    mechanism: 'laplace', or 'geometric' for integers. The draw depends on the scale too."""
    scales = [(m, float(s * factor), repr(float(s * factor))) for m, s in sorted(plan.scales.items())]
    table = exact.sparkSession.createDataFrame(scales, "source_ int, scale_ double, mark_ string")  # at most 2^d rows
    own = noise.attach(exact).join(F.broadcast(table) if len(scales) <= C.BROADCAST_EDGES else table, F.col("cuboid") == F.col("source_"))
    key = ("cuboid", "cell", "mark_")
    if mechanism == "laplace":
        drawn = on_grid(laplace(noise.uniform(*key), F.col("scale_")))
    elif mechanism == "geometric":
        drawn = geometric(noise.uniform(*key), noise.uniform(*key, tag="/second"), F.col("scale_")).cast(GRID)
    else:
        raise ValueError("the mechanism is laplace or geometric")
    return own.select("cuboid", "cell", (F.col("value").cast(GRID) + drawn).cast(GRID).alias("value"))


def derived(noisy: DataFrame, plan: ReleasePlan, strategy: str = "auto") -> DataFrame:
    """cuboid, cell, value of the published cuboids, each rolled up from its source's noisy cells."""
    return C.roll_up(noisy, plan.schema, plan.parents, strategy).select("cuboid", "cell", F.col("value").cast(GRID).alias("value"))


def released(facts: DataFrame, plan: ReleasePlan, noise: Noise, value: str | None = None, factor: float = 1.0, strategy: str = "auto", freeze: bool = True, mechanism: str = "laplace") -> DataFrame:
    """The hybrid release of a plan. freeze: noisy sources become a table before anything reads them."""
    noisy = noisy_sources(exact_sources(facts, plan.schema, plan.sources, value), plan, noise, factor, mechanism)
    return derived(frozen(noisy, "noisy-sources") if freeze else noisy, plan, strategy)


def weighted_mean(noisy: DataFrame, plan: ReleasePlan) -> DataFrame:
    """cuboid, cell, value, variance: every published cuboid as the mean of all sources that answer it,
    by inverse variance. Unbiased, but no exact roll-up of any source. A roll-up of fan-in k has k
    times the variance, so its share is the mean over the k cells at the source's own weight: one
    downward sweep adds up all sources' shares, whatever their number."""
    schema = plan.schema
    weight = {c: 1 / (2 * s * s) for c, s in plan.scales.items()}
    total = {m: sum(w / schema.fan_in(m, c) for c, w in weight.items() if m & ~c == 0) for m in plan.published}
    out = blocks.downward(noisy, schema, weight, plan.published)
    one = noisy.sparkSession.createDataFrame([(m, t) for m, t in total.items()], "c_ int, total_ double")
    return out.join(F.broadcast(one), F.col("cuboid") == F.col("c_")).select("cuboid", "cell", (F.col("value") / F.col("total_")).alias("value"), (1 / F.col("total_")).alias("variance"))


def clipped(value: str, low: float, high: float) -> str:
    return f"greatest({low!r}D, least({high!r}D, cast({value} as double)))"


def sum_sensitivity(low: float, high: float, model: str = ADD_REMOVE) -> float:
    """Of one source's sum: adding a row moves a cell by its value, replacing one by the range in two cells at most."""
    return max(abs(low), abs(high)) if model == ADD_REMOVE else max(high - low, abs(low) + abs(high))


def release_sum(facts: DataFrame, plan: ReleasePlan, noise: Noise, value: str, low: float, high: float, model: str = ADD_REMOVE, rows_per_unit: int = 1, **more) -> DataFrame:
    """Sums of a measure clipped to public bounds; sums go to the grid cell by cell."""
    return released(facts, plan, noise, f"cast(round({clipped(value, low, high)}, 6) as {GRID})", sum_sensitivity(low, high, model) * rows_per_unit, **more)


def release_avg(facts: DataFrame, plan: ReleasePlan, noise: Noise, value: str, low: float, high: float, split: float = 0.5, least: float = 1.0, model: str = ADD_REMOVE, rows_per_unit: int = 1) -> DataFrame:
    """cuboid, cell, value: the ratio of a sum cube and a count cube that share epsilon by `split`;
    null where the noisy count is below `least`. Scales grow by the inverse shares."""
    shares = [ReleasePlan(plan.schema, plan.epsilon * s, {m: x / s for m, x in plan.scales.items()}, plan.parents) for s in (split, 1 - split)]
    part = lambda name, more: replace(noise, release=f"{noise.release}/{name}", seed=noise.seed + more)
    sums = release_sum(facts, shares[0], part("sum", 0), value, low, high, model, rows_per_unit).withColumnRenamed("value", "s")
    counts = released(facts, shares[1], part("count", 1), factor=sensitivity(1, model) * rows_per_unit).withColumnRenamed("value", "n")
    ratio = F.when(F.col("n") >= least, F.col("s").cast("double") / F.col("n").cast("double"))
    return sums.join(counts, ["cuboid", "cell"]).select("cuboid", "cell", ratio.alias("value"))


@dataclass
class Release:
    cells: DataFrame
    plan: ReleasePlan
    manifest: dict


def plan_for(method: str | ReleasePlan, schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None, theta_fraction: float = 0.5, weights=None) -> ReleasePlan:
    if isinstance(method, ReleasePlan):
        return method
    own = list(schema.masks if masks is None else masks)
    if method == "most_precise":
        worst = plan_min_worst(schema, epsilon, own)
        if theta_fraction == 1:
            return worst  # the same sources, by definition of the threshold
        return plan_most_precise(schema, epsilon, theta_fraction * worst.worst_variance, own, weights)
    return {"direct_all": direct_all, "finest_only": finest_only, "min_worst": plan_min_worst, "weighted": plan_weighted}[method](schema, epsilon, own)


def publish(
    facts: DataFrame,
    schema: CubeSchema,
    epsilon: float,
    method: str | ReleasePlan,
    noise: Noise,
    masks: Iterable[int] | None = None,
    reconcile: str | None = None,
    model: str = ADD_REMOVE,
    ledger: BudgetLedger | None = None,
    rows_per_unit: int = 1,
    mechanism: str = "laplace",
    facts_id: str | None = None,
) -> Release:
    """Plan, spend, count, add noise, derive and, if asked, reconcile: 'l2', 'round' (each cell to an
    integer) or 'integers' (finest cells to integers, all else their totals). The budget is spent
    before the facts are touched; everything after the noisy sources is post-processing. Ledger and
    noise are bound to the plan, the facts and all else the sources depend on: the same release id
    for anything else is refused, and would draw other noise. facts_id: name and version of the
    facts; by default the files they are read from."""
    from privcube.operators import reconcile as R

    plan = plan_for(method, schema, epsilon, masks)
    factor = sensitivity(1, model) * rows_per_unit
    bound = binding(facts_id or facts, schema, plan.scales, plan.parents, epsilon, model, rows_per_unit, mechanism)
    (BudgetLedger(epsilon) if ledger is None else ledger).spend(noise.release, epsilon, bound)
    noisy = frozen(noisy_sources(exact_sources(facts, schema, plan.sources), plan, noise.bound_to(bound), factor, mechanism), "noisy-sources")
    if reconcile is None:
        out = derived(noisy, plan)
    elif reconcile not in ("l2", "round", "integers"):
        raise ValueError("reconcile is l2, round or integers")
    else:
        hat = R.reconcile_l2(noisy, plan)
        if reconcile == "integers":
            out = R.rounded_from_finest(hat, schema, plan.published)
        else:
            hat = hat.where(F.col("cuboid").isin(plan.published))
            out = R.rounded(hat) if reconcile == "round" else hat
    return Release(out, plan, manifest(plan, noise, model, rows_per_unit, reconcile) | {"mechanism": mechanism, "binding": bound})


def manifest(plan: ReleasePlan, noise: Noise, model: str = ADD_REMOVE, rows_per_unit: int = 1, reconcile: str | None = None) -> dict:
    """All that a reader of a release needs, and never the secret."""
    schema = [(x.name, x.expr, x.card) for x in plan.schema.dims]
    return {
        "release": noise.release, "noise": noise.mode, "epsilon": plan.epsilon, "neighbours": model, "rows_per_unit": rows_per_unit, "reconcile": reconcile,
        "scales": {str(m): s for m, s in sorted(plan.scales.items())}, "parents": {str(m): p for m, p in sorted(plan.parents.items())},
        "dimensions": [x.name for x in plan.schema.dims], "cards": list(plan.schema.cards), "data_dependent_domain": plan.schema.data_dependent_domain,
        "schema_sha256": hashlib.sha256(json.dumps(schema).encode()).hexdigest(),
    }


def prefix_chain(schema: CubeSchema, order: list[int] | None = None) -> list[int]:
    """Masks of a hierarchy: the first 0, 1, ... d dimensions of an order."""
    order = list(range(schema.d)) if order is None else order
    return [sum(1 << i for i in order[:k]) for k in range(schema.d + 1)]
