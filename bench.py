"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from privcube.functions.noise import Noise
from privcube.operators import reconcile as R
from privcube.operators import release as L
from privcube.operators.measures import StageTimer
from privcube.plans import release_plan as P
from privcube.sources.sinks import frozen
from privcube.sources.tables import CUBES
from privcube.workloads.catalog import QUERIES

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Keys of the catalogue that are timed as they are.
KEYS = ("exact_cube_li3", "exact_census8", "release_hybrid_ord4", "release_direct_all_ord4", "reconcile_l2_ord4", "reconcile_two_sources", "exp3_by_dimensionality", "stream_tumbling_noisy")


def census(spark: SparkSession, out: dict) -> None:
    """The eight-dimensional cube with the published cardinalities: all 256 cuboids, 8.2 million cells."""
    cube, noise = CUBES["census8"], Noise("bench", "census8")
    began = time.perf_counter()
    plan = P.plan_min_worst(cube.schema, 1.0)
    out["census8_plan_min_worst"] = time.perf_counter() - began
    theta = 0.5 * plan.worst_variance
    began = time.perf_counter()
    precise = P.plan_most_precise(cube.schema, 1.0, theta)
    out["census8_plan_most_precise"] = time.perf_counter() - began
    for name, p in (("min_worst", plan), ("most_precise", precise), ("finest_only", P.finest_only(cube.schema, 1.0))):
        began = time.perf_counter()
        noisy = frozen(L.noisy_sources(L.exact_sources(cube.facts(spark, SF), cube.schema, p.sources), p, noise), "bench")
        out[f"census8_{name}_sources"] = time.perf_counter() - began
        began = time.perf_counter()
        StageTimer.force(L.derived(noisy, p))
        out[f"census8_{name}_derive"] = time.perf_counter() - began
        if name != "finest_only":
            began = time.perf_counter()
            StageTimer.force(R.reconcile_l2(noisy, p))
            out[f"census8_{name}_reconcile"] = time.perf_counter() - began


def scaling(spark: SparkSession, out: dict) -> None:
    """Reconciliation time of the eight-dimensional cube by number of sources; with all 256 it is the baseline."""
    cube = CUBES["census8"]
    exact = frozen(L.exact_sources(cube.facts(spark, SF), cube.schema, cube.schema.masks), "bench")
    for s in (1, 8, 24, 64, 256):
        own = sorted(cube.schema.masks, key=lambda m: (-m.bit_count(), -m))[:s]
        p = P.equal_noise(cube.schema, own, 1.0)
        noisy = frozen(L.noisy_sources(exact.where(exact.cuboid.isin(p.sources)), p, Noise("bench", f"s{s}")), "bench")
        began = time.perf_counter()
        StageTimer.force(R.reconcile_l2(noisy, p))
        out[f"census8_reconcile_{s}_sources"] = time.perf_counter() - began


def contenders(spark: SparkSession, out: dict) -> None:
    """Noise and reconciliation of the two planners' releases against the baseline with every cuboid a source."""
    cube = CUBES["census8"]
    for name in ("direct_all", "min_worst", "most_precise"):
        p = L.plan_for(name, cube.schema, 1.0)
        began = time.perf_counter()
        noisy = frozen(L.noisy_sources(L.exact_sources(cube.facts(spark, SF), cube.schema, p.sources), p, Noise("bench", name)), "bench")
        StageTimer.force(R.reconcile_l2(noisy, p))
        out[f"census8_{name}_published_{len(p.sources)}_sources"] = time.perf_counter() - began


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", "16").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "12g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    out: dict[str, float] = {}
    QUERIES["scan_lineitem"](spark, SF).collect()  # start-up
    for k in KEYS:
        began = time.perf_counter()
        StageTimer.force(QUERIES[k](spark, SF))
        out[k] = time.perf_counter() - began
    scaling(spark, out)
    contenders(spark, out)
    census(spark, out)
    print(json.dumps({"metric": "total", "value": round(sum(out.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in out.items()}, "sf": os.path.basename(SF)}))


if __name__ == "__main__":
    main()
