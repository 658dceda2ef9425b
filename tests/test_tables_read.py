"""Queries whose work is on small lattices and cells: Spark's tasks read a given table for them."""

import time

import pytest

from privcube.operators import cells as C
from privcube.plans.schema import CubeSchema, Dimension
from privcube.workloads import catalog


def bytes_read(spark) -> int:
    time.sleep(0.5)  # figures of tasks arrive behind them
    sc = spark.sparkContext
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return sum(stages.apply(i).inputBytes() for i in range(stages.size()))


@pytest.mark.parametrize("name", [
    "approx_ratio_3d",
    "cube_lookup_age_salary",
    "coverage_join",
    "coverage_bitset",
    "coarser_cells_toy",
    "cell_counts",
    "budget_running",
    "budget_ledger",
    "baseline_workload_matrix",
    "baseline_linf_all",
    "base_cells_toy",
    "attack_remaining_count",
])
def test_query_reads_a_table(spark, sf, name):
    before = bytes_read(spark)
    assert catalog.QUERIES[name](spark, sf).collect()
    assert bytes_read(spark) > before


def test_observed_domains(spark):
    schema = CubeSchema((Dimension("a", "a", ("x", "y", "z")), Dimension("b", "b", integers=(1, 4), nulls="member"), Dimension("c", "c", integers=(0, 2))))
    own = C.observed(spark.createDataFrame([("z", 3, 1), ("x", None, 1), ("w", 9, 5), (None, 3, 1)], "a string, b int, c int"), schema)
    assert own.cards == (2, 2, 1) and [x.members for x in own.dims] == [["x", "z"], [3, None], [1]] and own.data_dependent_domain
