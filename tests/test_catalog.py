"""Every query that has reference SQL, against it, on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from privcube.sources.tables import TABLES
from privcube.workloads import catalog

SF = "/root/testdata/sf0.001"
SLOW = {"exp1_epsilon", "exp2_threshold_errors", "error_delta", "error_reduction", "exact_census10"}


@pytest.fixture(scope="module")
def reference():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def listed(rows):
    return sorted(tuple(repr(x + 0.0) if isinstance(x, float) else str(x) for x in r) for r in rows)


@pytest.mark.parametrize("name", sorted(set(catalog.ORACLES) - SLOW))
def test_query(spark, reference, name):
    got = catalog.QUERIES[name](spark, SF)
    columns = sorted(got.columns)
    want = reference.execute(catalog.ORACLES[name])
    names = [c[0] for c in want.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    assert listed(map(tuple, got.select(*columns).collect())) == listed(tuple(r[i] for i in at) for r in want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 96
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_streams_and_online(spark):
    for name in ("exp2_threshold", "reconcile_l1_toy", "baseline_linf_all"):
        assert catalog.QUERIES[name](spark, SF).count() > 0


def test_streams_go_on_after_a_restart(spark, tmp_path):
    """A second run over a stream's folder spends nothing, decides nothing anew and returns the same."""
    from privcube.functions.noise import Noise
    from privcube.operators.budget import ReleaseReused
    from privcube.streaming import windows as SW
    from privcube.workloads.core import LI3

    rows = lambda d: sorted(map(tuple, d.collect()))
    for run in (
        lambda n, p: SW.tumbling_released(spark, SF, n, path=f"file://{tmp_path}/{p}"),
        lambda n, p: SW.sliding_released(spark, SF, n, path=f"file://{tmp_path}/{p}"),
        lambda n, p: SW.streamed_requests(spark, SF, LI3.schema, n, path=f"file://{tmp_path}/{p}"),
    ):
        name = f"s{id(run)}"
        one = rows(run(Noise("s", name), name))
        assert one and rows(run(Noise("s", name), name)) == one
    with pytest.raises(ReleaseReused):
        SW.tumbling_released(spark, SF, Noise("s", "x"), path=f"file://{tmp_path}/x")
        SW.sliding_released(spark, SF, Noise("s", "x"), path=f"file://{tmp_path}/x")


def test_two_sources_where_a_cell_is_halfway(spark):
    """At sf0.01 a cell is 202.3885 and goes the reference's way."""
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '/root/testdata/sf0.01/{t}.parquet'")
    got = catalog.QUERIES["reconcile_two_sources"](spark, "/root/testdata/sf0.01").select("cuboid", "cell", "reconciled").collect()
    assert listed(map(tuple, got)) == listed(con.execute(f"select cuboid, cell, reconciled from ({catalog.ORACLES['reconcile_two_sources']})").fetchall())
