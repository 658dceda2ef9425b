"""Behaviour that the experiments should show, on exact predictions and on measured errors."""

import numpy as np
from pyspark.sql import functions as F

from privcube.operators import dense
from privcube.operators import release as L
from privcube.plans import release_plan as P
from privcube.sources.tables import CUBES, prefix, uniform_schema
from privcube.workloads import catalog, experiments as E

CENSUS = CUBES["census8"].schema


def test_errors_fall_with_epsilon(spark, sf):
    rows = {(r.contender, r.parameter): r for r in catalog.QUERIES["exp1_epsilon"](spark, sf).collect()}
    for c in ("direct_all", "min_worst", "most_precise_c"):
        # one draw of a small cube each: neighbouring values of epsilon may change places, an eightfold one does not
        assert rows[c, 0.25].avg_error > 2 * rows[c, 2.0].avg_error


def test_threshold_sweep():
    worst = P.plan_min_worst(CENSUS, 1.0)
    precise = [P.plan_most_precise(CENSUS, 1.0, k / 10 * worst.worst_variance).precise(k / 10 * worst.worst_variance) for k in (1, 3, 5, 7, 9, 10)]
    assert precise == sorted(precise) and precise[-1] == 256


def test_rankings_by_dimensionality():
    """The finest-only baseline is worst for few dimensions; reconciliation helps most there."""
    by = lambda v: {k: max(x for m, x in v.items() if m.bit_count() == k) for k in range(9)}
    plans = {n: L.plan_for(n, CENSUS, 1.0) for n in E.METHODS}
    raw = {n: by({m: p.variance(m) for m in p.published}) for n, p in plans.items()}
    assert all(raw["finest_only"][k] > max(raw["min_worst"][k], raw["direct_all"][k]) for k in (0, 1, 2))
    hat = by(P.predicted_variance_l2(plans["min_worst"]))
    assert all(hat[k] <= raw["min_worst"][k] for k in range(9))


def test_cardinality_sweep():
    """The finest-only baseline gets worse quickly; the all-sources one hardly moves."""
    finest = [P.finest_only(uniform_schema(k), 1.0).mean_variance for k in (2, 4, 7, 10)]
    every = {P.direct_all(uniform_schema(k), 1.0).worst_variance for k in (2, 4, 7, 10)}
    assert finest == sorted(finest) and finest[-1] > 1000 * finest[0] and len(every) == 1


def test_measured_errors_follow_the_predictions():
    """One release of the eight-dimensional cube with no rows: errors do not depend on rows."""
    r, p = np.random.default_rng(3), L.plan_for("min_worst", CENSUS, 1.0)
    y = {c: r.laplace(scale=len(p.sources), size=CENSUS.cell_count(c)) for c in p.sources}
    hat = dense.reconcile_tensor(y, p)
    error = {m: np.abs(v).mean() for m, v in hat.items()}
    assert 45 < np.mean(list(error.values())) < 70
    predicted = P.predicted_variance_l2(p)
    fine = [m for m in hat if len(hat[m]) > 2000]
    ratio = [error[m] / np.sqrt(2 * predicted[m] / np.pi) for m in fine]
    assert 0.8 < np.median(ratio) < 1.2


def test_row_counts_do_not_matter(spark):
    a, b = (catalog.QUERIES["row_count_invariance"](spark, f"/root/testdata/{s}").orderBy("contender").collect() for s in ("sf0.001", "sf0.01"))
    assert [r.avg_error for r in a] == [r.avg_error for r in b]
    assert all(x.relative > y.relative for x, y in zip(a, b, strict=True))


def test_uniform_source(spark):
    from privcube.sources import uniform

    uniform.register(spark)
    read = lambda n: sorted(map(tuple, spark.read.format("uniform_cube").options(rows="5000", cards="3,5", seed="2", partitions=str(n)).load().collect()))
    assert read(1) == read(7) and len(read(1)) == 5000
    n = spark.createDataFrame(read(1), "x0 int, x1 int").groupBy("x0", "x1").count().agg(F.min("count"), F.max("count")).first()
    assert 200 < n[0] and n[1] < 470


def test_sweeps_against_components():
    r = np.random.default_rng(5)
    schema = prefix(CUBES["census8"], 5).schema
    for name in ("direct_all", "min_worst", "most_precise", "weighted"):
        p = L.plan_for(name, schema, 1.0)
        y = {c: r.laplace(scale=p.scales[c], size=schema.cell_count(c)) for c in p.sources}
        for weighted in (False, True):
            want = dense.reconcile_tensor(y, p, weighted)
            shaped = {c: v.reshape([schema.cards[i] if c >> i & 1 else 1 for i in range(schema.d)]).copy() for c, v in y.items()}
            got = dense.reconcile_sweeps(shaped, p, weighted)
            assert set(got) == set(want) and all(np.allclose(got[m].ravel(), want[m]) for m in want)


def test_errors_of_whole_cubes(spark, sf):
    """All seven contenders on the eight-dimensional cube; errors follow the predictions, reconciled or not."""
    facts = CUBES["census8"].facts(spark, sf)
    entries = {n: (p, again, f"t-{n.removesuffix('_c')}") for n, (p, again) in E.contenders(CENSUS, 1.0).items()}
    rows = E.measured_whole(spark, facts, CENSUS, entries).collect()
    assert len(rows) == 7 * 256 and len({r.contender for r in rows}) == 7
    for n, (p, again, _) in entries.items():
        own = {r.cuboid: r.cuboid_error for r in rows if r.contender == n}
        var = P.predicted_variance_l2(p) if again else {m: p.variance(m) for m in p.published}
        ratio = [own[m] / np.sqrt(2 * var[m] / np.pi) for m in own if CENSUS.cell_count(m) > 2000]
        assert 0.65 < np.median(ratio) < 1.25, n


def test_no_contender_is_missing(spark, sf):
    got = catalog.QUERIES["exp5_cardinality"](spark, sf).collect()
    assert len(got) == 7 * 9 and all(r.max_error > 0 for r in got)


def test_reductions_and_ratios_of_the_whole_cube(spark, sf):
    """Reconciliation lowers every contender's average error by a third or more in most cases, and the
    planners, reconciled, are far below either form of the all-sources baseline."""
    cut = {(r.contender, r.parameter): r for r in catalog.QUERIES["error_reduction_census8"](spark, sf).collect()}
    assert len(cut) == 3 * 4 and all(0.2 < r.avg_reduction < 0.8 for r in cut.values())
    ratio = {(r.contender, r.parameter, r.baseline): r for r in catalog.QUERIES["error_ratios_census8"](spark, sf).collect()}
    for e in (0.25, 0.5, 1.0, 2.0):
        for c in ("min_worst_c", "most_precise_c"):
            assert 0.03 < ratio[c, e, "direct_all"].avg_ratio < 0.4 and 0.1 < ratio[c, e, "direct_all_c"].avg_ratio < 0.6


def test_the_cost_does_not_grow_with_the_sources():
    from privcube.operators import measures as M

    few, many = (M.cells_moved(P.equal_noise(CENSUS, sorted(CENSUS.masks, key=lambda m: (-m.bit_count(), -m))[:s], 1.0)) for s in (1, 256))
    assert few["reconcile"] == many["reconcile"] == 3 * CENSUS.n_cells


def test_publishing_counts_each_cube_once(spark, sf, monkeypatch):
    """A count of the facts by cube, all seven contenders planned and published from it."""
    from privcube.operators import cells as C

    counted, finest = [], C.exact_finest
    monkeypatch.setattr(C, "exact_finest", lambda facts, schema, *more: counted.append(schema.d) or finest(facts, schema, *more))
    monkeypatch.setattr(E, "PUBLISHED_DIMENSIONS", (5, 6))
    got = catalog.QUERIES["exp6_publishing"](spark, sf).collect()
    assert counted == [5, 6] and len(got) == 2 * (4 + 7)
    assert {(r.contender, r.d) for r in got if r.stage == "publishing" and r.seconds > 0} == {(n, d) for d in (5, 6) for n in E.contenders(CENSUS, 1.0)}


def test_planner_runs_the_cover_once_by_threshold(monkeypatch):
    runs, greedy = [], P._Cover.greedy
    monkeypatch.setattr(P._Cover, "greedy", lambda self, limit, picks: runs.append(limit) or greedy(self, limit, picks))
    for schema in (CENSUS, prefix(CUBES["census10"], 9).schema, uniform_schema(3)):
        runs.clear()
        p = P.plan_min_worst(schema, 1.0)
        assert len(runs) == len(set(runs)) == len(P._Cover(schema, schema.masks).thresholds())
        assert all(p.variance(m) == min(schema.fan_in(m, s) * 2 * p.scales[s] ** 2 for s in p.sources if m & ~s == 0) for m in p.published)


def test_threads_change_no_error():
    schema = prefix(CUBES["census8"], 5).schema
    fine = np.random.default_rng(2).poisson(1.0, schema.cell_count(schema.finest)).astype(float)
    for name, (p, again) in E.contenders(schema, 1.0).items():
        kept = fine.copy()
        one, two = (dense.release_errors(fine, p, again, E.noise("threads"), n) for n in (1, 3))
        assert one == two and set(one) == set(p.published) and (fine == kept).all(), name
