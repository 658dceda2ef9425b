import numpy as np
import pytest
from pyspark.sql import functions as F

from privcube.functions.noise import Noise
from privcube.operators import budget, cells as C, dense, measures as M, online as O, reconcile as R, reconcile_lp as LP, release as L
from privcube.plans import release_plan as P
from privcube.plans.schema import CubeSchema, Dimension, code
from privcube.sources import tables as T

NOISE = Noise("s", "test")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_worked_cube(spark):
    cube = C.exact_cube(T.toy_facts(spark), T.TOY)
    by = {(r.cuboid, r.cell): r.cnt for r in cube.collect()}
    assert [by.get((code("001"), k), 0) for k in range(5)] == [0, 3, 3, 0, 2]
    assert by[code("011"), T.TOY.cell_of(code("011"), (2, 1))] == 3 and by[code("111"), T.TOY.cell_of(7, (1, 2, 1))] == 2
    assert C.densified(cube, T.TOY, T.TOY.masks, "cnt").count() == 144
    assert by[0, 0] == 8


@pytest.mark.parametrize("strategy", ["cube", "grouping_sets", "per_mask"])
def test_strategies_agree(spark, sf, strategy):
    cube = T.CUBES["li3"]
    facts = cube.facts(spark, sf)
    assert rows(C.exact_cube(facts, cube.schema, strategy=strategy)) == rows(C.exact_cube(facts, cube.schema))


def test_levels_equal_direct(spark, sf):
    cube = T.CUBES["ord4"]
    p = P.plan_min_worst(cube.schema, 1.0)
    exact = L.exact_sources(cube.facts(spark, sf), cube.schema, p.sources)
    assert rows(C.roll_up(exact, cube.schema, p.parents)) == rows(C.roll_up(exact, cube.schema, p.parents, "levels"))


def test_domains(spark):
    s = CubeSchema((Dimension("a", "a", values=("x", "y"), nulls="member"), Dimension("b", "b", integers=(1, 2))))
    f = spark.createDataFrame([("x", 1), (None, 2), ("z", 1), ("y", 5), ("y", None), ("y", 2)], "a string, b int")
    assert rows(C.exact_cuboid(f, s, 3)) == [(3, 0, 1), (3, 3, 1), (3, 5, 1)]
    assert tuple(s.violations(f).first()) == (1, 2)
    assert rows(s.decode(C.exact_cuboid(f, s, 3)).select("a", "b", "cnt").na.fill("-")) == [("-", "2", 1), ("x", "1", 1), ("y", "2", 1)]
    assert C.exact_cube(f.limit(0), s).count() == 0
    assert {v for _, _, v in rows(L.exact_sources(f.limit(0), s, [3]))} == {0}


def test_noise_does_not_redraw(spark, sf):
    cube = T.CUBES["li3"]
    p = P.equal_noise(cube.schema, [7, 3], 1.0)
    a = L.released(cube.facts(spark, sf), p, NOISE)
    assert rows(a) == rows(L.released(cube.facts(spark, sf).repartition(7), p, NOISE, freeze=False))
    assert rows(a) != rows(L.released(cube.facts(spark, sf), p, Noise("other", "test")))
    plan = L.noisy_sources(L.exact_sources(cube.facts(spark, sf), cube.schema, [7]), P.finest_only(cube.schema, 1.0), Noise("hush-hush", "r"))
    assert "hush-hush" not in plan._jdf.queryExecution().toString() and "hush-hush" not in repr(Noise("hush-hush", "r"))


def test_special_cases(spark, sf):
    cube = T.CUBES["li3"]
    facts = cube.facts(spark, sf)
    assert rows(L.released(facts, P.direct_all(cube.schema, 1.0), NOISE)) == rows(L.released(facts, P.equal_noise(cube.schema, range(8), 1.0), NOISE))
    assert rows(L.released(facts, P.finest_only(cube.schema, 1.0), NOISE)) == rows(L.released(facts, P.equal_noise(cube.schema, [7], 1.0), NOISE))


def test_neighbours_change_one_cell_of_each_source(spark):
    facts = T.toy_facts(spark)
    more = facts.unionByName(spark.createDataFrame([("F", "60+", "0-10k")], facts.schema))
    a, b = (L.exact_sources(f, T.TOY, [7, 5, 1]).withColumnRenamed("value", n) for f, n in ((facts, "x"), (more, "y")))
    d = a.join(b, ["cuboid", "cell"]).where("x != y").select("cuboid", F.expr("y - x").alias("d"))
    assert rows(d) == [(1, 1), (5, 1), (7, 1)]


@pytest.mark.parametrize("sources,weighted", [([7, 3, 5, 1], False), ([7, 5], True), ([3, 5, 6], False), (list(range(8)), False)])
def test_reconciliation_forms_agree(spark, sources, weighted):
    from privcube.plans.lattice import derivable

    scales = {s: 1.0 + s for s in sources}
    p = P.with_scales(T.TOY, scales, 1.0, derivable(sources))
    noisy = L.frozen(L.noisy_sources(L.exact_sources(T.toy_facts(spark), T.TOY, sources), p, NOISE), "n")
    y = dense.arrays(((r.cuboid, r.cell, r.value) for r in noisy.collect()), T.TOY)
    want = dense.reconcile_dense(y, p, weighted)
    for got in (R.reconcile_l2(noisy, p, weighted), R.reconcile_l2(noisy, p, weighted, "levels"), dense.reconcile_in_one_task(noisy, p, weighted)):
        a = dense.arrays(((r.cuboid, r.cell, r.value) for r in got.collect()), T.TOY)
        assert set(a) == set(want) and max(np.abs(a[m] - want[m]).max() for m in a) < 1e-8
    hat = R.reconcile_l2(noisy, p, weighted)
    assert hat.count() == sum(map(T.TOY.cell_count, derivable(sources)))
    assert R.consistency_gap(hat, T.TOY).agg(F.max("max_gap")).first()[0] < 1e-8
    again = R.reconcile_l2(hat.where(F.col("cuboid").isin(sources)), p, weighted).withColumnRenamed("value", "v2")
    assert hat.join(again, ["cuboid", "cell"]).agg(F.max(F.abs(F.col("value") - F.col("v2")))).first()[0] < 1e-8


def test_predicted_variance_matches_dense_covariance():
    p = P.equal_noise(T.TOY, [7, 5], 1.0)
    hat = P.predicted_variance_l2(p)
    assert [round(hat[m], 3) for m in (7, 5, 6, 4, 3, 1, 2, 0)] == [7, 7, 14, 14, 35, 35, 70, 70]
    a = dense.design(T.TOY, p.sources)
    inv = np.linalg.pinv(a.T @ a) * 8
    w = dense.design(T.TOY, [3])
    assert np.allclose(np.einsum("ij,jk,ik->i", w, inv, w), hat[3])


@pytest.mark.parametrize("norm", ["linf", "l1"])
def test_linear_programs_close_their_gap(norm):
    r = np.random.default_rng(5)
    p = P.equal_noise(T.TOY, [7, 3, 5, 1], 1.0)
    y = {c: r.laplace(size=T.TOY.cell_count(c)) for c in p.sources}
    s = LP.reconcile_norm(y, p, norm)
    assert s.gap < 1e-3 * max(1, s.objective)
    flat = np.concatenate([s.cells[c] - y[c] for c in p.sources])
    l2 = dense.reconcile_dense(y, p)
    other = np.concatenate([l2[c] - y[c] for c in p.sources])
    size = (lambda v: np.abs(v).max()) if norm == "linf" else (lambda v: np.abs(v).sum())
    assert size(flat) <= size(other) + 1e-9
    x = s.cells[7]
    assert np.allclose(dense.design(T.TOY, [0]) @ x, s.cells[0])


def test_bounds_hold():
    r = np.random.default_rng(7)
    p = P.equal_noise(T.TOY, [7, 5], 1.0)
    n = 70 + 10
    bound, delta = M.bound_linf(n, 2, 1.0, 2 * np.log(n / 0.2))
    assert delta == pytest.approx(0.2)
    over = 0
    for _ in range(30):
        y = {c: r.laplace(scale=2.0, size=T.TOY.cell_count(c)) for c in p.sources}
        s = LP.reconcile_norm(y, p, "linf", rounds=60)
        over += sum(np.abs(s.cells[c]).sum() for c in p.sources) > bound
    assert over / 30 <= 0.2
    with pytest.raises(ValueError):
        M.bound_l1(10, 2, 1.0, 1.5)


def test_sum_of_ones_is_count(spark):
    p = P.equal_noise(T.TOY, [7], 1.0)
    facts = T.toy_facts(spark)
    one = L.release_sum(facts.withColumn("v", F.lit(1.0)), p, NOISE, "v", 0.0, 1.0)
    assert rows(one) == rows(L.released(facts, p, NOISE))
    assert L.sum_sensitivity(-3, 2) == 3 and L.sum_sensitivity(0, 5) == 5
    clip = L.released(facts.withColumn("v", F.lit(-99.0)), p, NOISE, f"cast(round({L.clipped('v', -2, 2)}, 6) as decimal(28,6))", 2.0)
    assert clip.count() == 144


def test_budget_and_online(spark):
    ledger = budget.BudgetLedger(1.0)
    ledger.spend("a", 0.6)
    ledger.spend("a", 0.6)
    with pytest.raises(budget.BudgetExhausted):
        ledger.spend("b", 0.5)
    assert ledger.remaining == pytest.approx(0.4)
    session = O.OnlineCubeSession(T.toy_facts(spark), T.TOY, 1.0, O.fixed_share(2), NOISE)
    acts = [session.ask(code(m)) for m in ("110", "100", "110", "001", "010", "011")]
    assert [a.action for a in acts] == ["fresh", "derived", "held", "fresh", "derived", "refused"]
    assert acts[1].variance == 7 * 8 and session.decisions.ledger.remaining == pytest.approx(0)
    total = acts[0].cells.agg(F.sum("value")).first()[0]
    assert acts[1].cells.agg(F.sum("value")).first()[0] == total
    fresh = O.OnlineDecisions(T.TOY, 1.0, O.threshold(50, 4))
    assert [fresh.decide(m)[0] for m in (7, 1, 6, 1)] == ["fresh", "fresh", "fresh" if 2 * 16 * 2 > 50 else "derived", "held"]


def test_publish(spark, sf):
    cube, ledger = T.CUBES["li3"], budget.BudgetLedger(1.0)
    r = L.publish(cube.facts(spark, sf), cube.schema, 1.0, "min_worst", NOISE, reconcile="l2", ledger=ledger)
    assert r.cells.select("cuboid").distinct().count() == 8 and ledger.remaining == 0
    assert "s" != r.manifest["release"] and NOISE.secret not in r.manifest.values()
    with pytest.raises(budget.BudgetExhausted):
        L.publish(cube.facts(spark, sf), cube.schema, 1.0, "min_worst", Noise("s", "again"), ledger=ledger)


def test_two_epsilons_do_not_give_the_exact_counts(spark, sf):
    """The same secret and release id at two scales: the draws are independent, so no combination cancels them."""
    cube = T.CUBES["li3"]
    exact = L.exact_sources(cube.facts(spark, sf), cube.schema, [7])
    x, y = (L.noisy_sources(exact, P.finest_only(cube.schema, e), NOISE).withColumnRenamed("value", n) for e, n in ((1.0, "x"), (0.5, "y")))
    off = exact.join(x, ["cuboid", "cell"]).join(y, ["cuboid", "cell"]).agg(F.min(F.abs(2 * F.col("x") - F.col("y") - F.col("value"))), F.avg(F.abs(2 * F.col("x") - F.col("y") - F.col("value")))).first()
    assert off[0] > 1e-5 and off[1] > 1


def test_a_release_id_is_bound(spark, sf):
    cube = T.CUBES["li3"]
    facts, ledger = cube.facts(spark, sf), budget.BudgetLedger(10.0)
    one = L.publish(facts, cube.schema, 1.0, "finest_only", NOISE, ledger=ledger)
    again = L.publish(cube.facts(spark, sf), cube.schema, 1.0, "finest_only", NOISE, ledger=ledger)
    assert rows(one.cells) == rows(again.cells) and ledger.spent == 1.0
    for more in ({"epsilon": 0.5}, {"method": "direct_all"}, {"model": budget.REPLACE}, {"rows_per_unit": 2}, {"mechanism": "geometric"}, {"facts": facts.where("l_linenumber > 1")}):
        own = {"facts": facts, "schema": cube.schema, "epsilon": 1.0, "method": "finest_only", "noise": NOISE, "ledger": ledger} | more
        with pytest.raises(budget.ReleaseReused):
            L.publish(**own)
    # without a ledger the draws differ all the same
    fewer = L.publish(facts.where("l_linenumber > 1"), cube.schema, 1.0, "finest_only", NOISE)
    exact = lambda f: L.exact_sources(f, cube.schema, [7])
    noise_of = lambda r, f: r.cells.where("cuboid = 7").join(exact(f).withColumnRenamed("value", "x"), ["cuboid", "cell"]).select("cell", F.expr("value - x"))
    assert not set(rows(noise_of(one, facts))) & set(rows(noise_of(fewer, facts.where("l_linenumber > 1"))))


def test_release_names_are_only_names(spark, sf):
    cube, p = T.CUBES["li3"], P.finest_only(T.CUBES["li3"].schema, 1.0)
    exact = L.exact_sources(cube.facts(spark, sf), cube.schema, [7])
    got = [rows(L.noisy_sources(exact, p, Noise("s", n))) for n in ("it's", "a|7", "a", "a'||'b", "a#b")]
    assert len({str(g) for g in got}) == 5
    assert Noise("s", "a", binding="b").label != Noise("s", "a#b").label


def test_the_durable_ledger_outlives_the_session(spark, tmp_path):
    path = f"file://{tmp_path}/ledger"
    one = budget.DurableLedger(spark, path, 1.0)
    one.spend("a", 0.5, "x")
    two = budget.DurableLedger(spark, path, 1.0)
    assert two.remaining == 0.5
    two.spend("b", 0.25)
    one.spend("a", 0.5, "x")
    with pytest.raises(budget.BudgetExhausted):
        one.spend("c", 0.5)  # it sees what the other one spent
    with pytest.raises(budget.ReleaseReused):
        one.spend("b", 0.25, "another")
    with pytest.raises(ValueError):
        budget.DurableLedger(spark, path, 2.0)
    assert rows(one.table(spark)) == [(1, "a", 0.5, 0.5), (2, "b", 0.25, 0.25)]
    # a step that another writer took meanwhile is not overwritten
    assert not one._put("step-00000002", {"release": "z", "epsilon": 0.1, "digest": ""}) and budget.DurableLedger(spark, path, 1.0).entries[1][0] == "b"


def test_geometric_and_integers(spark, sf):
    cube = T.CUBES["li3"]
    r = L.publish(cube.facts(spark, sf), cube.schema, 1.0, "min_worst", NOISE, mechanism="geometric", reconcile="integers")
    assert all(v == int(v) for _, _, v in rows(r.cells)) and R.consistency_gap(r.cells, cube.schema).agg(F.max("max_gap")).first()[0] == 0
    raw = L.publish(cube.facts(spark, sf), cube.schema, 1.0, "min_worst", NOISE, mechanism="geometric")
    assert all(v == int(v) for _, _, v in rows(raw.cells))


def test_online_state_survives_a_restart(spark, sf, tmp_path):
    cube, path = T.CUBES["li3"], f"file://{tmp_path}/online"
    make = lambda: O.OnlineCubeSession(cube.facts(spark, sf), cube.schema, 1.0, O.fixed_share(2), NOISE, path)
    one = make()
    first = {m: rows(one.ask(m).cells) for m in (3, 1)}
    two = make()
    again = [two.ask(m) for m in (3, 1, 7, 4)]
    assert [a.action for a in again] == ["held", "held", "fresh", "derived"] and {m: rows(a.cells) for m, a in zip((3, 1), again, strict=False)} == first
    three = make()
    assert three.decisions.ledger.remaining == pytest.approx(0) and three.decisions.scales == {3: 2.0, 7: 2.0}
    with pytest.raises(budget.ReleaseReused):
        O.OnlineCubeSession(cube.facts(spark, sf).where("l_linenumber = 1"), cube.schema, 1.0, O.fixed_share(2), NOISE, path)


@pytest.mark.parametrize("most", [2, 9, 40, 1 << 16])
def test_blocks_of_any_size(spark, sf, monkeypatch, most):
    """Sweeps in one, two or more groups, and blocks in small steps, give the dense result."""
    from privcube.operators import blocks
    from privcube.plans.lattice import derivable

    monkeypatch.setattr(blocks, "groups", lambda cards, n=most, own=blocks.groups: own(cards, n))
    monkeypatch.setattr(blocks, "STEP_CELLS", 50)
    cube = T.CUBES["ord4"]
    p = P.with_scales(cube.schema, {7: 2.0, 11: 3.0, 8: 1.0}, 1.0, drop=True)
    noisy = L.frozen(L.noisy_sources(L.exact_sources(cube.facts(spark, sf), cube.schema, p.sources), p, NOISE), "n")
    y = dense.arrays(((r.cuboid, r.cell, r.value) for r in noisy.collect()), cube.schema)
    want = dense.reconcile_tensor(y, p, True)
    got = dense.arrays(((r.cuboid, r.cell, r.value) for r in R.reconcile_l2(noisy, p, True).collect()), cube.schema)
    assert set(got) == set(want) == set(derivable(p.sources)) and all(np.allclose(got[m], want[m]) for m in want)
    assert blocks.consistent(noisy.limit(0), cube.schema, {7: 1.0}).count() == 0


def test_mean_of_all_sources(spark, sf):
    cube = T.CUBES["ord4"]
    p = P.with_scales(cube.schema, {15: 2.0, 7: 3.0, 3: 1.0}, 1.0)
    noisy = L.frozen(L.noisy_sources(L.exact_sources(cube.facts(spark, sf), cube.schema, p.sources), p, NOISE), "n")
    got = {(r.cuboid, r.cell): (r.value, r.variance) for r in L.weighted_mean(noisy, p).collect()}
    parts = [(c, m) for c in p.sources for m in p.published if m & ~c == 0]
    each = C.roll_ups(noisy, cube.schema, parts).collect()
    for key, (value, variance) in got.items():
        own = [(float(r.value), cube.schema.fan_in(r.cuboid, r.frm) * 2 * p.scales[r.frm] ** 2) for r in each if (r.cuboid, r.cell) == key]
        assert value == pytest.approx(sum(x / v for x, v in own) / sum(1 / v for _, v in own)) and variance == pytest.approx(1 / sum(1 / v for _, v in own))
