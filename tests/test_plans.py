import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from privcube.operators.release import plan_for
from privcube.plans import release_plan as P
from privcube.plans.lattice import derivable, fan_in_matrix
from privcube.plans.schema import CubeSchema, Dimension, code, shown
from privcube.sources.tables import CUBES, TOY


def cube(*cards):
    return CubeSchema(tuple(Dimension(f"x{i}", f"x{i}", integers=(0, c)) for i, c in enumerate(cards)))


def named(plan):
    return {shown(m, plan.schema.d) for m in plan.sources}


def test_worked_example():
    assert TOY.fan_in(code("011"), code("111")) == 2 and TOY.fan_in(code("001"), code("111")) == 14
    assert TOY.fan_in(0, code("100")) == 2 and TOY.fan_in(0, code("110")) == 14 and TOY.fan_in(code("110"), code("101")) == float("inf")
    assert P.direct_all(TOY, 1).worst_variance == 128
    base = P.finest_only(TOY, 1)
    assert base.variance(code("100")) == 70 and base.variance(0) == 140
    four = P.equal_noise(TOY, [code(x) for x in ("111", "110", "101", "100")], 1)
    assert four.variance(code("100")) == 32 and four.variance(0) == 64 and four.parents[0] == code("100")
    chosen, covered = P._Cover(TOY, TOY.masks).greedy(80 / 8, 2)
    assert chosen == [code("111"), code("101")] and covered.all()


@pytest.mark.parametrize("method", ["levels", "bisect"])
def test_min_worst_example(method):
    p = P.plan_min_worst(TOY, 1, method=method)
    assert p.worst_variance == 64 and named(p) == {"111", "110", "101", "100"}
    assert P.plan_min_worst(TOY, 0.5, method=method).worst_variance == 256


def test_most_precise_example():
    p = P.plan_most_precise(TOY, 1, 40)
    assert named(p) == {"111", "101"} and p.precise(40) == 6


def test_golden_values():
    census = CUBES["census8"].schema
    p = P.plan_min_worst(census, 1)
    assert (p.worst_variance, len(p.sources), p.mean_variance) == (32256, 24, 10692)
    for f, precise, n in ((0.1, 137, 3), (0.5, 221, 15), (0.9, 249, 20), (1.0, 256, 24)):
        q = P.plan_most_precise(census, 1, f * 32256)
        assert (q.precise(f * 32256), len(q.sources)) == (precise, n)
    assert plan_for("most_precise", census, 1, theta_fraction=1).scales == p.scales
    assert P.plan_min_worst(CUBES["mixed8"].schema, 1).worst_variance == 23040
    assert P.plan_min_worst(cube(*[2] * 7), 1).worst_variance == 256 and P.plan_min_worst(cube(*[10] * 7), 1).worst_variance == 23120
    assert P.plan_min_worst(CUBES["li3"].schema, 1).worst_variance == 48
    assert P.predicted_variance_l2(P.direct_all(TOY, 1)) == pytest.approx(dict.fromkeys(range(8), 62.2222), abs=1e-3)


def test_predictions_of_the_experiments():
    census = CUBES["census8"].schema
    worst, precise = P.plan_min_worst(census, 1), plan_for("most_precise", census, 1)
    hat = P.predicted_variance_l2(worst)
    assert max(hat.values()) == pytest.approx(20198.7, rel=1e-3) and sum(hat.values()) / 256 == pytest.approx(5669.5, rel=1e-3)
    hat2 = P.predicted_variance_l2(precise)
    assert max(hat2.values()) == pytest.approx(43284, rel=1e-3)
    # which contender wins
    assert P.finest_only(census, 1).worst_variance > P.direct_all(census, 1).worst_variance > precise.worst_variance > worst.worst_variance
    assert P.direct_all(census, 1).mean_variance > P.finest_only(census, 1).mean_variance > worst.mean_variance > precise.mean_variance


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 9), min_size=1, max_size=3))
def test_plans_against_brute_force(cards):
    s = cube(*cards)
    best = P.plan_brute_force(s, 1.0)
    for p in (P.plan_min_worst(s, 1.0), P.plan_min_worst(s, 1.0, method="bisect"), P.plan_weighted(s, 1.0)):
        assert set(p.parents) == set(s.masks) and p.spent() == pytest.approx(1.0)
    p = P.plan_min_worst(s, 1.0)
    import math

    assert best.worst_variance <= p.worst_variance <= best.worst_variance * (math.log(1 << s.d) + 1) ** 2 + 1e-9
    assert p.worst_variance <= min(P.direct_all(s, 1.0).worst_variance, P.finest_only(s, 1.0).worst_variance)
    assert P.plan_weighted(s, 1.0).worst_variance <= p.worst_variance * (1 + 1e-9)
    for theta in (10.0, 40.0):
        q, b = P.plan_most_precise(s, 1.0, theta), P.plan_brute_force(s, 1.0, theta=theta)
        assert q.precise(theta) >= (1 - 1 / math.e) * b.precise(theta) - 1e-9
    hat = P.predicted_variance_l2(p)
    assert all(hat[m] <= p.variance(m) * (1 + 1e-9) for m in s.masks)


def test_unequal_noise_golden():
    p = P.plan_weighted(TOY, 1)
    assert named(p) == {"100", "111"} and p.worst_variance == pytest.approx(53.166, abs=1e-3)
    assert p.scales[1] == pytest.approx(3.6458, abs=1e-4) and p.scales[7] == pytest.approx(1.3780, abs=1e-4)


def test_publication_lists():
    own = [code("110"), code("100")]
    p = P.plan_min_worst(TOY, 1, own + own)
    assert p.published == sorted(own) and p.spent() == pytest.approx(1)
    with pytest.raises(P.NotDerivable):
        P.equal_noise(TOY, [code("110")], 1, [code("001")])
    assert P.equal_noise(TOY, [code("110")], 1, TOY.masks, drop=True).published == derivable([code("110")])
    assert P.plan_most_precise(TOY, 1, 2.0, ensure="append").published == TOY.masks
    assert P.plan_most_precise(TOY, 1, 40, ensure="reserve").precise(40) <= 6


def test_schema_edges():
    with pytest.raises(ValueError):
        Dimension("x", "x")
    with pytest.raises(ValueError):
        Dimension("x", "x", values=("a", "a"))
    one = cube(1)
    assert P.plan_min_worst(one, 1.0).worst_variance == 2 and one.fan_in(0, 1) == 1
    for m, p in itertools.product(range(8), repeat=2):
        assert fan_in_matrix(TOY, TOY.masks)[p, m] == TOY.fan_in(m, p)
