"""Release plans: which cuboids are sources of noise, and which source answers each published cuboid.

Planning reads metadata only. Ties: a greedy step prefers the larger gain, then more dimensions,
then the larger mask; a cuboid is read from the source of least variance, then the smaller mask.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property
from math import sqrt

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from privcube.plans.lattice import derivable, fan_in_matrix
from privcube.plans.schema import CubeSchema


class NotDerivable(ValueError):
    """A published cuboid that no source can answer."""


@dataclass(frozen=True)
class ReleasePlan:
    schema: CubeSchema
    epsilon: float
    #: Laplace scale of each source; the inverses add up to epsilon.
    scales: dict[int, float]
    #: Source that answers each published cuboid.
    parents: dict[int, int]

    @property
    def sources(self) -> list[int]:
        return sorted(self.scales)

    @property
    def published(self) -> list[int]:
        return sorted(self.parents)

    @cached_property
    def variances(self) -> dict[int, float]:
        return {m: self.schema.fan_in(m, p) * 2 * self.scales[p] ** 2 for m, p in self.parents.items()}

    def variance(self, mask: int) -> float:
        return self.variances[mask]

    @cached_property
    def worst_variance(self) -> float:
        return max(self.variances.values())

    @property
    def mean_variance(self) -> float:
        return sum(self.variances.values()) / len(self.parents)

    def precise(self, theta: float, weights: dict[int, float] | None = None) -> float:
        """Weight of the published cuboids whose variance is at most theta."""
        return sum((weights or {}).get(m, 1.0) for m in self.parents if self.variance(m) <= theta * (1 + 1e-12))

    def spent(self) -> float:
        return sum(1 / x for x in self.scales.values())

    def table(self, spark: SparkSession) -> DataFrame:
        """child, parent, fan_in, scale, variance"""
        rows = [(m, p, int(self.schema.fan_in(m, p)), float(self.scales[p]), float(self.variance(m))) for m, p in sorted(self.parents.items())]
        return spark.createDataFrame(rows, "child int, parent int, fan_in long, scale double, variance double")


def with_scales(schema: CubeSchema, scales: dict[int, float], epsilon: float, masks: Iterable[int] | None = None, drop: bool = False) -> ReleasePlan:
    """The plan that reads every mask from its best source. drop: leave out masks that none can answer."""
    own, sources = list(dict.fromkeys(schema.masks if masks is None else masks)), sorted(scales)
    parents = {}
    if sources:
        variance = fan_in_matrix(schema, own, sources) * 2 * np.array([scales[s] ** 2 for s in sources])[:, None]
        best = variance.argmin(0)  # of equals the first: the smaller mask
        parents = {m: sources[k] for m, k, v in zip(own, best.tolist(), variance.min(0).tolist(), strict=True) if np.isfinite(v)}
    if not drop and len(parents) < len(own):
        raise NotDerivable(f"no source answers cuboid {next(m for m in own if m not in parents)}")
    return ReleasePlan(schema, epsilon, dict(scales), parents)


def equal_noise(schema: CubeSchema, sources: Iterable[int], epsilon: float, masks: Iterable[int] | None = None, drop: bool = False) -> ReleasePlan:
    """Every source at scale s / epsilon."""
    own = sorted(set(sources))
    return with_scales(schema, {m: len(own) / epsilon for m in own}, epsilon, masks, drop)


def direct_all(schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None) -> ReleasePlan:
    """Baseline: every published cuboid is a source of its own; none is read from another."""
    own = sorted(set(schema.masks if masks is None else masks))
    return ReleasePlan(schema, epsilon, {m: len(own) / epsilon for m in own}, {m: m for m in own})


def finest_only(schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None) -> ReleasePlan:
    """Baseline: only the finest cuboid is a source."""
    return equal_noise(schema, [schema.finest], epsilon, masks)


class _Cover:
    """Greedy covers over fan-ins with the tie rules above."""

    def __init__(self, schema: CubeSchema, masks: list[int], weights: dict[int, float] | None = None):
        self.schema, self.masks = schema, masks
        # candidates in order of preference, so that argmax takes the preferred of equals
        order = sorted(schema.masks, key=lambda m: (-m.bit_count(), -m))
        self.order = np.array(order)
        self.fan = fan_in_matrix(schema, masks)[self.order]
        self.weight = np.array([(weights or {}).get(m, 1.0) for m in masks])

    def thresholds(self) -> np.ndarray:
        return np.unique(self.fan[np.isfinite(self.fan)])

    def greedy(self, fan_limit: float, picks: int) -> tuple[list[int], np.ndarray]:
        """Up to `picks` sources that cover most weight at this fan-in, and what they cover. It stops
        when nothing is gained."""
        covers = self.fan <= fan_limit * (1 + 1e-12)
        gain = covers @ self.weight
        open_ = np.ones(len(self.masks), bool)
        chosen: list[int] = []
        for _ in range(picks):
            k = int(np.argmax(gain))
            if gain[k] <= 1e-12:
                break
            new = covers[k] & open_
            chosen.append(int(self.order[k]))
            open_ &= ~new
            gain = gain - covers[:, new] @ self.weight[new]
        return chosen, ~open_


def _better(a: ReleasePlan | None, b: ReleasePlan) -> ReleasePlan:
    return b if a is None or b.worst_variance < a.worst_variance * (1 - 1e-12) else a


def _listed(schema: CubeSchema, masks: Iterable[int] | None) -> list[int]:
    return sorted(set(schema.masks if masks is None else masks))


def plan_min_worst(schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None, method: str = "levels") -> ReleasePlan:
    """Small worst variance over the published cuboids, all answered.

    method 'bisect' halves an interval of thresholds to a width of 1 / epsilon^2; 'levels' goes
    through the only thresholds that matter, fan_in * 2 s^2 / epsilon^2, from the least. Both fall
    back on the two baselines if those are better.
    """
    own = _listed(schema, masks)
    cover = _Cover(schema, own)
    best = _better(direct_all(schema, epsilon, own), finest_only(schema, epsilon, own))

    def feasible(fan_limit: float, s: int) -> ReleasePlan | None:
        chosen, covered = cover.greedy(fan_limit, s)
        return equal_noise(schema, chosen, epsilon, own) if covered.all() else None

    if method == "bisect":
        low, high = 0.0, 2 * len(own) ** 2 / epsilon**2
        while high - low > 1 / epsilon**2:
            theta = (low + high) / 2
            found = None
            for s in range(1, int(sqrt(theta * epsilon**2 / 2)) + 1):  # more sources cover nothing
                if s > len(own):
                    break
                found = feasible(theta * epsilon**2 / (2 * s * s), s)
                if found:
                    break
            low, high = (low, theta) if found else (theta, high)
            best = _better(best, found) if found else best
        return best
    limit = best.worst_variance * epsilon**2 / 2
    # at a threshold the greedy sources do not depend on how many may be picked: one run of it tells the number s that it needs
    least, found = (limit * (1 - 1e-12), 0, 0.0), None
    for m in cover.thresholds():
        picks = min(len(own), int(sqrt(least[0] / m)) + 1)
        chosen, covered = cover.greedy(m, picks)
        if covered.all() and (key := (m * len(chosen) ** 2, len(chosen), m)) < least:
            least, found = key, chosen
    return best if found is None else _better(best, equal_noise(schema, found, epsilon, own))


def plan_most_precise(
    schema: CubeSchema, epsilon: float, theta: float, masks: Iterable[int] | None = None, weights: dict[int, float] | None = None, ensure: str = "append"
) -> ReleasePlan:
    """Most weight of precise cuboids at threshold theta. ensure: 'append' adds the finest cuboid if
    something is not answered, 'reserve' takes it as the first source of every try, 'no' leaves
    unanswered cuboids out. Precision is judged on the plan as it is released."""
    own = _listed(schema, masks)
    cover = _Cover(schema, own, weights)
    best, best_key = None, None
    baselines = [direct_all(schema, epsilon, own), finest_only(schema, epsilon, own)]
    tries = [list(baselines[1].sources)]
    for s in range(1, min(len(own), int(sqrt(theta * epsilon**2 / 2)) or 1) + 1):
        picks = s - 1 if ensure == "reserve" else s
        chosen, _ = cover.greedy(theta * epsilon**2 / (2 * s * s), picks)
        tries.append(sorted({*chosen, schema.finest}) if ensure == "reserve" else chosen)
    plans = list(baselines)
    for chosen in tries:
        if not chosen:
            continue
        if ensure != "no":
            chosen = ensure_derivable(schema, chosen, own)
        plans.append(equal_noise(schema, chosen, epsilon, own, drop=True))
    for p in plans:
        key = (-p.precise(theta, weights), p.worst_variance, p.mean_variance, len(p.scales))
        if best_key is None or key < best_key:
            best, best_key = p, key
    return best


def plan_weighted(schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None) -> ReleasePlan:
    """Unequal noise for a small worst variance. To serve fan-ins up to m within variance theta a
    source costs sqrt(2 m / theta) of epsilon, so sources are picked with their m by most newly
    covered per cost; for fixed m_i the best scales are sum_j sqrt(m_j) / (epsilon sqrt(m_i))."""
    own = _listed(schema, masks)
    cover = _Cover(schema, own)
    levels = cover.thresholds()
    open_, chosen = np.ones(len(own), bool), {}
    while open_.any():
        best = None
        for m in levels:
            gain = ((cover.fan <= m) & open_).sum(1) / sqrt(m)
            k = int(np.argmax(gain))
            if gain[k] > 0 and (best is None or gain[k] > best[0] + 1e-12):
                best = (gain[k], k, float(m))
        if best is None:
            raise NotDerivable("a published cuboid that nothing answers")
        _, k, m = best
        chosen[int(cover.order[k])] = max(m, chosen.get(int(cover.order[k]), 0.0))
        open_ &= ~(cover.fan[k] <= m)
    candidates = [chosen]
    for p in (plan_min_worst(schema, epsilon, own), finest_only(schema, epsilon, own)):
        used: dict[int, float] = {}
        for m, s in p.parents.items():
            used[s] = max(used.get(s, 1.0), schema.fan_in(m, s))
        candidates.append({s: used.get(s, 1.0) for s in p.sources if s in used})
    best_plan = None
    for c in candidates:
        for _ in range(8):  # the assignment that suits the scales may need smaller fan-ins
            total = sum(map(sqrt, c.values()))
            plan = with_scales(schema, {s: total / (epsilon * sqrt(m)) for s, m in c.items()}, epsilon, own)
            best_plan = _better(best_plan, plan)
            used = {}
            for m, s in plan.parents.items():
                used[s] = max(used.get(s, 1.0), schema.fan_in(m, s))
            if used == c:
                break
            c = used
    return best_plan


def plan_brute_force(schema: CubeSchema, epsilon: float, masks: Iterable[int] | None = None, theta: float | None = None, weights: dict[int, float] | None = None) -> ReleasePlan:
    """The best of all source sets: least worst variance, or with theta most precise weight. Up to four dimensions."""
    if schema.d > 4:
        raise ValueError("2^(2^d) source sets are too many")
    own = _listed(schema, masks)
    fan = fan_in_matrix(schema, own)
    weight = np.array([(weights or {}).get(m, 1.0) for m in own])
    best, best_key = None, None
    for s in range(1, (1 << schema.d) + 1):
        for chosen in itertools.combinations(schema.masks, s):
            least = fan[list(chosen)].min(0)
            if not np.isfinite(least).all():
                continue
            variance = least * 2 * s * s / epsilon**2
            key = (variance.max(), s) if theta is None else (-weight[variance <= theta * (1 + 1e-12)].sum(), variance.max(), s)
            if best_key is None or key < best_key:
                best, best_key = chosen, key
    return equal_noise(schema, best, epsilon, own)


def ensure_derivable(schema: CubeSchema, sources: Iterable[int], masks: Iterable[int]) -> list[int]:
    """sources, with the finest cuboid if some mask would not be answered."""
    own = sorted(set(sources))
    return own if set(masks) <= set(derivable(own)) else sorted({*own, schema.finest})


def approximation_ratio(schema: CubeSchema, epsilon: float = 1.0, theta: float | None = None) -> float:
    """The greedy plan's objective over the best one's: at least 1 for the worst variance, at most 1 for precise weight."""
    best = plan_brute_force(schema, epsilon, theta=theta)
    if theta is None:
        return plan_min_worst(schema, epsilon).worst_variance / best.worst_variance
    return plan_most_precise(schema, epsilon, theta).precise(theta) / best.precise(theta)


def predicted_variance_l2(plan: ReleasePlan) -> dict[int, float]:
    """Variance of each derivable cuboid's cells after least-squares reconciliation with weights 1 / variance."""
    schema, base = plan.schema, plan.schema.cell_count(plan.schema.finest)
    weight = {c: 1 / (2 * x * x) for c, x in plan.scales.items()}
    part = {}
    for s in derivable(plan.sources):
        size = 1
        for i in schema.kept(s):
            size *= schema.cards[i] - 1
        part[s] = size / sum(w * schema.free_multiplicity(c) for c, w in weight.items() if s & ~c == 0)
    return {m: schema.free_multiplicity(m) ** 2 / base * sum(v for s, v in part.items() if s & ~m == 0) for m in derivable(plan.sources)}
