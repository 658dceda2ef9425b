"""Online release: cuboids are asked for one by one, and the budget is spent as they come.

A cuboid held or answered before is returned as it is. One that a held source can answer may be
derived at no cost, or counted afresh if the policy prefers it and the budget allows. One that none
can answer is counted afresh, or refused when the budget is gone.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from privcube.functions.noise import GRID, Noise
from privcube.operators.budget import ADD_REMOVE, BudgetLedger, DurableLedger, binding
from privcube.operators.release import exact_sources, noisy_sources
from privcube.operators import cells as C
from privcube.plans.release_plan import ReleasePlan
from privcube.plans.schema import CubeSchema
from privcube.sources.sinks import Files, frozen

HELD, DERIVED, FRESH, REFUSED = "held", "derived", "fresh", "refused"


@dataclass(frozen=True)
class Answer:
    mask: int
    action: str
    spent: float
    variance: float | None
    cells: DataFrame | None = None


@dataclass(frozen=True)
class Policy:
    """share(session) is the epsilon of the next fresh cuboid; derive(variance) whether to derive at that variance."""

    share: Callable[[OnlineDecisions], float]
    derive: Callable[[float], bool] = lambda variance: True


def fixed_share(k: int, prefer_fresh: bool = False) -> Policy:
    """epsilon / k for each of k fresh cuboids."""
    return Policy(lambda s: s.ledger.epsilon / k, lambda variance: not prefer_fresh)


def geometric_share(r: float, prefer_fresh: bool = False) -> Policy:
    """The share r of what is left; there is always some left, so nothing underivable is refused."""
    return Policy(lambda s: s.ledger.remaining * r, lambda variance: not prefer_fresh)


def threshold(theta: float, k: int) -> Policy:
    """Derive if the variance is within theta, else count afresh with epsilon / k."""
    return Policy(lambda s: s.ledger.epsilon / k, lambda variance: variance <= theta)


class OnlineDecisions:
    """The state machine over metadata: which masks are held, at which scale, and what is left. Its
    size is that of the masks asked for, never of the lattice."""

    def __init__(self, schema: CubeSchema, epsilon: float, policy: Policy, ledger: BudgetLedger | None = None, name: str = "online"):
        self.schema, self.policy, self.name = schema, policy, name
        self.ledger = BudgetLedger(epsilon) if ledger is None else ledger
        self.scales: dict[int, float] = {}
        self.answered: dict[int, tuple[int, float]] = {}

    def best(self, mask: int) -> tuple[float, int] | None:
        return min(((self.schema.fan_in(mask, s) * 2 * x * x, s) for s, x in self.scales.items() if mask & ~s == 0), default=None)

    def decide(self, mask: int) -> tuple[str, float, float | None, int | None]:
        """action, spent, variance, source; the state moves on."""
        if mask in self.answered:
            source, variance = self.answered[mask]
            return HELD, 0.0, variance, source
        best = self.best(mask)
        share = self.policy.share(self)
        fresh = share > 1e-12 and self.ledger.affords(share)
        if best and (self.policy.derive(best[0]) or not fresh):
            self.answered[mask] = (best[1], best[0])
            return DERIVED, 0.0, best[0], best[1]
        if not fresh:
            return REFUSED, 0.0, None, None
        self.ledger.spend(f"{self.name}/cuboid-{mask}", share)
        self.scales[mask] = 1 / share
        self.answered[mask] = (mask, 2 / share**2)
        return FRESH, share, 2 / share**2, mask

    def replayed(self, rows: Iterable[tuple[int, str, float, float | None, int | None]]) -> OnlineDecisions:
        """The state after decisions made before: mask, action, spent, variance, source, in order. What
        the ledger has already is not charged again."""
        for mask, action, spent, variance, source in rows:
            if action == FRESH:
                self.ledger.spend(f"{self.name}/cuboid-{mask}", spent)
                self.scales[mask] = 1 / spent
            if action in (FRESH, DERIVED):
                self.answered[mask] = (source, variance)
        return self


class OnlineCubeSession:
    """decisions with data: fresh cuboids are counted on the facts (better: on a kept exact finest
    cuboid), noised once and frozen; derived ones are roll-ups of frozen cells.

    path: a folder that outlives the session. Its ledger, decisions and noisy cells are taken up by the
    next session over it, so a restart neither spends again nor draws again. Without it all that is
    the session's own. A fresh cuboid is charged, then written, then answered: what was charged but not
    written is counted again under the same noise.
    """

    DECISION = "step long, mask long, action string, spent double, variance double, source long"

    def __init__(self, facts: DataFrame, schema: CubeSchema, epsilon: float, policy: Policy, noise: Noise, path: str | None = None, facts_id: str | None = None):
        self.facts, self.schema, self.path = facts, schema, path and path.rstrip("/")
        bound = binding(facts_id or facts, schema, {}, {}, epsilon, ADD_REMOVE, 1)
        self.noise = noise.bound_to(bound)
        ledger = DurableLedger(facts.sparkSession, f"{self.path}/ledger", epsilon) if path else BudgetLedger(epsilon)
        ledger.spend(f"{noise.release}/opened", 0.0, bound)  # another table under this name is an error
        self.decisions = OnlineDecisions(schema, epsilon, policy, ledger, noise.release)
        self.held: dict[int, DataFrame] = {}
        self.steps = 0
        if path:
            self._take_up()

    def _take_up(self) -> None:
        spark = self.facts.sparkSession
        if not Files(spark, self.path).exists(f"{self.path}/decisions"):
            return
        rows = spark.read.schema(self.DECISION).parquet(f"{self.path}/decisions").orderBy("step").collect()  # one per mask asked for
        self.decisions.replayed((r["mask"], r["action"], r["spent"], r["variance"], r["source"]) for r in rows)
        self.steps = len(rows)
        for m in self.decisions.scales:
            self.held[m] = spark.read.schema(f"{C.CELLS}, value {GRID}").parquet(f"{self.path}/cells/{m}")

    def ask(self, mask: int) -> Answer:
        action, spent, variance, source = self.decisions.decide(mask)
        if action == REFUSED:
            return Answer(mask, action, 0.0, None)
        if action == FRESH:
            plan = ReleasePlan(self.schema, spent, {mask: 1 / spent}, {mask: mask})
            noisy = noisy_sources(exact_sources(self.facts, self.schema, [mask]), plan, self.noise)
            if self.path:
                noisy.write.mode("overwrite").parquet(f"{self.path}/cells/{mask}")
                self.held[mask] = self.facts.sparkSession.read.schema(noisy.schema).parquet(f"{self.path}/cells/{mask}")
            else:
                self.held[mask] = frozen(noisy, f"online-{mask}")
        if self.path and action in (FRESH, DERIVED):
            row = [(self.steps, mask, action, float(spent), float(variance), source)]
            self.facts.sparkSession.createDataFrame(row, self.DECISION).coalesce(1).write.mode("append").parquet(f"{self.path}/decisions")
            self.steps += 1
        if action == FRESH:
            return Answer(mask, action, spent, variance, self.held[mask])
        cells = self.held[source] if source == mask else C.roll_up(self.held[source], self.schema, {mask: source})
        return Answer(mask, action, spent, variance, cells)
