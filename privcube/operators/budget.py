"""Sensitivity, composition, the ledger, and the bound on what one unit contributes."""

from __future__ import annotations

import hashlib
import json
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from privcube.sources.sinks import Files

#: Neighbouring tables differ by one row more or less, or by one row replaced.
ADD_REMOVE, REPLACE = "add_remove", "replace"


class BudgetExhausted(RuntimeError):
    """More epsilon was asked for than is left."""


def sensitivity(n_sources: int, model: str = ADD_REMOVE, bound: float = 1.0) -> float:
    """L1 sensitivity of n counted cuboids: a row is in one cell of each; replacing moves two."""
    if model not in (ADD_REMOVE, REPLACE):
        raise ValueError(f"unknown neighbours {model}")
    return n_sources * bound * (1 if model == ADD_REMOVE else 2)


class ReleaseReused(ValueError):
    """A release id was charged before for something else: another plan, epsilon or table."""


def facts_identity(facts: DataFrame) -> str:
    """Names the table that is counted, where the caller has no name for its version: the files it
    reads, and the shape of its plan."""
    return f"{facts.semanticHash()}\n" + "\n".join(sorted(facts.inputFiles()))


def binding(facts: DataFrame | str, schema, scales: dict[int, float], parents: dict[int, int], epsilon: float, model: str, rows_per_unit: int, mechanism: str = "laplace") -> str:
    """Digest of all that a release's noisy sources depend on. facts: the table, or its name and version."""
    own = facts if isinstance(facts, str) else facts_identity(facts)
    dims = [(x.name, x.expr, list(map(str, x.members))) for x in schema.dims]
    said = [own, dims, sorted(scales.items()), sorted(parents.items()), epsilon, model, rows_per_unit, mechanism]
    return hashlib.sha256(json.dumps(said).encode()).hexdigest()


@dataclass
class BudgetLedger:
    """Sequential composition: what was spent, in order. A release id is charged once, so a retried
    batch costs nothing; post-processing costs nothing either. An id stays bound to its epsilon and
    digest: asking for anything else under it is an error."""

    epsilon: float
    entries: list[tuple[str, float]] = field(default_factory=list)
    digests: dict[str, str] = field(default_factory=dict)

    @property
    def spent(self) -> float:
        return sum(e for _, e in self.entries)

    @property
    def remaining(self) -> float:
        return self.epsilon - self.spent

    def affords(self, epsilon: float) -> bool:
        return epsilon <= self.remaining + 1e-12

    def spend(self, release: str, epsilon: float, digest: str = "") -> None:
        if not epsilon >= 0:
            raise ValueError("epsilon is a number from 0 on")
        while not self._recorded(release, epsilon, digest):
            if not self.affords(epsilon):
                raise BudgetExhausted(f"{release}: {epsilon} asked, {self.remaining} left")
            if self._append(release, epsilon, digest):
                return

    def _recorded(self, release: str, epsilon: float, digest: str) -> bool:
        for r, e in self.entries:
            if r == release:
                if e != epsilon or self.digests.get(r, "") != digest:
                    raise ReleaseReused(f"{release} was charged for another release")
                return True
        return False

    def _append(self, release: str, epsilon: float, digest: str) -> bool:
        self.entries.append((release, epsilon))
        self.digests[release] = digest
        return True

    def table(self, spark: SparkSession) -> DataFrame:
        """step, release, epsilon, remaining"""
        rows, left = [], self.epsilon
        for i, (r, e) in enumerate(self.entries):
            left -= e
            rows.append((i + 1, r, float(e), float(left)))
        return spark.createDataFrame(rows, "step long, release string, epsilon double, remaining double")


class DurableLedger(BudgetLedger):
    """A ledger in a folder that outlives the session: a file per step, put there by a rename that
    fails if the step is taken, so two writers cannot both have it; the later one reads again first.
    The folder keeps the total epsilon too, and opening it with another one is an error."""

    def __init__(self, spark: SparkSession, path: str, epsilon: float):
        super().__init__(epsilon)
        self.path, self._files = path.rstrip("/"), Files(spark, path)
        self._files.make(self.path)
        self._put("total", {"epsilon": epsilon})
        if (said := self._files.get(f"{self.path}/total.json")["epsilon"]) != epsilon:
            raise ValueError(f"the ledger has a total of {said}")
        self._load()

    def _put(self, name: str, row: dict) -> bool:
        aside = f"{self.path}/_{name}-{uuid.uuid4().hex}"
        self._files.put(aside, row)
        return self._files.move_once(aside, f"{self.path}/{name}.json")

    def _load(self) -> None:
        rows = [self._files.get(f"{self.path}/{n}") for n in self._files.names(self.path) if n.startswith("step-")]
        self.entries = [(r["release"], r["epsilon"]) for r in rows]
        self.digests = {r["release"]: r["digest"] for r in rows}

    def _recorded(self, release: str, epsilon: float, digest: str) -> bool:
        self._load()
        return super()._recorded(release, epsilon, digest)

    def _append(self, release: str, epsilon: float, digest: str) -> bool:
        taken = self._put(f"step-{len(self.entries) + 1:08d}", {"release": release, "epsilon": epsilon, "digest": digest})
        self._load()
        return taken


def bound_contributions(df: DataFrame, unit: str, k: int, order: str) -> DataFrame:
    """At most k rows of each unit, those first in a hash order of the column `order`; a release over
    them has k times the sensitivity and protects the unit, not the row."""
    rank = F.row_number().over(W.partitionBy(unit).orderBy(F.sha2(F.col(order).cast("string"), 256), order))
    return df.withColumn("rank_", rank).where(F.col("rank_") <= k).drop("rank_")
