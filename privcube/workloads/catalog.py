"""All queries of the library and their reference SQL, by name."""

from __future__ import annotations

from privcube.workloads import core, experiments, surface

QUERIES = core.QUERIES | surface.QUERIES | experiments.QUERIES
ORACLES = core.ORACLES | surface.ORACLES | experiments.ORACLES
