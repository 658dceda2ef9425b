"""Builders of reference SQL: what a release is, written once more from its definition."""

from __future__ import annotations

from collections.abc import Iterable

from privcube.operators.reconcile import coefficients, weights_of
from privcube.plans.lattice import derivable
from privcube.plans.release_plan import ReleasePlan
from privcube.plans.schema import CubeSchema
from privcube.sources.tables import Cube

SECRET = "demo secret"
GRID = "decimal(28,6)"


def product(cards: Iterable[int], mask: str) -> str:
    return " * ".join(f"(case when ({mask} >> {i}) & 1 = 1 then {c} else 1 end)" for i, c in enumerate(cards))


def union(parts: Iterable[str]) -> str:
    return " union all ".join(parts)


def with_(ctes: list[tuple[str, str]], select: str) -> str:
    return "with " + ", ".join(f"{n} as ({s})" for n, s in ctes) + " " + select


def facts(cube: Cube, *more: str) -> list[tuple[str, str]]:
    return [("facts", cube.sql(*more))]


def observed(cube: Cube) -> tuple[list[tuple[str, str]], list[str]]:
    """A CTE of how many values each dimension has in the facts, and the expressions that read it."""
    own = ", ".join(f"count(distinct {x.ordinal_sql(other=True)}) as c{i}" for i, x in enumerate(cube.schema.dims))
    return [("cards", f"select {own} from {cube.source}{cube.where}")], [f"(select c{i} from cards)" for i in range(cube.schema.d)]


def exact(cube: Cube, masks: Iterable[int], value: str = "count(*)") -> str:
    """cuboid, cell, value of the non-empty cells."""
    s = cube.schema
    return union(f"select {m} as cuboid, cast({s.project_sql(s.finest, m, other=True)} as bigint) as cell, {value} as value from facts group by all" for m in masks)


def dense(schema: CubeSchema, masks: Iterable[int]) -> str:
    return union(f"select {m} as cuboid, range as cell from range({schema.cell_count(m)})" for m in masks)


def densified(schema: CubeSchema, masks: Iterable[int], source: str) -> str:
    return f"select d.cuboid, d.cell, coalesce(e.value, 0) as value from ({dense(schema, masks)}) d left join {source} e on d.cuboid = e.cuboid and d.cell = e.cell"


def uniform(*key: str, release: str) -> str:
    return f"(('0x' || substr(sha256(concat_ws('|', '{SECRET}', '{release}', {', '.join(key)})), 1, 13))::bigint + 0.5) / 4503599627370496"


def laplace(u: str, scale: str) -> str:
    return f"-({scale}) * sign({u} - 0.5) * ln(1 - 2 * abs({u} - 0.5))"


def noisy(plan: ReleasePlan, source: str, release: str, factor: float = 1.0) -> str:
    scale = "case cuboid " + " ".join(f"when {m} then {float(s * factor)!r}::double" for m, s in sorted(plan.scales.items())) + " end"
    mark = "case cuboid " + " ".join(f"when {m} then '{float(s * factor)!r}'" for m, s in sorted(plan.scales.items())) + " end"
    return f"select cuboid, cell, cast(value as {GRID}) + cast(round({laplace(uniform('cuboid', 'cell', mark, release=release), scale)}, 6) as {GRID}) as value from {source}"


def rolled(plan: ReleasePlan, source: str) -> str:
    s = plan.schema
    return union(f"select {m} as cuboid, cast({s.project_sql(p, m, other=True)} as bigint) as cell, sum(value) as value from {source} where cuboid = {p} group by all" for m, p in sorted(plan.parents.items()))


def release(cube: Cube, plan: ReleasePlan, name: str, value: str = "count(*)", more: tuple = (), factor: float = 1.0, tag: str = "") -> list[tuple[str, str]]:
    """CTEs facts, ex, de, noisy, released (each with the tag)."""
    t = tag
    out = [] if tag and not more else facts(cube, *more)
    return [
        *out,
        (f"ex{t}", exact(cube, plan.sources, value)),
        (f"de{t}", densified(cube.schema, plan.sources, f"ex{t}")),
        (f"noisy{t}", noisy(plan, f"de{t}", name, factor)),
        (f"released{t}", rolled(plan, f"noisy{t}")),
    ]


def reconciled(plan: ReleasePlan, source: str = "noisy", weighted: bool = False) -> list[tuple[str, str]]:
    """CTEs hat_<mask> and hat: the level-wise solution, a CTE per cuboid."""
    schema, weights = plan.schema, weights_of(plan, weighted)
    masks = derivable(plan.sources)
    take, back, total = coefficients(schema, weights, masks)
    out = []
    for m in sorted(masks, key=lambda m: (m.bit_count(), m)):
        parts = []
        for (c, d), to in sorted(take.items()):
            if m in to:
                at = schema.project_sql(m, d, "d.cell", other=True)
                inner = f"select {schema.project_sql(c, d, other=True)} as cell, cast(sum(value) as double) as value from {source} where cuboid = {c} group by all"
                parts.append(f"select d.cell, {to[m]!r}::double * r.value as value from range({schema.cell_count(m)}) d(cell) join ({inner}) r on r.cell = {at}")
        for (m2, d), k in sorted(back.items()):
            if m2 == m:
                parts.append(f"select d.cell, -{k!r}::double * h.value as value from range({schema.cell_count(m)}) d(cell) join hat_{d} h on h.cell = {schema.project_sql(m, d, 'd.cell', other=True)}")
        out.append((f"hat_{m}", f"select cell, sum(value) / {float(total[m])!r}::double as value from ({union(parts)}) group by cell"))
    return [*out, ("hat", union(f"select {m} as cuboid, cell, value from hat_{m}" for m in sorted(masks)))]


def errors(cube: Cube, masks: Iterable[int], source: str = "released", tag: str = "") -> list[tuple[str, str]]:
    """CTEs truth and err: absolute error of every cell, empty ones too."""
    own = sorted(masks)
    return [
        (f"tr{tag}", exact(cube, own)),
        (f"truth{tag}", densified(cube.schema, own, f"tr{tag}")),
        (f"err{tag}", f"select r.cuboid, r.cell, abs(cast(r.value as double) - t.value) as err from {source} r join truth{tag} t on r.cuboid = t.cuboid and r.cell = t.cell"),
        (f"cub{tag}", f"select cuboid, bit_count(cuboid) as dim_count, avg(err) as cuboid_error from err{tag} group by all"),
    ]
