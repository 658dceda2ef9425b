"""Queries of the foundation: scans, lattice, exact cubes, noise, releases, plans, reconciliation, measures."""

from __future__ import annotations

from functools import cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privcube.functions.noise import Noise, geometric, laplace, uniform_table
from privcube.operators import budget, dense, measures
from privcube.operators import cells as C
from privcube.operators import reconcile as R
from privcube.operators import reconcile_lp as LP
from privcube.operators import release as L
from privcube.plans import lattice as G
from privcube.plans import release_plan as P
from privcube.plans.schema import CubeSchema, code
from privcube.sources import tables as T
from privcube.workloads import sqltext as S

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
CUBES = T.CUBES
LI3, ORD4, TOY = CUBES["li3"], CUBES["ord4"], CUBES["toy8"]
LINES3 = T.LINES3


def query(name: str, sql: str | None = None):
    def put(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return put


def noise(name: str) -> Noise:
    return Noise(S.SECRET, name)


def masks(*texts: str) -> list[int]:
    return [code(t) for t in texts]


@cache
def plan(name: str) -> P.ReleasePlan:
    """Plans of the queries; 'four', 'two' and the pairs are the worked ones."""
    s = {k: c.schema for k, c in CUBES.items()}
    return {
        "li3": lambda: P.equal_noise(s["li3"], masks("111", "110"), 1.0),
        "ord4": lambda: P.plan_min_worst(s["ord4"], 1.0),
        "ord4_pair": lambda: P.equal_noise(s["ord4"], masks("1110", "1101"), 1.0, drop=True),
        "ev3": lambda: P.equal_noise(s["ev3"], masks("111", "100", "011"), 1.0),
        "doc4": lambda: P.equal_noise(s["doc4"], masks("1111", "1001"), 1.0),
        "conv2": lambda: P.equal_noise(s["conv2"], masks("11", "10"), 1.0),
        "page2": lambda: P.equal_noise(s["page2"], masks("11"), 1.0),
        "emb1": lambda: P.equal_noise(s["emb1"], masks("1", "0"), 1.0),
        "toy_four": lambda: P.equal_noise(s["toy8"], masks("111", "110", "101", "100"), 1.0),
        "toy_two": lambda: P.equal_noise(s["toy8"], masks("111", "101"), 1.0),
        "li3_weighted": lambda: P.plan_weighted(s["li3"], 1.0),
        "ord4_weighted": lambda: P.plan_weighted(s["ord4"], 1.0),
        "li3_all": lambda: P.direct_all(s["li3"], 1.0),
        "li3_finest": lambda: P.finest_only(s["li3"], 1.0),
        "ord4_all": lambda: P.direct_all(s["ord4"], 1.0),
        "ord4_finest": lambda: P.finest_only(s["ord4"], 1.0),
        "li3_chain": lambda: P.equal_noise(s["li3"], L.prefix_chain(s["li3"]), 1.0, L.prefix_chain(s["li3"])),
    }[name]()


def as_double(cells: DataFrame, name: str = "noisy", digits: int | None = None) -> DataFrame:
    v = F.col("value").cast("double")
    return cells.select("cuboid", "cell", (F.round(v, digits) if digits is not None else v).alias(name))


# scans
COUNTED = {
    "region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey",
    "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id",
}


def _scan(table: str, key: str):
    return lambda spark, sf: T.scan(spark, sf, table, key).agg(F.count("*").alias("n_rows"), F.countDistinct(key).alias("n_keys"))


for _t, _k in COUNTED.items():
    query(f"scan_{_t}", f"select count(*) as n_rows, count(distinct {_k}) as n_keys from {_t}")(_scan(_t, _k))


# worked cube and lattice
@query("toy_cube", S.with_([*S.facts(TOY), ("ex", S.exact(TOY, TOY.schema.masks))], f"select cuboid, cell, value as cnt from ({S.densified(TOY.schema, TOY.schema.masks, 'ex')})"))
def toy_cube(spark, sf):
    return C.densified(C.exact_cube(T.toy_facts(spark), T.TOY), T.TOY, T.TOY.masks, "cnt")


def _edges_sql(s: CubeSchema, cards=None) -> str:
    n = 1 << s.d
    return f"select cast(a.range as int) as child, cast(b.range as int) as parent, cast({S.product(cards or s.cards, '(xor(a.range, b.range))')} as bigint) as fan_in from range({n}) a join range({n}) b on a.range & b.range = a.range"


query("toy_fan_in", _edges_sql(T.TOY))(lambda spark, sf: G.lattice_edges(spark, T.TOY))
query("lattice_edges", _edges_sql(CUBES["census8"].schema))(lambda spark, sf: G.lattice_edges(spark, CUBES["census8"].schema))
query("lattice_nodes", f"select cast(range as int) as cuboid, cast(bit_count(range) as int) as dim_count, cast({S.product(CUBES['census8'].schema.cards, 'range')} as bigint) as cell_count from range(256)")(
    lambda spark, sf: G.lattice_nodes(spark, CUBES["census8"].schema)
)
query("lattice_meet_join", "select cast(a.range as int) as a, cast(b.range as int) as b, cast(a.range & b.range as int) as meet, cast(a.range | b.range as int) as join_ from range(16) a cross join range(16) b")(
    lambda spark, sf: G.lattice_pairs(spark, ORD4.schema)
)
_LINES_CARDS, _LINES_EACH = S.observed(LINES3)


def _covered(spark, sf) -> DataFrame:
    """What two sources cover at a variance of 80, in the lattice over the domains that the lines have."""
    return G.coverage(G.lattice_edges(spark, C.observed(LINES3.facts(spark, sf), LINES3.schema)), 80.0, 1.0, 2)


query("coverage_join", S.with_(_LINES_CARDS, f"select parent, child from ({_edges_sql(LINES3.schema, _LINES_EACH)}) where fan_in <= 80 / (2 * 2 * 2.0)"))(_covered)
query("coverage_bitset", S.with_(_LINES_CARDS, f"select parent, cast(bit_or(1 << child) as bigint) as bits from ({_edges_sql(LINES3.schema, _LINES_EACH)}) where fan_in <= 10 group by all"))(
    lambda spark, sf: _covered(spark, sf).groupBy("parent").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("child"))).alias("bits"))
)


# encoding and exact cubes
query("encode_li3", S.with_(S.facts(LI3), "select cell, count(*) as cnt from facts group by cell"))(lambda spark, sf: LI3.schema.encode(LI3.facts(spark, sf)).groupBy("cell").agg(F.count("*").alias("cnt")))
query("decode_li3", "select l_returnflag as returnflag, l_linestatus as linestatus, cast(l_linenumber as varchar) as linenumber, count(*) as cnt from lineitem group by all")(
    lambda spark, sf: LI3.schema.decode(C.exact_cuboid(LI3.facts(spark, sf), LI3.schema, 7)).select("returnflag", "linestatus", "linenumber", "cnt")
)
query("domain_violations", "select count(*) filter (l_returnflag not in ('A', 'N', 'R')) as returnflag, count(*) filter (l_linestatus not in ('F', 'O')) as linestatus, count(*) filter (l_linenumber not between 1 and 7) as linenumber from lineitem")(
    lambda spark, sf: LI3.schema.violations(LI3.facts(spark, sf))
)
query("exact_cuboid_li3", S.with_(S.facts(LI3), f"select cuboid, cell, value as cnt from ({S.exact(LI3, [5])})"))(lambda spark, sf: C.exact_cuboid(LI3.facts(spark, sf), LI3.schema, 5))


def _cube_sql(cube, own) -> str:
    return S.with_(S.facts(cube), f"select cuboid, cell, value as cnt from ({S.exact(cube, own)})")


def _exact(cube, strategy, own=None):
    return lambda spark, sf: C.exact_cube(cube.facts(spark, sf), cube.schema, own, strategy)


CHAIN = L.prefix_chain(LI3.schema)
query("exact_cube_li3", _cube_sql(LI3, LI3.schema.masks))(_exact(LI3, "cube"))
query("exact_grouping_sets", _cube_sql(LI3, [1, 3, 6]))(_exact(LI3, "grouping_sets", [1, 3, 6]))
query("exact_per_mask_li3", _cube_sql(LI3, LI3.schema.masks))(_exact(LI3, "per_mask"))
query("rollup_from_finest_li3", _cube_sql(LI3, LI3.schema.masks))(_exact(LI3, "rollup_from_finest"))


@query("exact_rollup_chain", _cube_sql(LI3, CHAIN))
def exact_rollup_chain(spark, sf):
    o = [F.expr(x.ordinal_sql()).cast("long").alias(f"o{i}") for i, x in enumerate(LI3.schema.dims)]
    out = LI3.facts(spark, sf).select(*o).rollup("o0", "o1", "o2").agg(F.grouping_id().alias("g"), F.count("*").alias("cnt"))
    cell = F.coalesce(F.when(F.col("g") == 0, F.expr("(o0 * 2 + o1) * 7 + o2")).when(F.col("g") == 1, F.expr("o0 * 2 + o1")).when(F.col("g") == 3, F.col("o0")), F.lit(0).cast("long"))
    return out.select(F.when(F.col("g") == 0, 7).when(F.col("g") == 1, 3).when(F.col("g") == 3, 1).otherwise(0).alias("cuboid"), cell.alias("cell"), "cnt")


@query("rollup_levels_ord4", _cube_sql(ORD4, ORD4.schema.masks))
def rollup_levels_ord4(spark, sf):
    finest = C.exact_finest(ORD4.facts(spark, sf), ORD4.schema).withColumn("cuboid", F.lit(15))
    return C.roll_up(finest, ORD4.schema, {m: 15 for m in ORD4.schema.masks}, "levels").withColumnRenamed("value", "cnt")


def _dense(cube, m):
    return lambda spark, sf: C.densified(C.exact_cube(cube.facts(spark, sf), cube.schema, [m]), cube.schema, [m], "cnt").select("cell", "cnt")


def _dense_sql(cube, m):
    return S.with_([*S.facts(cube), ("ex", S.exact(cube, [m]))], f"select cell, value as cnt from ({S.densified(cube.schema, [m], 'ex')})")


query("densify_li3", _dense_sql(LI3, 7))(_dense(LI3, 7))
query("densify_ev3", _dense_sql(CUBES["ev3"], 7))(_dense(CUBES["ev3"], 7))
query("domain_cross", "select 7 as cuboid, (a.range * 2 + b.range) * 7 + c.range as cell from range(3) a, range(2) b, range(7) c")(lambda spark, sf: C.domain_cross(spark, LI3.schema, 7))


@query("base_cells_toy", S.with_([*S.facts(LINES3), ("ex", S.exact(LINES3, [7]))], f"select cuboid as other_cuboid, cell as other_cell, value as cnt from ({S.densified(LINES3.schema, [7], 'ex')}) where {LINES3.schema.project_sql(7, 6, other=True)} = 11"))
def base_cells_toy(spark, sf):
    """The finest cells that one cell is the total of, with their rows."""
    own = C.base_cells(spark, LINES3.schema, 6, 11)
    exact = C.exact_finest(LINES3.facts(spark, sf), LINES3.schema)
    return own.join(exact, own.other_cell == exact.cell, "left").select("other_cuboid", "other_cell", F.coalesce("value", F.lit(0).cast("long")).alias("cnt"))




@query("coarser_cells_toy", S.with_(S.facts(LINES3), S.union(f"select {m} as other_cuboid, cast({LINES3.schema.project_sql(7, m, '46', other=True)} as bigint) as other_cell, count(*) as cnt from facts where {LINES3.schema.project_sql(7, m, other=True)} = {LINES3.schema.project_sql(7, m, '46', other=True)}" for m in range(8))))
def coarser_cells_toy(spark, sf):
    """The cells of all cuboids that a finest cell falls into, with their rows."""
    own = C.coarser_cells(spark, LINES3.schema, 7, 46)
    exact = C.exact_cube(LINES3.facts(spark, sf), LINES3.schema)
    both = own.join(exact, (own.other_cuboid == exact.cuboid) & (own.other_cell == exact.cell), "left")
    return both.select("other_cuboid", "other_cell", F.coalesce("cnt", F.lit(0).cast("long")).alias("cnt"))


query("cube_lookup_age_salary", "select cast(l_linenumber as varchar) as linenumber, cast(cast(floor((l_quantity - 1) / 10) as int) as varchar) as quantity_fifth, count(*) as cnt from lineitem where l_linenumber = 3 group by all")(
    lambda spark, sf: C.cube_lookup(C.exact_cube(LINES3.facts(spark, sf), LINES3.schema), LINES3.schema, code("011"), linenumber=3).select("linenumber", "quantity_fifth", "cnt")
)
for _name in ("conv2", "page2", "emb1", "doc4", "ev3"):
    query(f"exact_cube_{_name}", _cube_sql(CUBES[_name], CUBES[_name].schema.masks))(_exact(CUBES[_name], "rollup_from_finest"))


def _whole_cube_sql(cube) -> str:
    """Every cuboid's non-empty cells, rows, and a checksum over cells and counts."""
    s = cube.schema
    names = [f"o{i}" for i in range(s.d)]
    ordinals = ", ".join(f"cell // {s.strides(s.finest)[i]} % {c} as o{i}" for i, c in enumerate(s.cards))
    mask = " + ".join(f"(1 - grouping({x})) * {1 << i}" for i, x in enumerate(names))
    body = f"select {mask} as cuboid, {', '.join(names)}, count(*) as cnt from (select {ordinals} from facts) group by cube({', '.join(names)})"
    # a cell's number by digits: each kept dimension multiplies what came before by its cardinality
    steps, last = [("g", body)], "coalesce(o0, 0)"
    for i, c in enumerate(s.cards[1:], 1):
        steps.append((f"g{i}", f"select *, case when o{i} is null then {last} else ({last}) * {c} + o{i} end as c{i} from {'g' if i == 1 else f'g{i - 1}'}"))
        last = f"c{i}"
    return S.with_([*S.facts(cube), *steps], f"select cast(cuboid as int) as cuboid, count(*) as n_cells, cast(sum(cnt) as bigint) as n_rows, cast(sum(cnt * ({last} % 1000003)) as bigint) as check_ from {steps[-1][0]} group by cuboid")


def _whole_cube(cube):
    def run(spark, sf):
        cells = C.exact_cube(cube.facts(spark, sf), cube.schema)
        return cells.groupBy("cuboid").agg(F.count("*").alias("n_cells"), F.sum("cnt").alias("n_rows"), F.sum(F.col("cnt") * (F.col("cell") % 1000003)).alias("check_"))

    return run


for _name in ("mixed8", "census8", "census10"):
    query(f"exact_{_name}", _whole_cube_sql(CUBES[_name]))(_whole_cube(CUBES[_name]))


# noise and budget
N_DRAWS = 200_000
_u = S.uniform("range", release="moments")
query("laplace_moments", f"with d as (select {S.laplace(_u, '2.0')} as x from range({N_DRAWS})) select count(*) as n, round(avg(x), 6) as mean, round(var_samp(x), 5) as variance, 8.0 as theoretical from d")(
    lambda spark, sf: uniform_table(spark, S.SECRET, "moments", N_DRAWS).select(laplace(F.col("u"), 2.0).alias("x")).agg(F.count("*").alias("n"), F.round(F.avg("x"), 6).alias("mean"), F.round(F.var_samp("x"), 5).alias("variance"), F.lit(8.0).alias("theoretical"))
)
_v = S.uniform("range", release="moments2")
query("geometric_moments", f"with d as (select floor(ln({_u}) * -2.0) - floor(ln({_v}) * -2.0) as x from range({N_DRAWS})) select count(*) as n, round(avg(x), 6) as mean, round(var_samp(x), 5) as variance from d")(
    lambda spark, sf: uniform_table(spark, S.SECRET, "moments", N_DRAWS)
    .join(uniform_table(spark, S.SECRET, "moments2", N_DRAWS).withColumnRenamed("u", "v"), "id")
    .select(geometric(F.col("u"), F.col("v"), 2.0).cast("double").alias("x"))
    .agg(F.count("*").alias("n"), F.round(F.avg("x"), 6).alias("mean"), F.round(F.var_samp("x"), 5).alias("variance"))
)


@query("laplace_mechanism_li3", S.with_(S.release(LI3, P.finest_only(LI3.schema, 1.0), "mechanism"), "select cell, cast(value as double) as noisy from noisy"))
def laplace_mechanism_li3(spark, sf):
    p = P.finest_only(LI3.schema, 1.0)
    return as_double(L.noisy_sources(L.exact_sources(LI3.facts(spark, sf), LI3.schema, [7]), p, noise("mechanism"))).select("cell", "noisy")


@query("sensitivity_table", "select cast(range + 1 as int) as n_sources, model, (range + 1) * k as sensitivity, (range + 1) * k / 0.5 as scale from range(4) cross join (values ('add_remove', 1.0::double), ('replace', 2.0::double)) m(model, k)")
def sensitivity_table(spark, sf):
    rows = [(n, m, float(budget.sensitivity(n, m)), budget.sensitivity(n, m) / 0.5) for n in range(1, 5) for m in (budget.ADD_REMOVE, budget.REPLACE)]
    return spark.createDataFrame(rows, "n_sources int, model string, sensitivity double, scale double")


_a, _b = S.laplace(S.uniform("range", "'a'", release="audit"), "1.0"), S.laplace(S.uniform("range", "'b'", release="audit"), "1.0")


@query("dp_ratio_audit", f"""with d as (select floor(3 + {_a}) as x, floor(4 + {_b}) as y from range(100000)),
p as (select cast(x as bigint) as bucket, count(*) as p1 from d group by all), q as (select cast(y as bigint) as bucket, count(*) as p2 from d group by all)
select bucket, p1, p2, round(ln(p1::double / p2), 6) as log_ratio from p join q using (bucket) where p1 >= 200 and p2 >= 200""")
def dp_ratio_audit(spark, sf):
    """The mechanism on two neighbouring tables, 3 and 4 rows in a cell, at epsilon 1."""
    n = noise("audit")
    d = n.attach(spark.range(100_000)).select(F.floor(3 + laplace(n.uniform("id", "'a'"), 1.0)).alias("x"), F.floor(4 + laplace(n.uniform("id", "'b'"), 1.0)).alias("y"))
    p, q = (d.groupBy(F.col(c).alias("bucket")).agg(F.count("*").alias(k)) for c, k in (("x", "p1"), ("y", "p2")))
    return p.join(q, "bucket").where("p1 >= 200 and p2 >= 200").withColumn("log_ratio", F.round(F.log(F.col("p1") / F.col("p2")), 6))


DAILY = 1 / 32


def _daily_ledger(spark, sf) -> budget.BudgetLedger:
    """What the events' days cost: each type of event asks for the release of its day, which is charged
    once; days that the budget cannot pay are refused."""
    asked = T.scan(spark, sf, "events", "ts", "event_type").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type").agg(F.count("*").alias("n"))
    ledger = budget.BudgetLedger(2.0)
    for r in asked.orderBy("day", "event_type").toLocalIterator():
        try:
            ledger.spend(r.day, DAILY)
        except budget.BudgetExhausted:
            break
    return ledger


_DAILY = f"(select row_number() over (order by release) as step, release, {DAILY!r}::double as epsilon from (select distinct strftime(ts, '%Y-%m-%d') as release from events))"


query("budget_ledger", f"select cast(step as bigint) as step, release, epsilon, 2.0 - sum(epsilon) over (order by step) as remaining from {_DAILY} where step * epsilon <= 2")(lambda spark, sf: _daily_ledger(spark, sf).table(spark))


@query("budget_running", f"select cast(step as bigint) as step, sum(epsilon) over (order by step rows unbounded preceding) as spent from {_DAILY} where step * epsilon <= 2")
def budget_running(spark, sf):
    from pyspark.sql import Window as W

    return _daily_ledger(spark, sf).table(spark).select("step", F.sum("epsilon").over(W.orderBy("step").rowsBetween(W.unboundedPreceding, 0)).alias("spent"))


@query("attack_remaining_count", "select cast(cast(floor((l_quantity - 1) / 10) as int) as varchar) as candidate, round(100.0 * count(*) / sum(count(*)) over (), 4) as share from lineitem where l_linenumber = 3 group by candidate")
def attack_remaining_count(spark, sf):
    """What an exact slice tells of a line whose number is known: the shares of the quantities that are left."""
    own = C.cube_lookup(C.exact_cube(LINES3.facts(spark, sf), LINES3.schema), LINES3.schema, code("011"), linenumber=3)
    n = own.groupBy(F.col("quantity_fifth").alias("candidate")).agg(F.sum("cnt").alias("n"))
    return n.crossJoin(F.broadcast(own.agg(F.sum("cnt").alias("all_")))).select("candidate", F.round(F.try_divide(100 * F.col("n"), F.col("all_")), 4).alias("share"))


query("bound_contributions", "select user_id, least(count(*), 5) as kept from events group by user_id")(
    lambda spark, sf: budget.bound_contributions(T.scan(spark, sf, "events", "event_id", "user_id"), "user_id", 5, "event_id").groupBy("user_id").agg(F.count("*").alias("kept"))
)


# releases
def _released(cube, name, release, strategy="auto"):
    return lambda spark, sf: as_double(L.released(cube.facts(spark, sf), plan(name), noise(release), strategy=strategy))


def _released_sql(cube, name, release):
    return S.with_(S.release(cube, plan(name), release), "select cuboid, cell, cast(value as double) as noisy from released")


for _key, _cube, _plan in (
    ("direct_all_li3", "li3", "li3_all"), ("direct_all_ord4", "ord4", "ord4_all"), ("finest_only_li3", "li3", "li3_finest"), ("finest_only_ord4", "ord4", "ord4_finest"),
    ("hybrid_li3", "li3", "li3"), ("hybrid_ord4", "ord4", "ord4"), ("hybrid_ev3", "ev3", "ev3"), ("hybrid_doc4", "doc4", "doc4"), ("hybrid_conv2", "conv2", "conv2"),
    ("hybrid_page2", "page2", "page2"), ("hybrid_emb1", "emb1", "emb1"), ("weighted", "ord4", "ord4_weighted"), ("weighted_li3", "li3", "li3_weighted"),
):
    query(f"release_{_key}", _released_sql(CUBES[_cube], _plan, _key))(_released(CUBES[_cube], _plan, _key))
query("release_hybrid_levels_ord4", _released_sql(ORD4, "ord4", "hybrid_ord4"))(_released(ORD4, "ord4", "hybrid_ord4", "levels"))


@query("release_hybrid_levels_equals_direct", "select cast(range as int) as cuboid, 0.0::double as max_gap from range(16)")
def levels_equal_direct(spark, sf):
    noisy = L.frozen(L.noisy_sources(L.exact_sources(ORD4.facts(spark, sf), ORD4.schema, plan("ord4").sources), plan("ord4"), noise("equal")), "noisy")
    a, b = L.derived(noisy, plan("ord4")), L.derived(noisy, plan("ord4"), "levels").withColumnRenamed("value", "other")
    return a.join(b, ["cuboid", "cell"]).groupBy("cuboid").agg(F.max(F.abs(F.col("value") - F.col("other"))).cast("double").alias("max_gap"))


def _mean_sql() -> str:
    p, s = plan("ord4_pair"), ORD4.schema
    parts = []
    for m in p.published:
        for c in p.sources:
            if m & ~c == 0:
                v = s.fan_in(m, c) * 2 * p.scales[c] ** 2
                parts.append(f"select {m} as cuboid, cast({s.project_sql(c, m, other=True)} as bigint) as cell, cast(sum(value) as double) as x, {v!r}::double as v from noisy where cuboid = {c} group by all")
    return S.with_(S.release(ORD4, p, "mean"), f"select cuboid, cell, round(sum(x / v) / sum(1 / v), 4) as noisy, round(1 / sum(1 / v), 6) as variance from ({S.union(parts)}) group by all")


@query("release_weighted_mean", _mean_sql())
def release_weighted_mean(spark, sf):
    p = plan("ord4_pair")
    noisy = L.noisy_sources(L.exact_sources(ORD4.facts(spark, sf), ORD4.schema, p.sources), p, noise("mean"))
    return L.weighted_mean(noisy, p).select("cuboid", "cell", F.round("value", 4).alias("noisy"), F.round("variance", 6).alias("variance"))


_CLIP = "cast(round(greatest(0.0, least(50.0, cast(l_quantity as double))), 6) as decimal(28,6)) as measure"
query("release_sum_li3", S.with_(S.release(LI3, plan("li3"), "sum", "sum(measure)", (_CLIP,), 50.0), "select cuboid, cell, cast(value as double) as value from released"))(
    lambda spark, sf: as_double(L.release_sum(LI3.facts(spark, sf), plan("li3"), noise("sum"), "l_quantity", 0.0, 50.0), "value")
)


def _avg_sql() -> str:
    p = P.ReleasePlan(ORD4.schema, 0.5, {m: x / 0.5 for m, x in plan("ord4").scales.items()}, plan("ord4").parents)
    clip = "cast(round(greatest(0.0, least(500000.0, cast(o_totalprice as double))), 6) as decimal(28,6)) as measure"
    ctes = [*S.release(ORD4, p, "avg/sum", "sum(measure)", (clip,), 500000.0), *S.release(ORD4, p, "avg/count", tag="n")]
    return S.with_(ctes, "select r.cuboid, r.cell, round(case when n.value >= 1 then cast(r.value as double) / cast(n.value as double) end, 4) as value from released r join releasedn n on r.cuboid = n.cuboid and r.cell = n.cell")


query("release_avg_ord4", _avg_sql())(lambda spark, sf: as_double(L.release_avg(ORD4.facts(spark, sf), plan("ord4"), noise("avg"), "o_totalprice", 0.0, 500000.0), "value", 4))


_g1, _g2 = (S.uniform("cuboid", "cell", "'2.0'", release=f"geometric{t}") for t in ("", "/second"))
query(
    "release_geometric_li3",
    S.with_([*S.release(LI3, plan("li3"), "x")[:3], ("noisy", f"select cuboid, cell, value + cast(floor(ln({_g1}) * -2.0) - floor(ln({_g2}) * -2.0) as bigint) as value from de"), ("released", S.rolled(plan("li3"), "noisy"))], "select cuboid, cell, cast(value as bigint) as noisy from released"),
)(lambda spark, sf: L.released(LI3.facts(spark, sf), plan("li3"), noise("geometric"), mechanism="geometric").select("cuboid", "cell", F.col("value").cast("long").alias("noisy")))


# plans
def _plan_rows(spark, p: P.ReleasePlan) -> DataFrame:
    return spark.createDataFrame([(m, float(p.scales[m]), float(p.worst_variance)) for m in p.sources], "source int, scale double, worst_variance double")


def _subset_sql(schema: CubeSchema, theta: float | None, cards=None) -> str:
    """All source sets of a small cube as bit sets, their variance by cuboid, and the best of them."""
    n = 1 << schema.d
    edge = _edges_sql(schema, cards)
    best = "worst" if theta is None else "-precise, worst"
    return f"""with e as ({edge}), sets as (select range + 1 as s from range((1::bigint << {n}) - 1)),
v as (select s, child, min(fan_in) * 2.0 * bit_count(s) * bit_count(s) as variance from sets join e on (s >> parent) & 1 = 1 group by s, child),
o as (select s, max(variance) as worst, count(*) filter (variance <= {theta or 0}) as precise, count(*) as n from v group by s having count(*) = {n})
select {'min(worst)' if theta is None else 'cast(max(precise) as double)'} as best from o"""


query("plan_brute_force_3d", _subset_sql(T.TOY, None))(lambda spark, sf: spark.createDataFrame([(P.plan_brute_force(T.TOY, 1.0).worst_variance,)], "best double"))
query("plan_brute_force_precise_3d", _subset_sql(T.TOY, 40.0))(lambda spark, sf: spark.createDataFrame([(P.plan_brute_force(T.TOY, 1.0, theta=40.0).precise(40.0),)], "best double"))
query("plan_min_worst_toy", "select cast(range as int) as source, 4.0::double as scale, 64.0::double as worst_variance from range(8) where range & 1 = 1")(lambda spark, sf: _plan_rows(spark, P.plan_min_worst(T.TOY, 1.0)))
query("plan_min_worst_bisect_toy", "select cast(range as int) as source, 4.0::double as scale, 64.0::double as worst_variance from range(8) where range & 1 = 1")(lambda spark, sf: _plan_rows(spark, P.plan_min_worst(T.TOY, 1.0, method="bisect")))
query("plan_min_worst_li3", "select source, 2.0::double as scale, 48.0::double as worst_variance from (values (3), (7)) s(source)")(lambda spark, sf: _plan_rows(spark, P.plan_min_worst(LI3.schema, 1.0)))


def _golden_sql(schema: CubeSchema, scales: dict[int, float]) -> str:
    """The sources known for a plan, and the worst variance that follows from them."""
    rows = ", ".join(f"({m}, {x!r}::double)" for m, x in scales.items())
    return f"with s as (select * from (values {rows}) s(source, scale)), v as (select child, min(fan_in * 2 * scale * scale) as v from ({_edges_sql(schema)}) join s on parent = source group by child) select source, scale, (select max(v) from v)::double as worst_variance from s"


#: Source sets that the planners are known to choose, as masks.
GOLDEN = {
    "min_worst_ord4": ("ord4", (3, 13, 15)),
    "min_worst_census8": ("census8", (197, 206, 207, 211, 212, 214, 216, 221, 224, 226, 231, 233, 236, 241, 244, 245, 246, 247, 250, 251, 252, 253, 254, 255)),
    "most_precise_ord4": ("ord4", (13, 15)),
}


def _equal(name: str) -> str:
    cube, own = GOLDEN[name]
    return _golden_sql(CUBES[cube].schema, {m: float(len(own)) for m in own})


query("plan_min_worst_ord4", _equal("min_worst_ord4"))(lambda spark, sf: _plan_rows(spark, P.plan_min_worst(ORD4.schema, 1.0)))
query("plan_min_worst_census8", _equal("min_worst_census8"))(lambda spark, sf: _plan_rows(spark, P.plan_min_worst(CUBES["census8"].schema, 1.0)))
query("plan_most_precise_toy", "select source, 2.0::double as scale, 80.0::double as worst_variance from (values (5), (7)) s(source)")(lambda spark, sf: _plan_rows(spark, P.plan_most_precise(T.TOY, 1.0, 40.0)))
query("plan_most_precise_weighted", _golden_sql(T.TOY, {7: 1.0}))(lambda spark, sf: _plan_rows(spark, P.plan_most_precise(T.TOY, 1.0, 20.0, weights={m: float(1 + m) for m in range(8)})))
query("plan_most_precise_ord4", _equal("most_precise_ord4"))(lambda spark, sf: _plan_rows(spark, L.plan_for("most_precise", ORD4.schema, 1.0)))
_ROUNDED = "select source, round(scale, 9) as scale, round(worst_variance, 9) as worst_variance from"
# the finest cuboid serves fan-ins up to 7, {sex} those up to 1 at first: scales are the sum of the roots over each root
query("plan_weighted_toy", f"{_ROUNDED} ({_golden_sql(T.TOY, {7: (1 + 7**0.5) / 7**0.5, 1: 1 + 7**0.5})})")(
    lambda spark, sf: _plan_rows(spark, P.plan_weighted(T.TOY, 1.0)).select("source", F.round("scale", 9).alias("scale"), F.round("worst_variance", 9).alias("worst_variance"))
)


def _values(rows) -> str:
    return "(values " + ", ".join("(" + ", ".join(map(repr, r)) + ")" for r in rows) + ")"


def _choice_sql(p: P.ReleasePlan) -> str:
    return f"select child, parent, fan_in from (select child, parent, fan_in, row_number() over (partition by child order by fan_in, parent) as r from ({_edges_sql(p.schema)}) where parent in ({', '.join(map(str, p.sources))})) where r = 1"


@query("plan_cheapest_source", _choice_sql(plan("ord4")))
def plan_cheapest_source(spark, sf):
    from pyspark.sql import Window as W

    own = spark.createDataFrame([(m,) for m in plan("ord4").sources], "parent int")
    e = G.lattice_edges(spark, ORD4.schema).join(F.broadcast(own), "parent", "left_semi")
    return e.withColumn("r", F.row_number().over(W.partitionBy("child").orderBy("fan_in", "parent"))).where("r = 1").select("child", "parent", "fan_in")


@query("plan_cheapest_min_by", _choice_sql(plan("ord4")))
def plan_cheapest_min_by(spark, sf):
    own = spark.createDataFrame([(m,) for m in plan("ord4").sources], "parent int")
    e = G.lattice_edges(spark, ORD4.schema).join(F.broadcast(own), "parent", "left_semi")
    return e.groupBy("child").agg(F.min(F.struct("fan_in", "parent")).alias("b")).select("child", "b.parent", "b.fan_in")


query("publish_semi", f"select distinct child from ({_edges_sql(ORD4.schema)}) where parent in (7, 11)")(
    lambda spark, sf: G.lattice_nodes(spark, ORD4.schema).select(F.col("cuboid").alias("child")).join(G.lattice_edges(spark, ORD4.schema).where("parent in (7, 11)"), "child", "left_semi")
)
query("not_derivable_anti", f"select cast(range as int) as child from range(16) where range not in (select child from ({_edges_sql(ORD4.schema)}) where parent in (7, 11))")(
    lambda spark, sf: G.lattice_nodes(spark, ORD4.schema).select(F.col("cuboid").alias("child")).join(G.lattice_edges(spark, ORD4.schema).where("parent in (7, 11)"), "child", "left_anti")
)
query("plan_intersect", "select unnest([5, 7]) as source")(
    lambda spark, sf: _plan_rows(spark, plan("toy_four")).select("source").intersect(_plan_rows(spark, plan("toy_two")).select("source"))
)
query("plan_sources_array", "select [1, 3, 5, 7] as sources")(lambda spark, sf: _plan_rows(spark, plan("toy_four")).agg(F.array_sort(F.collect_list("source")).alias("sources")))


def _costs() -> dict[str, P.ReleasePlan]:
    s = ORD4.schema
    return {"direct_all": plan("ord4_all"), "finest_only": plan("ord4_finest"), "min_worst": plan("ord4"), "most_precise": L.plan_for("most_precise", s, 1.0), "weighted": plan("ord4_weighted")}


def _cost_sql(theta: float) -> str:
    parts = [f"select '{n}' as plan, child, parent, fan_in * 2 * pow(scale, 2) as variance from ({_edges_sql(ORD4.schema)}) join {_values([(m, x) for m, x in p.scales.items()])} s(parent_, scale) on parent = parent_" + (" where child = parent" if n == "direct_all" else "") for n, p in _costs().items()]
    return f"with v as (select plan, child, min(variance) as variance from ({S.union(parts)}) group by all) select plan, round(max(variance), 6) as worst_variance, round(avg(variance), 6) as mean_variance, count(*) filter (variance <= {theta} * (1 + 1e-12)) as precise from v group by plan"


query("plan_cost_table", _cost_sql(200.0))(
    lambda spark, sf: measures.plan_summary(spark, _costs(), 200.0).select("plan", F.round("worst_variance", 6).alias("worst_variance"), F.round("mean_variance", 6).alias("mean_variance"), "precise")
)


@query("precise_count", f"select count(*) filter (variance <= 40) as precise from (select child, min(fan_in * 8.0) as variance from ({_edges_sql(T.TOY)}) where parent in (5, 7) group by child)")
def precise_count(spark, sf):
    return measures.precise_cuboids(measures.planned_variance(spark, plan("toy_two")), 40.0).agg(F.count("*").alias("precise"))


#: Objectives that the greedy planners are known to reach: worst variance, and precise cuboids at a threshold of 50.
REACHED = {(2, 2, 2): (16.0, 8.0), (2, 7, 5): (64.0, 6.0), (3, 2, 7): (48.0, 8.0), (9, 2, 4): (64.0, 6.0)}


def _ratio_sql() -> str:
    reached, parts = _values([(str(c), w, p) for c, (w, p) in REACHED.items()]), []
    for cube in T.SMALL:
        ctes, cards = S.observed(cube)
        shown = " || ', ' || ".join(cards)
        worst, precise = (f"(select best from ({_subset_sql(cube.schema, theta, cards)}))" for theta in (None, 50.0))
        parts.append("select * from (" + S.with_(ctes, f"select k as cards, round(w::double / {worst}, 9) as worst_ratio, round(p::double / {precise}, 9) as precise_ratio from {reached} r(k, w, p) where k = '(' || {shown} || ')'") + ")")
    return S.union(parts)


@query("approx_ratio_3d", _ratio_sql())
def approx_ratio_3d(spark, sf):
    """Of the lattices over the domains that the lines have."""
    rows = []
    for cube in T.SMALL:
        s = C.observed(cube.facts(spark, sf), cube.schema)
        rows.append((str(s.cards), round(float(P.approximation_ratio(s)), 9), round(float(P.approximation_ratio(s, theta=50.0)), 9)))
    return spark.createDataFrame(rows, "cards string, worst_ratio double, precise_ratio double")


# reconciliation
def _noisy(cube, p, release):
    return lambda spark, sf: L.frozen(L.noisy_sources(L.exact_sources(cube.facts(spark, sf), cube.schema, p.sources), p, noise(release)), "noisy")


def _hat_sql(cube, p, release, weighted=False):
    return S.with_([*S.release(cube, p, release), *S.reconciled(p, weighted=weighted)], "select cuboid, cell, round(value, 3) as reconciled from hat")


def _hat(cube, name, release, how=R.reconcile_l2, **more):
    return lambda spark, sf: as_double(how(_noisy(cube, plan(name), release)(spark, sf), plan(name), **more), "reconciled", 3)


for _key, _cube, _plan in (("l2_li3", "li3", "li3"), ("l2_ord4", "ord4", "ord4"), ("direct_all_li3", "li3", "li3_all"), ("l2_conv2", "conv2", "conv2"), ("l2_emb1", "emb1", "emb1")):
    query(f"reconcile_{_key}", _hat_sql(CUBES[_cube], plan(_plan), f"rec_{_key}"))(_hat(CUBES[_cube], _plan, f"rec_{_key}"))
# by levels, as the reference: some of its cells are halfway between thousandths, where the last bit decides
query("reconcile_two_sources", _hat_sql(ORD4, plan("ord4_pair"), "rec_two_sources"))(_hat(ORD4, "ord4_pair", "rec_two_sources", method="levels"))
query("reconcile_residual_li3", _hat_sql(LI3, plan("li3"), "rec_l2_li3"))(_hat(LI3, "li3", "rec_l2_li3", method="residual"))
for _key, _cube, _plan in (("li3", "li3", "li3"), ("ord4", "ord4", "ord4")):
    query(f"reconcile_levels_{_key}", _hat_sql(CUBES[_cube], plan(_plan), f"rec_l2_{_key}"))(_hat(CUBES[_cube], _plan, f"rec_l2_{_key}", method="levels"))
query("reconcile_tensor_li3", _hat_sql(LI3, plan("li3"), "rec_l2_li3"))(_hat(LI3, "li3", "rec_l2_li3", dense.reconcile_in_one_task))
query("reconcile_dense_toy", _hat_sql(TOY, plan("toy_four"), "rec_toy"))(
    lambda spark, sf: as_double(dense.reconcile_in_one_task(L.noisy_sources(L.exact_sources(T.toy_facts(spark), T.TOY, plan("toy_four").sources), plan("toy_four"), noise("rec_toy")), plan("toy_four"), how="dense"), "reconciled", 3)
)
query("reconcile_weighted_li3", _hat_sql(LI3, plan("li3_weighted"), "rec_w", True))(_hat(LI3, "li3_weighted", "rec_w", weighted=True))
query("tree_chain_reconcile", _hat_sql(LI3, plan("li3_chain"), "rec_chain"))(_hat(LI3, "li3_chain", "rec_chain"))
query("reconcile_rounded", _hat_sql(LI3, plan("li3"), "rec_round").replace("round(value, 3)", "cast(round(round(value, 6)) as bigint)"))(
    lambda spark, sf: R.rounded(R.reconcile_l2(_noisy(LI3, plan("li3"), "rec_round")(spark, sf), plan("li3")).withColumn("value", F.round("value", 6))).withColumnRenamed("value", "reconciled")
)
query(
    "reconcile_integers_li3",
    S.with_([*S.release(LI3, plan("li3"), "rec_l2_li3"), *S.reconciled(plan("li3")), ("fine", "select cell, cast(round(round(value, 6)) as bigint) as value from hat where cuboid = 7")], S.union(f"select {m} as cuboid, cast({LI3.schema.project_sql(7, m, other=True)} as bigint) as cell, cast(sum(value) as bigint) as reconciled from fine group by all" for m in range(8))),
)(lambda spark, sf: R.rounded_from_finest(R.reconcile_l2(_noisy(LI3, plan("li3"), "rec_l2_li3")(spark, sf), plan("li3")).withColumn("value", F.round("value", 6)), LI3.schema, range(8)).withColumnRenamed("value", "reconciled"))

RELEASES = 40
_EDGES = P.equal_noise(T.TOY, [7, 0], 1.0)
_tn = S.laplace(S.uniform("t.range", "c.cuboid", "c.cell", release="reconcile-trials"), "2.0")


@query(
    "reconcile_trials",
    f"""with y as (select t.range as trial, c.cuboid, c.cell, {_tn} as value from range({RELEASES}) t cross join (select 7 as cuboid, range as cell from range(70) union all select 0, 0) c),
a as (select trial, sum(value) filter (cuboid = 7) as s, sum(value) filter (cuboid = 0) as z from y group by trial)
select trial, 0 as cuboid, round((70 * z + s) / 71, 6) as total, 1 as n from a union all select trial, 7, round((70 * z + s) / 71, 6), 70 from a""",
)
def reconcile_trials(spark, sf):
    """Many releases of the finest cuboid and the total, reconciled as groups; totals of both by trial."""
    n = noise("reconcile-trials")
    cells = spark.range(70).select(F.lit(7).alias("cuboid"), F.col("id").alias("cell")).unionByName(spark.range(1).select(F.lit(0).alias("cuboid"), F.col("id").alias("cell")))
    y = n.attach(spark.range(RELEASES).withColumnRenamed("id", "trial").crossJoin(cells)).select("trial", "cuboid", "cell", laplace(n.uniform("trial", "cuboid", "cell"), 2.0).alias("value"))
    return dense.reconcile_trials(y, _EDGES).where("cuboid in (0, 7)").groupBy("trial", "cuboid").agg(F.round(F.sum("value"), 6).alias("total"), F.count("*").cast("int").alias("n"))


query("consistency_gap", S.with_([*S.release(LI3, plan("li3"), "gap"), *S.reconciled(plan("li3"))], f"select child, parent, 0.0::double as max_gap from ({_edges_sql(LI3.schema)}) where bit_count(parent) = bit_count(child) + 1"))(
    lambda spark, sf: R.consistency_gap(R.reconcile_l2(_noisy(LI3, plan("li3"), "gap")(spark, sf), plan("li3")), LI3.schema).withColumn("max_gap", F.round("max_gap", 6))
)
query(
    "consistency_gap_raw",
    S.with_(
        S.release(LI3, plan("li3"), "gap"),
        S.union(f"select child, parent, max(abs(cast(r.value as double) - cast(t.value as double))) as max_gap from (select {c} as child, {p} as parent, {LI3.schema.project_sql(p, c, other=True)} as cell, sum(value) as value from released where cuboid = {p} group by all) t join released r on r.cuboid = {c} and r.cell = t.cell group by all" for p in range(8) for c in range(8) if c & ~p == 0 and (c ^ p).bit_count() == 1).replace("max(abs(", "round(max(abs(").replace("as double))) as", "as double))), 6) as"),
    ),
)(lambda spark, sf: R.consistency_gap(L.derived(_noisy(LI3, plan("li3"), "gap")(spark, sf), plan("li3")), LI3.schema).withColumn("max_gap", F.round("max_gap", 6)))


@query("lp_distance", S.with_([*S.release(LI3, plan("li3"), "gap"), *S.reconciled(plan("li3")), ("d", "select abs(cast(n.value as double) - h.value) as d from noisy n join hat h on n.cuboid = h.cuboid and n.cell = h.cell")], "select 1.0::double as p, round(sum(d), 4) as distance from d union all select 2.0, round(sqrt(sum(d * d)), 4) from d union all select 'inf'::double, round(max(d), 4) from d"))
def lp_distance(spark, sf):
    noisy = _noisy(LI3, plan("li3"), "gap")(spark, sf)
    hat = R.reconcile_l2(noisy, plan("li3"))
    out = None
    for p in (1.0, 2.0, float("inf")):
        one = R.lp_distance(noisy, hat, p).withColumn("distance", F.round("distance", 4))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["lp_distance_udaf"], ORACLES["lp_distance_udaf"] = (lambda spark, sf: _lp_udaf(spark, sf)), ORACLES["lp_distance"]


def _lp_udaf(spark, sf):
    """lp_distance by the grouped aggregate."""
    from privcube.functions.aggregates import lp_norm

    noisy = _noisy(LI3, plan("li3"), "gap")(spark, sf)
    hat = R.reconcile_l2(noisy, plan("li3")).select("cuboid", "cell", F.col("value").alias("v2"))
    d = noisy.join(hat, ["cuboid", "cell"]).select((F.col("value").cast("double") - F.col("v2")).alias("d"))
    powers = spark.createDataFrame([(1.0,), (2.0,), (float("inf"),)], "p double")
    return d.crossJoin(F.broadcast(powers)).groupBy("p").agg(F.round(lp_norm("d", "p"), 4).alias("distance"))


def _norm(norm):
    def run(spark, sf):
        p = plan("toy_four")
        noisy = L.noisy_sources(L.exact_sources(T.toy_facts(spark), T.TOY, p.sources), p, noise("rec_toy"))
        s = LP.reconcile_norm(LP.collected(noisy, p), p, norm)
        rows = [(m, c, round(float(v), 4), round(float(s.objective), 4), round(float(s.gap), 4)) for m, x in sorted(s.cells.items()) for c, v in enumerate(x)]
        return spark.createDataFrame(rows, "cuboid int, cell long, reconciled double, objective double, gap double")

    return run


query("reconcile_linf_toy")(_norm("linf"))
query("reconcile_l1_toy")(_norm("l1"))


@query("baseline_linf_all")
def baseline_linf_all(spark, sf):
    """All cuboids noised, then the least largest change: the related method."""
    p = P.direct_all(LINES3.schema, 1.0)
    s = LP.reconcile_norm(LP.collected(L.noisy_sources(L.exact_sources(LINES3.facts(spark, sf), LINES3.schema, p.sources), p, noise("linf_all")), p), p, "linf")
    return spark.createDataFrame([(m, c, float(v)) for m, x in sorted(s.cells.items()) for c, v in enumerate(x)], "cuboid int, cell long, reconciled double")


def _predicted_sql(p: P.ReleasePlan, cards=None) -> str:
    s = p.schema
    finest = s.cell_count(s.finest) if cards is None else f"({S.product(cards, str(s.finest))})"
    less = [c - 1 for c in s.cards] if cards is None else [f"({c} - 1)" for c in cards]
    cards = cards or s.cards
    size = lambda m: S.product(less, m)
    free = lambda m: S.product(cards, f"(~({m}))")
    return f"""with src as (select * from {_values([(m, x) for m, x in p.scales.items()])} t(c, scale)),
comp as (select r.range as k, {size('r.range')} / sum({free('c')} / (2 * scale * scale)) as v from range({1 << s.d}) r join src on r.range & c = r.range group by r.range),
raw as (select child, min(fan_in * 2 * scale * scale) as variance from ({_edges_sql(s, cards)}) join src on parent = c group by child)
select child as cuboid, round(any_value(cast(variance as double)), 6) as raw, round(any_value(pow({free('child')}, 2)) / {finest} * sum(v), 6) as reconciled from raw join comp on k & child = k group by child"""


_STRATEGIES = {"finest_only": [7], "direct_all": list(range(8)), "four": plan("toy_four").sources, "two": plan("toy_two").sources}


def _workload_sql() -> str:
    """Mean and largest expected squared error from the closed form of each cuboid's variance."""
    ctes, cards = S.observed(LINES3)
    cells, n_cells = S.product(cards, "cuboid"), " * ".join(f"({c} + 1)" for c in cards)
    parts = [f"select '{n}' as strategy, round((sum({cells} * reconciled) / ({n_cells}))::double, 4) as mean_squared_error, round(max(reconciled), 4) as max_squared_error from ({_predicted_sql(P.equal_noise(LINES3.schema, own, 1.0), cards)})" for n, own in _STRATEGIES.items()]
    return S.with_(ctes, S.union(parts))


@query("baseline_workload_matrix", _workload_sql())
def baseline_workload_matrix(spark, sf):
    """Strategy matrices of equal noise, answered by least squares over all cells of all cuboids, on the domains that the lines have."""
    schema = C.observed(LINES3.facts(spark, sf), LINES3.schema)
    rows = [(n, *(round(x, 4) for x in dense.workload_error(schema, own, 1.0))) for n, own in _STRATEGIES.items()]
    return spark.createDataFrame(rows, "strategy string, mean_squared_error double, max_squared_error double")


query("dense_cost_table", S.union(f"select '{n}' as cube, {c.schema.n_cells}::bigint as cells, {c.schema.n_cells * c.schema.cell_count(c.schema.finest)}::bigint as entries, {8 * c.schema.n_cells * c.schema.cell_count(c.schema.finest)}::bigint as bytes" for n, c in CUBES.items()))(
    lambda spark, sf: spark.createDataFrame([dense.dense_cost(n, c.schema) for n, c in CUBES.items()], "cube string, cells long, entries long, bytes long")
)


@query("predicted_variance_l2", _predicted_sql(plan("ord4")))
def predicted_variance_l2(spark, sf):
    p = plan("ord4")
    return spark.createDataFrame([(m, round(p.variance(m), 6), round(v, 6)) for m, v in sorted(P.predicted_variance_l2(p).items())], "cuboid int, raw double, reconciled double")


_GAIN = ("toy8", "ord4", "census8")


def _gain_sql() -> str:
    """Mean and largest standard deviation of the reconciled cells of either plan, from their closed form."""
    parts = []
    for c in _GAIN:
        one, other = (f"(select avg(sqrt(reconciled)) as a, max(sqrt(reconciled)) as m from ({_predicted_sql(p(CUBES[c].schema, 1.0))}))" for p in (P.plan_min_worst, P.plan_weighted))
        parts.append(f"select '{c}' as cube, round(1 - (select m from {other}) / (select m from {one}), 4) as max_gain, round(1 - (select a from {other}) / (select a from {one}), 4) as avg_gain")
    return S.union(parts)


@query("unequal_noise_gain", _gain_sql())
def unequal_noise_gain(spark, sf):
    """By how much unequal noise with weighted reconciliation lowers the expected error of min_worst, reconciled."""
    rows = []
    for c in _GAIN:
        v = [[x**0.5 for x in P.predicted_variance_l2(p(CUBES[c].schema, 1.0)).values()] for p in (P.plan_min_worst, P.plan_weighted)]
        rows.append((c, round(1 - max(v[1]) / max(v[0]), 4), round(1 - (sum(v[1]) / len(v[1])) / (sum(v[0]) / len(v[0])), 4)))
    return spark.createDataFrame(rows, "cube string, max_gain double, avg_gain double")


# measures
def _errors(cube, p, release):
    def run(spark, sf):
        exact = C.densified(C.exact_cube(cube.facts(spark, sf), cube.schema, p.published).withColumnRenamed("cnt", "value"), cube.schema, p.published)
        return measures.cell_error(L.released(cube.facts(spark, sf), p, noise(release)), exact)

    return run


_ERR = [*S.release(LI3, plan("li3"), "err"), *S.errors(LI3, range(8))]
query("cuboid_error", S.with_(_ERR, "select cuboid, cast(dim_count as int) as dim_count, round(cuboid_error, 4) as cuboid_error from cub"))(
    lambda spark, sf: measures.cuboid_error(_errors(LI3, plan("li3"), "err")(spark, sf)).withColumn("cuboid_error", F.round("cuboid_error", 4))
)
query("error_summary", S.with_(_ERR, "select round(max(cuboid_error), 4) as max_error, round(avg(cuboid_error), 4) as avg_error, round(median(cuboid_error), 4) as median_error, round(stddev_samp(cuboid_error), 4) as sd_error, arg_max(cuboid, cuboid_error) as worst_cuboid from cub"))(
    lambda spark, sf: measures.cuboid_error(_errors(LI3, plan("li3"), "err")(spark, sf)).agg(
        F.round(F.max("cuboid_error"), 4).alias("max_error"), F.round(F.avg("cuboid_error"), 4).alias("avg_error"), F.round(F.median("cuboid_error"), 4).alias("median_error"), F.round(F.stddev_samp("cuboid_error"), 4).alias("sd_error"), F.max_by("cuboid", "cuboid_error").alias("worst_cuboid")
    )
)
query("relative_error", S.with_([*S.release(LI3, plan("li3"), "err"), *S.errors(LI3, range(8))[:2]], "select r.cuboid, round(avg(abs(cast(r.value as double) - t.value) / greatest(t.value, 1)), 6) as err from released r join truth t on r.cuboid = t.cuboid and r.cell = t.cell group by all"))(
    lambda spark, sf: measures.relative_error(
        L.released(LI3.facts(spark, sf), plan("li3"), noise("err")), C.densified(C.exact_cube(LI3.facts(spark, sf), LI3.schema).withColumnRenamed("cnt", "value"), LI3.schema, range(8))
    ).groupBy("cuboid").agg(F.round(F.avg("err"), 6).alias("err"))
)
query("error_full_outer", S.with_([*S.release(LI3, plan("li3"), "err"), ("tr", S.exact(LI3, range(8)))], "select cuboid, round(avg(abs(coalesce(cast(r.value as double), 0) - coalesce(t.value, 0))), 4) as err from released r full join tr t using (cuboid, cell) group by cuboid"))(
    lambda spark, sf: measures.error_sparse(L.released(LI3.facts(spark, sf), plan("li3"), noise("err")), C.exact_cube(LI3.facts(spark, sf), LI3.schema).withColumnRenamed("cnt", "value")).groupBy("cuboid").agg(F.round(F.avg("err"), 4).alias("err"))
)


@query("rank_cuboid_error", S.with_(_ERR, "select cuboid, rank() over o as place, dense_rank() over o as dense_place, round(percent_rank() over o, 6) as share, ntile(4) over o as quarter from cub window o as (order by round(cuboid_error, 4) desc, cuboid)"))
def rank_cuboid_error(spark, sf):
    from pyspark.sql import Window as W

    o = W.orderBy(F.desc(F.round("cuboid_error", 4)), "cuboid")
    e = measures.cuboid_error(_errors(LI3, plan("li3"), "err")(spark, sf))
    return e.select("cuboid", F.rank().over(o).alias("place"), F.dense_rank().over(o).alias("dense_place"), F.round(F.percent_rank().over(o), 6).alias("share"), F.ntile(4).over(o).alias("quarter"))


_BOUNDS = [(e, *measures.bound_linf(96, 4, 1.0, e), *measures.bound_linf(96, 4, 1.0, e, True)[:1], *measures.bound_l1(96, 4, 1.0, e)) for e in (4.0, 8.0, 16.0)]
query("error_bounds", "select eta, 96 * 4 * eta as bound, round(least(1, 96 * exp(-eta / 2)), 12) as delta_linf, 96 * 4 * eta + 96 as bound_integral, round(pow(eta / (2 * exp(eta / 2 - 1)), 96), 12) as delta_l1 from (values (4.0::double), (8.0), (16.0)) e(eta)")(
    lambda spark, sf: spark.createDataFrame([(e, b, round(d, 12), bi, round(d1, 12)) for e, b, d, bi, _, d1 in _BOUNDS], "eta double, bound double, delta_linf double, bound_integral double, delta_l1 double")
)

TRIALS = 400
_trial = S.laplace(S.uniform("t.range", "c.range", release="trials"), "2.0")


def _trials(spark) -> DataFrame:
    """The {returnflag, linestatus} source's noise over trials."""
    n = noise("trials")
    d = n.attach(spark.range(TRIALS).withColumnRenamed("id", "trial").crossJoin(spark.range(6).withColumnRenamed("id", "cell")))
    return d.select("trial", F.lit(3).alias("cuboid"), "cell", laplace(n.uniform("trial", "cell"), 2.0).alias("value"))


query("sum_over_set_variance", f"select round(var_samp(s), 4) as variance from (select t.range, sum({_trial}) as s from range({TRIALS}) t cross join range(6) c where c.range < 4 group by t.range)")(
    lambda spark, sf: measures.variance_of_sum(_trials(spark), spark.createDataFrame([(3, k) for k in range(4)], "cuboid int, cell long")).select(F.round("variance", 4).alias("variance"))
)
query("unbiased_trials", f"select c.range as cell, count(*) as trials, round(avg({_trial}), 4) as mean, round(var_samp({_trial}), 4) as variance from range({TRIALS}) t cross join range(6) c group by c.range")(
    lambda spark, sf: _trials(spark).groupBy("cell").agg(F.count("*").alias("trials"), F.round(F.avg("value"), 4).alias("mean"), F.round(F.var_samp("value"), 4).alias("variance"))
)
