"""Operator keys: projections, joins, aggregations, windows, sets, scalar functions, sinks, SQL, online and streams."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from privcube import functions as fns
from privcube.functions import registry
from privcube.operators import budget
from privcube.operators import cells as C
from privcube.operators import online as O
from privcube.operators import release as L
from privcube.plans import lattice as G
from privcube.plans import release_plan as P
from privcube.plans.schema import CubeSchema, Dimension
from privcube.sources import sinks
from privcube.sources import tables as T
from privcube.sources import uniform
from privcube.streaming import windows as SW
from privcube.workloads import sqltext as S
from privcube.workloads.core import CUBES, LI3, ORD4, _edges_sql, as_double, noise, plan

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return put


def table(spark, sf, name, *columns) -> DataFrame:
    return T.scan(spark, sf, name, *columns)


# projections, filters, predicates
query("band_quantity", "select cast(floor((l_quantity - 1) * 16 / 50) as int) as band, count(*) as n from lineitem group by all")(
    lambda spark, sf: table(spark, sf, "lineitem", "l_quantity").groupBy(F.floor((F.col("l_quantity") - 1) * 16 / 50).cast("int").alias("band")).agg(F.count("*").alias("n"))
)
query("domain_filter", "select c_mktsegment as segment, count(*) as n from customer where c_mktsegment in ('BUILDING', 'MACHINERY') group by all")(
    lambda spark, sf: table(spark, sf, "customer", "c_mktsegment").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count("*").alias("n"))
)


def _cells(spark, sf):
    return C.exact_cube(LI3.facts(spark, sf), LI3.schema)


query("slice_cell", "select l_linestatus as linestatus, count(*) as cnt from lineitem where l_returnflag = 'N' group by all")(lambda spark, sf: C.cube_lookup(_cells(spark, sf), LI3.schema, 3, returnflag="N").select("linestatus", "cnt"))
query("dice_cells", "select l_returnflag as returnflag, cast(l_linenumber as varchar) as linenumber, count(*) as cnt from lineitem where l_linenumber between 2 and 4 and l_returnflag like 'A%' group by all")(
    lambda spark, sf: LI3.schema.decode(_cells(spark, sf).where("cuboid = 5")).where("cast(linenumber as int) between 2 and 4 and returnflag like 'A%'").select("returnflag", "linenumber", "cnt")
)
query("doc4_null_member", "select case when quality is null then 2 else quality end as ordinal, count(*) as n from documents left join labels on documents.doc_id = labels.doc_id group by all")(
    lambda spark, sf: CUBES["doc4"].facts(spark, sf).select(F.expr(CUBES["doc4"].schema.dims[3].ordinal_sql()).cast("int").alias("ordinal")).groupBy("ordinal").agg(F.count("*").alias("n"))
)

# joins
query("fact_star_ord4", f"select r_name as region, o_orderstatus as status, count(*) as n from {T.ORDERS} group by all")(lambda spark, sf: ORD4.facts(spark, sf).groupBy(F.col("r_name").alias("region"), F.col("o_orderstatus").alias("status")).agg(F.count("*").alias("n")))


def _lines(how):
    def run(spark, sf):
        li, o = table(spark, sf, "lineitem", "l_orderkey", "l_quantity"), table(spark, sf, "orders", "o_orderkey", "o_orderpriority")
        return li.join(o.hint(how), F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_orderpriority").alias("priority")).agg(F.sum("l_quantity").alias("quantity"))

    return run


_LINES = "select o_orderpriority as priority, sum(l_quantity) as quantity from lineitem join orders on l_orderkey = o_orderkey group by all"
query("join_line_orders", _LINES)(_lines("merge"))
query("join_line_orders_hash", _LINES)(_lines("shuffle_hash"))
query("doc4_cube", S.with_(S.facts(CUBES["doc4"]), f"select cuboid, cell, value as cnt from ({S.exact(CUBES['doc4'], [9])})"))(lambda spark, sf: C.exact_cuboid(CUBES["doc4"].facts(spark, sf), CUBES["doc4"].schema, 9))
_BANDS = [(0, 0.0, 10.0), (1, 10.0, 20.0), (2, 20.0, 35.0), (3, 35.0, 51.0)]
_BAND_SQL = ", ".join(f"({b}, {lo}::double, {hi}::double)" for b, lo, hi in _BANDS)
query("band_range_join", f"select band, count(*) as n from lineitem join (values {_BAND_SQL}) b(band, lo, hi) on l_quantity >= lo and l_quantity < hi group by band")(
    lambda spark, sf: table(spark, sf, "lineitem", "l_quantity").join(F.broadcast(spark.createDataFrame(_BANDS, "band int, lo double, hi double")), F.expr("l_quantity >= lo and l_quantity < hi")).groupBy("band").agg(F.count("*").alias("n"))
)


@query("request_asof_budget", "select event_id, (select 2.0 - sum(epsilon) from (values (10, 0.5::double), (200, 0.25), (5000, 1.0)) l(since, epsilon) where since <= event_id) as remaining from events")
def request_asof_budget(spark, sf):
    """What was left when each request came: the last ledger row at or before it, by a window over both."""
    ledger = spark.createDataFrame([(10, 1.5), (200, 1.25), (5000, 0.25)], "event_id long, left_ double").withColumn("kind", F.lit(0))
    asked = table(spark, sf, "events", "event_id").withColumn("left_", F.lit(None).cast("double")).withColumn("kind", F.lit(1))
    # ordered by blocks of ids, each with the last ledger row before it, so that no task holds all requests
    block = 1_000
    both = asked.unionByName(ledger).withColumn("block", F.floor(F.col("event_id") / block))
    before = ledger.select(F.floor(F.col("event_id") / block).alias("b2"), "event_id", "left_")
    blocks = both.select("block").distinct().join(F.broadcast(before), F.col("b2") < F.col("block"), "left").groupBy("block").agg(F.max_by("left_", "event_id").alias("so_far"))
    o = W.partitionBy("block").orderBy("event_id", "kind")
    out = both.withColumn("here", F.last("left_", ignorenulls=True).over(o)).join(F.broadcast(blocks), "block")
    return out.where("kind = 1").select("event_id", F.coalesce("here", "so_far").alias("remaining"))


# aggregations
_AREAS = ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]
query("crosstab_2d", "select o_orderstatus as status, " + ", ".join(f"count(*) filter (r_name = '{r}') as {r.lower().replace(' ', '_')}" for r in _AREAS) + f" from {T.ORDERS} group by all")(
    lambda spark, sf: ORD4.facts(spark, sf).groupBy(F.col("o_orderstatus").alias("status")).pivot("r_name", _AREAS).agg(F.count("o_orderkey")).na.fill(0).toDF("status", *[r.lower().replace(" ", "_") for r in _AREAS])
)
query("domain_cardinality", "select count(distinct r_name) as regions, count(distinct n_name) as nations from region join nation on n_regionkey = r_regionkey")(
    lambda spark, sf: table(spark, sf, "region").join(table(spark, sf, "nation"), F.col("n_regionkey") == F.col("r_regionkey")).agg(F.countDistinct("r_name").alias("regions"), F.approx_count_distinct("n_name", 0.01).alias("nations"))
)
_ORD4_CARDS, _ORD4_EACH = S.observed(ORD4)


@query("cell_counts", S.with_(_ORD4_CARDS, f"select cast(range as int) as cuboid, ({S.product(_ORD4_EACH, 'range')})::bigint as cell_count from range(16)"))
def cell_counts(spark, sf):
    """Cells of every cuboid over the domains that the orders have."""
    s = C.observed(ORD4.facts(spark, sf), ORD4.schema)
    kept = spark.createDataFrame([(m, i, s.cards[i]) for m in s.masks for i in s.kept(m)] + [(0, 0, 1)], "cuboid int, dim int, card int")
    return kept.groupBy("cuboid").agg(F.product("card").cast("long").alias("cell_count"))


query("having_nonempty", S.with_(S.facts(LI3), f"select cuboid, count(*) as n from ({S.exact(LI3, range(8))}) where value > 500 group by cuboid having count(*) > 1"))(
    lambda spark, sf: _cells(spark, sf).where("cnt > 500").groupBy("cuboid").agg(F.count("*").alias("n")).where("n > 1")
)

# windows
query("share_of_parent", "select flag, status, round(n * 100.0::double / sum(n) over (partition by flag), 4) as share from (select l_returnflag as flag, l_linestatus as status, count(*) as n from lineitem group by l_returnflag, l_linestatus)")(
    lambda spark, sf: table(spark, sf, "lineitem", "l_returnflag", "l_linestatus").groupBy(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).agg(F.count("*").alias("n"))
    .select("flag", "status", F.round(F.col("n") * 100.0 / F.sum("n").over(W.partitionBy("flag")), 4).alias("share"))
)
query("smooth_band", "with b as (select cast(floor((l_quantity - 1) * 16 / 50) as int) as band, count(*) as n from lineitem group by all) select band, round(avg(n) over (order by band range between 1 preceding and 1 following), 4) as smooth from b")(
    lambda spark, sf: QUERIES["band_quantity"](spark, sf).select("band", F.round(F.avg("n").over(W.orderBy("band").rangeBetween(-1, 1)), 4).alias("smooth"))
)
_TOP = S.with_(S.facts(LI3), f"select cuboid, cell, value as cnt from (select *, row_number() over (partition by cuboid order by value desc, cell) as r from ({S.exact(LI3, range(8))})) where r <= 3")
query("topk_cells", _TOP)(lambda spark, sf: _cells(spark, sf).withColumn("r", F.row_number().over(W.partitionBy("cuboid").orderBy(F.desc("cnt"), "cell"))).where("r <= 3").select("cuboid", "cell", "cnt"))
query("topk_cuboids", f"select cast(range as int) as cuboid, {S.product(CUBES['census8'].schema.cards, 'range')}::bigint as cell_count from range(256) order by 2 desc, 1 limit 5")(
    lambda spark, sf: G.lattice_nodes(spark, CUBES["census8"].schema).select("cuboid", "cell_count").orderBy(F.desc("cell_count"), "cuboid").limit(5)
)
query("offset_page", f"select cast(range as int) as cuboid, {S.product(CUBES['census8'].schema.cards, 'range')}::bigint as cell_count from range(256) order by 2 desc, 1 limit 5 offset 5")(
    lambda spark, sf: G.lattice_nodes(spark, CUBES["census8"].schema).select("cuboid", "cell_count").orderBy(F.desc("cell_count"), "cuboid").offset(5).limit(5)
)

# sets
query("stack_cuboids", S.with_(S.facts(LI3), f"select cuboid, count(*) as n from ({S.exact(LI3, [1, 2, 4])}) group by cuboid"))(
    lambda spark, sf: C.exact_cuboid(LI3.facts(spark, sf), LI3.schema, 1).unionByName(C.exact_cuboid(LI3.facts(spark, sf), LI3.schema, 2)).unionByName(C.exact_cuboid(LI3.facts(spark, sf), LI3.schema, 4)).groupBy("cuboid").agg(F.count("*").alias("n"))
)


@query("neighbour_diff", "select 'M' as sex, '60+' as age, '500k+' as salary")
def neighbour_diff(spark, sf):
    """Rows by which two neighbouring tables differ."""
    a = T.toy_facts(spark)
    b = spark.createDataFrame(list(T.TOY_ROWS[:-1]), a.schema)
    return a.exceptAll(b).unionByName(b.exceptAll(a))


# scalar functions
query("fn_bits", "select cast(range as int) as m, cast(bit_count(range) as int) as ones, cast(xor(range, 255) as int) as flipped, cast((range >> 2) & 1 as int) as third, cast(range & 15 as int) as low from range(256)")(
    lambda spark, sf: spark.range(256).select(F.col("id").cast("int").alias("m"), F.bit_count("id").cast("int").alias("ones"), F.col("id").cast("int").bitwiseXOR(255).alias("flipped"), F.getbit("id", F.lit(2)).cast("int").alias("third"), F.col("id").cast("int").bitwiseAND(15).alias("low"))
)
_FN = S.laplace(S.uniform("range", release="fn"), "3.0")
query("fn_noise_math", f"select range as id, cast(round({_FN}, 6) as decimal(28,6))::double as x from range(1000)")(lambda spark, sf: spark.range(1000).transform(lambda d: fns.noised(d, noise("fn"), 3.0, "id")))
query("fn_url_suffix", f"select {CUBES['page2'].schema.dims[0].expr} as suffix, count(*) as n from pages group by all")(lambda spark, sf: table(spark, sf, "pages", "url").groupBy(F.expr(CUBES["page2"].schema.dims[0].expr).alias("suffix")).agg(F.count("*").alias("n")))
query("fn_event_time", "select hour(ts)::int as hour_, (dayofweek(ts) + 1)::int as weekday_, quarter(ts)::int as quarter_, date_trunc('month', ts)::date as month_, count(*) as n from events group by all")(
    lambda spark, sf: table(spark, sf, "events", "ts").groupBy(F.hour("ts").alias("hour_"), F.dayofweek("ts").alias("weekday_"), F.quarter("ts").alias("quarter_"), F.trunc("ts", "month").alias("month_")).agg(F.count("*").alias("n"))
)


@query("fn_decode_map", "select l_returnflag || '/' || l_linestatus as pair, count(*) as cnt from lineitem group by all")
def fn_decode_map(spark, sf):
    d = LI3.schema.decode(_cells(spark, sf).where("cuboid = 3"))
    d = d.withColumn("m", F.map_from_arrays(F.array(F.lit("returnflag"), F.lit("linestatus")), F.array("returnflag", "linestatus")))
    return d.select(F.concat_ws("/", F.element_at("m", "returnflag"), F.element_at("m", "linestatus")).alias("pair"), "cnt")


query("fn_props_json", "select cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as n from events group by all")(
    lambda spark, sf: table(spark, sf, "events", "props").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n"))
)


# sources and sinks
def _uniform_sql(seed: int, cards: tuple[int, ...], rows: int) -> str:
    """The generator's mix in wide integers."""
    full = "18446744073709551616::uhugeint"
    out = []
    for i, c in enumerate(cards):
        start = (seed * 1_000_003 + i + 1) * 0x9E3779B97F4A7C15 % (1 << 64)
        x = f"((((range::uhugeint + {start}::uhugeint) % {full}) * {0xBF58476D1CE4E5B9}::uhugeint) % {full})::ubigint"
        y = f"((xor({x}, ({x}) >> 31)::uhugeint * {0x94D049BB133111EB}::uhugeint) % {full})::ubigint"
        out.append(f"cast(xor({y}, ({y}) >> 29) % {c} as int) as x{i}")
    return f"select {', '.join(f'x{i}' for i in range(len(cards)))}, count(*) as cnt from (select {', '.join(out)} from range({rows})) group by all"


@query("synthetic_uniform", _uniform_sql(5, (3, 4), 20_000))
def synthetic_uniform(spark, sf):
    """The Python data source, counted by cell of two dimensions."""
    uniform.register(spark)
    d = spark.read.format("uniform_cube").option("rows", "20000").option("cards", "3,4").option("seed", "5").load()
    return d.groupBy("x0", "x1").agg(F.count("*").alias("cnt"))


_SINK = S.with_(S.release(LI3, plan("li3"), "hybrid_li3"), "select cuboid, count(*) as n, round(cast(sum(value) as double), 4) as total from released group by all")


def _totals(cells: DataFrame) -> DataFrame:
    return cells.groupBy("cuboid").agg(F.count("*").alias("n"), F.round(F.sum(F.col("value").cast("decimal(38,6)")).cast("double"), 4).alias("total"))


def _release(spark, sf):
    return L.released(LI3.facts(spark, sf), plan("li3"), noise("hybrid_li3"))


for _format in ("csv", "json", "orc", "parquet"):
    query(f"sink_roundtrip_{_format}", _SINK)(lambda spark, sf, f=_format: _totals(sinks.round_trip(_release(spark, sf), f)))


@query("sink_partitioned", _SINK)
def sink_partitioned(spark, sf):
    path = sinks.scratch(spark, "release")
    sinks.write_release(_release(spark, sf), path)
    return _totals(sinks.read_release(spark, path, "cuboid int, cell long, value decimal(28,6)"))


@query("release_manifest", "select 'hybrid_li3' as release, 1.0::double as epsilon, 2::int as n_sources, '{\"3\": 2.0, \"7\": 2.0}' as scales")
def release_manifest(spark, sf):
    m = sinks.manifest_row(spark, L.manifest(plan("li3"), noise("hybrid_li3")))
    return m.select("release", "epsilon", "n_sources", F.lit(json.dumps({str(k): v for k, v in sorted(plan("li3").scales.items())})).alias("scales"))


# SQL surface
@query("sql_cube_view", "select l_returnflag as flag, l_linestatus as status, count(*) as cnt from lineitem group by all")
def sql_cube_view(spark, sf):
    LI3.schema.decode(_cells(spark, sf)).createOrReplaceTempView("privcube_li3")
    return spark.sql("select returnflag as flag, linestatus as status, cnt from privcube_li3 where cuboid = 3")


@query("sql_fan_in_function", _edges_sql(T.TOY))
def sql_fan_in_function(spark, sf):
    registry.register(spark, T.TOY)
    return spark.sql("select int(a.id) as child, int(b.id) as parent, cube_fan_in(int(a.id), int(b.id)) as fan_in from range(8) a join range(8) b on a.id & b.id = a.id")


@query("udtf_lattice", "select cast(range as int) as cuboid, cast(bit_count(range) as int) as dim_count, " + S.product((2, 7, 5), "range") + "::bigint as cell_count from range(8)")
def udtf_lattice(spark, sf):
    registry.register(spark, T.TOY)
    return spark.sql("select * from lattice_udtf('2,7,5')")


@query("udtf_base_cells", f"select range as other_cell, range // 35 as x0, range // 5 % 7 as x1, range % 5 as x2 from range(70) where {T.TOY.project_sql(7, 6, 'range', other=True)} = 11")
def udtf_base_cells(spark, sf):
    registry.register(spark, T.TOY)
    return spark.sql("select * from base_cells_udtf('2,7,5', 6, 11)")


# online requests
def _requests(spark, sf, d: int) -> DataFrame:
    """request_no, mask: the order of events, each asking for a cuboid by a mix of its number."""
    return table(spark, sf, "events", "event_id").select(F.col("event_id").alias("request_no"), F.pmod(F.col("event_id") * 7919 + F.col("event_id") * F.col("event_id"), F.lit(1 << d)).cast("int").alias("mask"))


#: Masks whose decisions are held before they are written, and up to which they are broadcast.
DECISIONS = 100_000


def answered(spark: SparkSession, requests: DataFrame, schema, epsilon: float, policy: O.Policy) -> DataFrame:
    """request_no, mask, action, spent, variance. Only the first request of a mask moves the state. First
    requests come to the state machine in order, a partition at a time, and its decisions are written
    in parts: the driver holds the sources, not the lattice. Later requests are answered from there."""
    first = requests.groupBy("mask").agg(F.min("request_no").alias("first"))
    state, rows, path, n = O.OnlineDecisions(schema, epsilon, policy), [], sinks.scratch(spark, "decisions"), 0

    def put() -> None:
        spark.createDataFrame(rows, "mask int, first long, action string, spent double, variance double").write.mode("append").parquet(path)
        rows.clear()

    for r in first.orderBy("first").toLocalIterator(prefetchPartitions=True):
        action, spent, variance, _ = state.decide(r["mask"])
        if action == O.DERIVED:
            del state.answered[r["mask"]]  # each mask comes once: only sources matter to the next ones
        rows.append((r["mask"], r["first"], action, float(spent), None if variance is None else float(variance)))
        n += 1
        if len(rows) >= DECISIONS:
            put()
    put()
    known = spark.read.schema("mask int, first long, action string, spent double, variance double").parquet(path)
    again = F.col("request_no") > F.col("first")
    out = requests.join(F.broadcast(known) if n <= DECISIONS else known, "mask")
    return out.select("request_no", "mask", F.when(again & (F.col("action") != O.REFUSED), O.HELD).otherwise(F.col("action")).alias("action"), F.when(again, 0.0).otherwise(F.round("spent", 9)).alias("spent"), F.round("variance", 6).alias("variance"))


#: Twenty dimensions of two to five values: more than 10^6 cuboids, of which only those asked for are ever named.
WIDE20 = CubeSchema(tuple(Dimension(f"x{i}", f"x{i}", integers=(0, 2 + i % 4)) for i in range(20)))


def decisions_sql(schema: CubeSchema, requests: str, epsilon: float, share: str, derive: str = "true") -> list[tuple[str, str]]:
    """CTEs up to known: mask, first, action, spent, variance, from requests (request_no, mask), by
    recursion over the first requests. share and derive: SQL of `used` (epsilon so far) and `v` (variance)."""
    fan = S.product(schema.cards, "xor(s.m, n.mask)")
    return [
        ("req", requests),
        ("f", "select mask, min(request_no) as first, row_number() over (order by min(request_no)) as k from req group by mask"),
        (
            "steps",
            f"""select 0::bigint as k, 0::integer as mask, 0::bigint as first, '' as action, 0.0::double as spent, null::double as variance, 0.0::double as used, []::struct(m integer, x double)[] as held
union all
select k, mask, first, action, case action when 'fresh' then share else 0.0 end, case action when 'fresh' then 2.0 / (share * share) when 'derived' then v end,
  used + case action when 'fresh' then share else 0.0 end, case action when 'fresh' then list_append(held, struct_pack(m := mask, x := 1.0::double / share)) else held end
from (select *, case when v is not null and (({derive}) or not can) then 'derived' when can then 'fresh' else 'refused' end as action
from (select *, share > 1e-12 and share <= {epsilon!r}::double - used + 1e-12 as can
from (select n.k, n.mask, n.first, p.used, p.held, ({share})::double as share,
  list_min([({fan})::double * 2.0 * s.x * s.x for s in p.held if s.m & n.mask = n.mask]) as v
from steps p join f n on n.k = p.k + 1)))""",
        ),
        ("known", "select mask, first, action, spent, variance from steps where k > 0"),
    ]


def _answers_sql(schema, d: int, epsilon: float, share: str, derive: str = "true") -> str:
    ctes = decisions_sql(schema, f"select event_id as request_no, cast((event_id * 7919 + event_id * event_id) % {1 << d} as integer) as mask from events", epsilon, share, derive)
    text = "select request_no, req.mask, case when request_no > first and action != 'refused' then 'held' else action end as action, case when request_no > first then 0.0 else round(spent, 9) end as spent, round(variance, 6) as variance from req join known on req.mask = known.mask"
    return S.with_(ctes, text).replace("with ", "with recursive ", 1)


_MIXED = CUBES["mixed8"].schema
query("online_session", _answers_sql(_MIXED, 8, 2.0, "2.0::double / 20"))(lambda spark, sf: answered(spark, _requests(spark, sf, 8), _MIXED, 2.0, O.fixed_share(20)))
query("online_geometric", _answers_sql(_MIXED, 8, 2.0, "(2.0::double - p.used) * 0.1::double"))(lambda spark, sf: answered(spark, _requests(spark, sf, 8), _MIXED, 2.0, O.geometric_share(0.1)))
query("online_threshold", _answers_sql(_MIXED, 8, 2.0, "2.0::double / 20", "v <= 50000"))(lambda spark, sf: answered(spark, _requests(spark, sf, 8), _MIXED, 2.0, O.threshold(50_000.0, 20)))
query("online_wide20", _answers_sql(WIDE20, 20, 2.0, "2.0::double / 20"))(lambda spark, sf: answered(spark, _requests(spark, sf, 20), WIDE20, 2.0, O.fixed_share(20)))

_BOUND = budget.binding("li3", LI3.schema, {}, {}, 1.0, budget.ADD_REMOVE, 1)


def _online_cells_sql() -> str:
    halves = P.ReleasePlan(LI3.schema, 1.0, {3: 2.0, 7: 2.0}, {})
    parts = [f"select {m} as cuboid, cast({LI3.schema.project_sql(p, m, other=True)} as bigint) as cell, cast(sum(value) as double) as noisy, '{a}' as action from noisy where cuboid = {p} group by all" for m, p, a in ((3, 3, "fresh"), (1, 3, "derived"), (7, 7, "fresh"), (6, 7, "derived"), (3, 3, "held"))]
    return S.with_([*S.facts(LI3), ("ex", S.exact(LI3, [3, 7])), ("de", S.densified(LI3.schema, [3, 7], "ex")), ("noisy", S.noisy(halves, "de", noise("online").bound_to(_BOUND).label))], S.union(parts))


@query("online_cells", _online_cells_sql())
def online_cells(spark, sf):
    """Five requests over a folder, with a restart after the third: the second session takes up the first one's state."""
    path, out = sinks.scratch(spark, "online"), None
    for part in ((3, 1, 7), (6, 3)):
        session = O.OnlineCubeSession(LI3.facts(spark, sf), LI3.schema, 1.0, O.fixed_share(2), noise("online"), path, facts_id="li3")
        for m in part:
            a = session.ask(m)
            if a.cells is not None:
                one = as_double(a.cells).withColumn("action", F.lit(a.action))
                out = one if out is None else out.unionByName(one)
    return out


# streams, each run over the whole table with availableNow
_CLOSED = "date_add(w, interval 1 day) <= (select max(ts) - interval 1 hour from events)"


@query("stream_tumbling", f"with e as (select date_trunc('day', ts) as w, event_type, count(*) as cnt from events group by all) select strftime(w, '%Y-%m-%d') as day, event_type, cnt from e where {_CLOSED}")
def stream_tumbling(spark, sf):
    return SW.tumbling_counts(spark, sf).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "cnt")


def _noisy_days_sql(days: int, release: str) -> str:
    """The calendar's windows up to the last closed one, by event type, with the noise of the stream."""
    u = S.laplace(S.uniform("strftime(w, '%Y-%m-%d')", "k", release=release), f"{days}.0")
    return f"""with d as (select timestamp '2024-01-01' + interval (range) day as w from range({31 - days})), t as (select * from (values (0, 'click'), (1, 'error'), (2, 'purchase'), (3, 'signup'), (4, 'view')) t(k, type)),
n as (select w, k, (select count(*) from events where event_type = type and ts >= w and ts < w + interval {days} day) as cnt from d cross join t
  where w + interval {days} day <= (select max(ts) - interval 1 hour from events))
select strftime(w, '%Y-%m-%d') as day, cast(k as int) as cell, cast(cast(cnt as decimal(28,6)) + cast(round({u}, 6) as decimal(28,6)) as double) as noisy from n"""


@query("stream_tumbling_noisy", _noisy_days_sql(1, "stream"))
def stream_tumbling_noisy(spark, sf):
    return SW.tumbling_released(spark, sf, noise("stream")).select("day", "cell", F.col("value").cast("double").alias("noisy"))


@query("stream_sliding_noisy", _noisy_days_sql(2, "stream-2"))
def stream_sliding_noisy(spark, sf):
    """Two-day windows by day: an event is in two, and the noise is twice as wide."""
    return SW.sliding_released(spark, sf, noise("stream-2")).select("day", "cell", F.col("value").cast("double").alias("noisy"))


@query("stream_sliding", "with e as (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as w, event_type from events) select strftime(w, '%Y-%m-%d') as day, event_type, count(*) as cnt from e where w + interval 2 day <= (select max(ts) - interval 1 hour from events) group by all")
def stream_sliding(spark, sf):
    return SW.sliding_counts(spark, sf).select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "cnt")


_SESSIONS = """with e as (select user_id, ts, coalesce(ts - lag(ts) over o > interval 6 hour, true)::int as new from events window o as (partition by user_id order by ts)),
s as (select user_id, ts, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from e)
select user_id, epoch_us(min(ts)) as start, epoch_us(max(ts) + interval 6 hour) as "end", count(*) as n from s group by user_id, k having max(ts) + interval 6 hour <= (select max(ts) - interval 1 hour from events)"""
query("stream_session_exact", _SESSIONS)(lambda spark, sf: SW.session_counts(spark, sf).select("user_id", F.unix_micros("start").alias("start"), F.unix_micros("end").alias("end"), "n"))

_STREAMED = decisions_sql(LI3.schema, "select event_id as request_no, cast((event_id * 7919) % 8 as integer) as mask from events", 1.0, "1.0::double / 3")
_decided = lambda columns: S.with_(_STREAMED, f"select {columns}mask, first, action, spent, variance from known").replace("with ", "with recursive ", 1)
query("stream_requests", _decided("0::bigint as batch_id, "))(lambda spark, sf: SW.streamed_requests(spark, sf, LI3.schema, noise("stream-requests")))
query("stream_requests_stateful", _decided(""))(lambda spark, sf: SW.stateful_requests(spark, sf, LI3.schema))
