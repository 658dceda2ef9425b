"""The given tables, and the cubes defined over them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.plans.schema import CubeSchema, Dimension

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def scan(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    out = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return out.select(*columns) if columns else out


def _listed(name: str, expr: str, *values, **more) -> Dimension:
    return Dimension(name, expr, values, **more)


def _range(name: str, expr: str, first: int, n: int, **more) -> Dimension:
    return Dimension(name, expr, integers=(first, n), **more)


RETURNFLAG = _listed("returnflag", "l_returnflag", "A", "N", "R")
LINESTATUS = _listed("linestatus", "l_linestatus", "F", "O")
LINENUMBER = _range("linenumber", "l_linenumber", 1, 7)
ORDERSTATUS = _listed("orderstatus", "o_orderstatus", "F", "O", "P")
PRIORITY = _listed("orderpriority", "o_orderpriority", "1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
SEGMENT = _listed("mktsegment", "c_mktsegment", "AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
REGION = _listed("region", "r_name", "AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
PTYPE = _listed("type", "p_type", "ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")

#: The worked example: its rows and domains are fixed values.
TOY_ROWS = (
    ("F", "21-30", "10-50k"), ("F", "21-30", "10-50k"), ("F", "31-40", "50-200k"), ("F", "41-50", "500k+"),
    ("M", "21-30", "10-50k"), ("M", "21-30", "50-200k"), ("M", "31-40", "50-200k"), ("M", "60+", "500k+"),
)
TOY = CubeSchema((
    _listed("sex", "sex", "M", "F"),
    _listed("age", "age", "0-10", "11-20", "21-30", "31-40", "41-50", "51-60", "60+"),
    _listed("salary", "salary", "0-10k", "10-50k", "50-200k", "200-500k", "500k+"),
))

ORDERS = "orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"
LINES = "lineitem join orders on l_orderkey = o_orderkey join part on l_partkey = p_partkey join customer on o_custkey = c_custkey"


@dataclass(frozen=True)
class Cube:
    """A schema over a FROM clause that Spark and the reference engine both read."""

    name: str
    schema: CubeSchema
    source: str
    where: str = ""

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """The joined facts. Small dimension tables are broadcast by their size; Spark prunes the columns."""
        words = self.source.replace("(", " ").replace(")", " ").split()
        text = self.source
        for t in sorted({w for w in words if w in TABLES}, key=len, reverse=True):
            view = f"v_{abs(hash(sf_dir)) % 10**8}_{t}"
            scan(spark, sf_dir, t).createOrReplaceTempView(view)
            text = " ".join(f"{view} {w}" if w == t else w for w in text.split())
        return spark.sql(f"select * from {text}{self.where}")

    def sql(self, *more: str) -> str:
        """The encoded facts in the reference engine's SQL: cell and the expressions of `more`."""
        columns = ", ".join([f"{self.schema.cell_sql(other=True)} as cell", *more])
        return f"select * from (select {columns} from {self.source}{self.where}) where cell is not null"


def toy_facts(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(TOY_ROWS), "sex string, age string, salary string")


TOY_SOURCE = "(values " + ", ".join(str(r) for r in TOY_ROWS) + ") as toy(sex, age, salary)"
_BAND = "case when {0} < {1} then 0 when {0} < {2} then 1 when {0} < {3} then 2 when {0} < {4} then 3 else 4 end"
HASH4A = _range("extra_a", "(7 * l_orderkey + 3 * l_partkey + l_linenumber) % 4", 0, 4)
HASH4B = _range("extra_b", "(5 * l_orderkey + l_suppkey + 2 * l_partkey) % 4", 0, 4)
_CENSUS = (
    _range("tax", "cast(round(l_tax * 100) as int)", 0, 9),
    _range("quantity_band", "cast(floor((l_quantity - 1) * 16 / 50) as int)", 0, 16),
    LINENUMBER,
    _range("size_band", "cast(floor((p_size - 1) * 15 / 50) as int)", 0, 15),
    PTYPE,
    SEGMENT,
    LINESTATUS,
    _range("expensive", "cast(o_totalprice >= 250000 as int)", 0, 2),
)

CUBES = {
    c.name: c
    for c in (
        Cube("toy8", TOY, TOY_SOURCE),
        Cube("li3", CubeSchema((RETURNFLAG, LINESTATUS, LINENUMBER)), "lineitem"),
        Cube("ord4", CubeSchema((ORDERSTATUS, PRIORITY, SEGMENT, REGION)), ORDERS),
        Cube("ev3", CubeSchema((_listed("event_type", "event_type", "click", "error", "purchase", "signup", "view"), _range("hour", "hour(ts)", 0, 24), _range("weekday", "dayofweek(ts)", 1, 7, other_expr="dayofweek(ts) + 1"))), "events"),
        Cube("doc4", CubeSchema((_listed("lang", "lang", "de", "en", "es", "fr"), _listed("source", "source", *[f"src{i}" for i in range(20)]), _range("length_band", _BAND.format("n_chars", 500, 1000, 2000, 4000), 0, 5), _range("quality", "quality", 0, 2, nulls="member"))), "documents left join labels on documents.doc_id = labels.doc_id"),
        Cube("conv2", CubeSchema((_listed("role", "role", "assistant", "system", "user"), _range("turn", "turn", 0, 8))), "conversations"),
        Cube("page2", CubeSchema((_listed("suffix", "coalesce(nullif(regexp_extract(url, '^[a-z]+://[^/]*[.](com|net|org)(/|$)', 1), ''), 'other')", "com", "net", "org", "other"), _range("length_band", _BAND.format("length(html)", 1000, 2000, 4000, 8000), 0, 5))), "pages"),
        Cube("emb1", CubeSchema((_range("label", "label", 0, 10),)), "embeddings"),
        Cube("mixed8", CubeSchema((RETURNFLAG, LINESTATUS, LINENUMBER, PRIORITY, ORDERSTATUS, SEGMENT, PTYPE, REGION)), f"{LINES} join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"),
        Cube("census8", CubeSchema(_CENSUS), LINES),
        Cube("census10", CubeSchema((*_CENSUS, HASH4A, HASH4B)), LINES),
    )
}


#: A table with the cardinalities of the worked example.
LINES3 = Cube("lines3", CubeSchema((LINESTATUS, LINENUMBER, _range("quantity_fifth", "cast(floor((l_quantity - 1) / 10) as int)", 0, 5))), "lineitem")


#: Small cubes of one table, for what is too dear on larger ones.
SMALL = (
    Cube("halves", CubeSchema((LINESTATUS, _range("large", "cast(l_quantity > 25 as int)", 0, 2), _range("reduced", "cast(l_discount >= 0.05 as int)", 0, 2))), "lineitem"),
    LINES3,
    CUBES["li3"],
    Cube("tax", CubeSchema((_CENSUS[0], LINESTATUS, HASH4A)), "lineitem"),
)


def prefix(cube: Cube, d: int) -> Cube:
    """The cube over the first d dimensions."""
    return Cube(f"{cube.name}-{d}", CubeSchema(cube.schema.dims[:d]), cube.source, cube.where)


def uniform_facts(spark: SparkSession, k: int, rows: int, dims: int = 7, seed: int = 1) -> DataFrame:
    """x0..: each from its own part of a 64-bit hash, uniform up to 2^-57."""
    return spark.range(rows).select(*[F.pmod(F.xxhash64("id", F.lit(seed * 100 + i)), F.lit(k)).cast("int").alias(f"x{i}") for i in range(dims)])


def uniform_schema(k: int, dims: int = 7) -> CubeSchema:
    return CubeSchema(tuple(_range(f"x{i}", f"x{i}", 0, k) for i in range(dims)))
