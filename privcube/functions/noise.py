"""Laplace and geometric noise as columns.

Keyed noise depends on a secret, a release, its binding, and a cell's place and scale, so a retried
task or a second run of a plan draws the same value: no attacker can average two draws. The binding
is a digest of what the release is about (facts, plan, neighbours): under another binding, or at
another scale, the same release draws independent noise, so no two results share a draw that their
difference would cancel. The secret travels in a one-row relation, not as a literal, so no plan shows it.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from urllib.parse import quote

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Noise and noisy values are multiples of a millionth; sums of them are exact in any order.
GRID = "decimal(28,6)"


@dataclass(frozen=True)
class Noise:
    secret: str = field(repr=False)
    release: str
    #: 'keyed', or 'rand' for experiments that need no repeatability across plans.
    mode: str = "keyed"
    seed: int = 0
    #: Digest of what the release is bound to; see budget.binding.
    binding: str = ""

    def __post_init__(self):
        if self.mode not in ("keyed", "rand"):
            raise ValueError("noise mode is keyed or rand")

    def bound_to(self, binding: str) -> Noise:
        return replace(self, binding=binding)

    @property
    def label(self) -> str:
        """Release and binding as part of a key: no quotes, and none of the keys' separators."""
        return quote(self.release, safe="/") + (f"#{quote(self.binding)}" if self.binding else "")

    def attach(self, df: DataFrame) -> DataFrame:
        """df with the column secret_."""
        if self.mode == "rand":
            return df.withColumn("secret_", F.lit(""))
        one = df.sparkSession.createDataFrame([(self.secret,)], "secret_ string")
        return df.crossJoin(F.broadcast(one))

    def uniform(self, *key: str, tag: str = "") -> Column:
        """In (0, 1), from the secret_ column and the key columns."""
        if self.mode == "rand":
            return F.rand(self.seed + len(tag))
        return uniform_sql(f"concat_ws('|', secret_, '{self.label}{tag}', {', '.join(key)})")


def uniform_sql(key: str) -> Column:
    return F.expr(f"(cast(conv(substr(sha2({key}, 256), 1, 13), 16, 10) as bigint) + 0.5D) / 4503599627370496D")


def laplace(u: Column, scale: Column | float) -> Column:
    """Density exp(-|x| / scale) / (2 scale), by the inverse of its distribution."""
    s = F.lit(float(scale)) if isinstance(scale, int | float) else scale
    return -s * F.signum(u - 0.5) * F.log(1 - 2 * F.abs(u - 0.5))


def geometric(u: Column, v: Column, scale: float) -> Column:
    """Two-sided geometric: the difference of two geometric draws with ratio exp(-1 / scale); integers."""
    one = lambda x: F.floor(F.log(x) * (-scale))
    return one(u) - one(v)


def on_grid(x: Column) -> Column:
    return F.round(x, 6).cast(GRID)


def uniform_table(spark: SparkSession, secret: str, release: str, n: int) -> DataFrame:
    """n keyed uniforms: id, u."""
    noise = Noise(secret, release)
    return noise.attach(spark.range(n)).select("id", noise.uniform("id").alias("u"))
