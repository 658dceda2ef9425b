"""Column builders: noise, hashes, bits; and their registration for SQL users."""

from pyspark.sql import DataFrame

from privcube.functions.noise import Noise, laplace, on_grid


def noised(df: DataFrame, noise: Noise, scale: float, key: str) -> DataFrame:
    """key and x: a keyed Laplace draw for each row, on the grid."""
    return noise.attach(df).select(key, on_grid(laplace(noise.uniform(key), scale)).cast("double").alias("x"))
