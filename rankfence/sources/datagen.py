"""Seeded generators of uniform and Zipf keys."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _unit(seed: int) -> Column:
    """A number in [0, 1) from the row's id."""
    return F.pmod(F.xxhash64(F.col("id"), F.lit(seed)), F.lit(1 << 53)).cast("double") / F.lit(float(1 << 53))


def gen_uniform(spark: SparkSession, n: int, distinct: int | None = None, seed: int = 1, parts: int | None = None, spread: int = 1_000_000_007) -> DataFrame:
    """(id, v): n keys drawn evenly from `distinct` values (n // 10 by default), which are spread over a wide range."""
    distinct = distinct or max(1, n // 10)
    rows = spark.range(0, n, 1, parts) if parts else spark.range(n)
    drawn = F.floor(_unit(seed) * distinct).cast("long")
    return rows.select("id", F.pmod(F.xxhash64(drawn, F.lit(seed + 1)), F.lit(spread)).cast("long").alias("v"))


def zipf_cdf(distinct: int, theta: float) -> np.ndarray:
    """Cumulative shares of ranks whose weight is 1 / rank ** (1 - theta); theta 1 is even, 0 highly skewed."""
    weights = 1.0 / np.arange(1, distinct + 1) ** (1.0 - theta)
    return np.cumsum(weights) / weights.sum()


def gen_zipf(spark: SparkSession, n: int, distinct: int | None = None, theta: float = 0.86, seed: int = 1, parts: int | None = None, exact_up_to: int = 1 << 20) -> DataFrame:
    """(id, v): n keys, the rank of each drawn by the inverse of the cumulative shares.

    Up to exact_up_to values (8 MB of table) the shares are searched exactly; beyond, the continuous form of
    the same power law is inverted in closed form, inside the JVM and with nothing to broadcast.
    """
    distinct = distinct or max(1, n // 10)
    rows = spark.range(0, n, 1, parts) if parts else spark.range(n)
    scrambled = lambda rank: F.pmod(F.xxhash64(rank, F.lit(seed + 1)), F.lit(1_000_000_007)).cast("long")
    if distinct <= exact_up_to:
        table = spark.sparkContext.broadcast(zipf_cdf(distinct, theta))

        @F.pandas_udf("long")
        def rank_of(share: pd.Series) -> pd.Series:
            return pd.Series(np.minimum(np.searchsorted(table.value, share.to_numpy(), side="right"), distinct - 1) + 1)

        return rows.select("id", scrambled(rank_of(_unit(seed))).alias("v"))
    if theta > 0:
        rank = F.pow(_unit(seed) * (math.pow(distinct, theta) - 1) + 1, F.lit(1 / theta))
    else:
        rank = F.exp(_unit(seed) * math.log(distinct))
    return rows.select("id", scrambled(F.floor(rank).cast("long")).alias("v"))
