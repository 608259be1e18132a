"""SQL surface: a table function for fences of groups, a grouped sampler, and a rank look-up."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from rankfence.functions.ranks import qtiles
from rankfence.operators.fences import merge_global
from rankfence.session import ship_package
from rankfence.streaming.fences import WindowSamples


#: Values that the table function gathers before it samples them; a call of it is one row.
BATCH = 4096


@F.udtf(returnType="num int, den int, alpha long, lo double, hi double, n long")
class FenceTable:
    """fence_table(TABLE(rows of v) PARTITION BY key, q, m, g): q-tile fences of each group, runs of m rows, every g-th kept."""

    def __init__(self) -> None:
        self.held: WindowSamples | None = None
        self.q = 0
        self.rows: list[float] = []

    def eval(self, row, q: int, run_rows: int, stride: int):
        if self.held is None:
            self.held, self.q = WindowSamples(run_rows, stride), q
        value = row["v"]
        if value is not None:
            self.rows.append(value)
            if len(self.rows) >= BATCH:
                self.flush()

    def flush(self) -> None:
        self.held.add(np.array(self.rows, dtype=np.float64))
        self.rows = []

    def terminate(self) -> Iterator[tuple]:
        if self.held is not None:
            self.flush()
            yield from self.held.fences(qtiles(self.q))


@F.pandas_udf("array<double>")
def run_samples(v: pd.Series, stride: pd.Series) -> list[float]:
    """Grouped aggregate: every stride-th element of a run in order, and its last."""
    ordered = np.sort(v.dropna().to_numpy(dtype=np.float64))
    step = int(stride.iloc[0])
    if not len(ordered):
        return []
    picked = ordered[step - 1 :: step]
    return picked.tolist() + ([] if len(ordered) % step == 0 else [float(ordered[-1])])


@F.pandas_udf("long")
def rank_in(samples: pd.Series, x: pd.Series) -> pd.Series:
    """Elements of a sorted sample array that are at most x."""
    return pd.Series([int(np.searchsorted(s, y, side="right")) for s, y in zip(samples, x, strict=True)])


def register(spark: SparkSession) -> None:
    """Make fence_table, run_samples and rank_in known to spark.sql."""
    ship_package(spark)
    spark.udtf.register("fence_table", FenceTable)
    spark.udf.register("run_samples", run_samples)
    spark.udf.register("rank_in", rank_in)


def publish(spark: SparkSession, samples) -> None:
    """Temporary views `samples` and `merged` of a sample table."""
    samples.createOrReplaceTempView("samples")
    merge_global(samples).createOrReplaceTempView("merged")
