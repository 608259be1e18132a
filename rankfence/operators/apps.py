"""Applications: histograms, selectivity bounds, sort partitions, load balance, discretisation, cut points of vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankfence.functions.cells import cuts_below
from rankfence.functions.ranks import Fraction, qtiles
from rankfence.operators.fences import quantile_fences, rank_bounds
from rankfence.operators.grouped import grouped_fences
from rankfence.operators.ir import Totals
from rankfence.operators.sampling import sample_runs_arrow, sample_runs_sql


def upper_cuts(samples: DataFrame, parts: int) -> list:
    """The distinct upper fences of 1/parts to (parts-1)/parts, few enough for the driver."""
    return sorted({r["hi"] for r in quantile_fences(samples, qtiles(parts)).collect()})


def part_of(value: Column, cuts: list) -> Column:
    """Number of cuts below the value: part i holds the values over cut i - 1 up to and with cut i; any number of cuts up to MOST_CUTS."""
    return cuts_below(value, cuts)


def equi_depth_histogram(df: DataFrame, value: str, samples: DataFrame, buckets: int) -> DataFrame:
    """bucket, low, high, rows: cut at the upper fences, so each bucket is off n / buckets by at most the slack on either side, ties aside."""
    cuts = upper_cuts(samples, buckets)
    rows = df.where(F.col(value).isNotNull()).select(F.col(value).alias("v"))
    return rows.groupBy(part_of(F.col("v"), cuts).alias("bucket")).agg(F.min("v").alias("low"), F.max("v").alias("high"), F.count(F.lit(1)).alias("rows"))


def selectivity(merged: DataFrame, total: Totals, ranges: DataFrame) -> DataFrame:
    """For each range (id, low, high): bounds of the rows with low <= v <= high, from the samples alone."""
    under = rank_bounds(ranges.select("id", F.col("low").alias("x")), merged, total).select("id", F.col("lt_low").alias("a_low"), F.col("lt_high").alias("a_high"))
    upto = rank_bounds(ranges.select("id", F.col("high").alias("x")), merged, total).select("id", F.col("le_low").alias("b_low"), F.col("le_high").alias("b_high"))
    both = ranges.join(under, "id").join(upto, "id")
    return both.select("id", "low", "high", F.greatest(F.col("b_low") - F.col("a_high"), F.lit(0)).alias("rows_low"), F.greatest(F.col("b_high") - F.col("a_low"), F.lit(0)).alias("rows_high"))


def partition_for_sort(df: DataFrame, value: str, samples: DataFrame, part_rows: int, n: int) -> DataFrame:
    """The rows with `part`, one partition a part and sorted inside, parts ascending: an external sort whose parts fit part_rows, up to the slack and ties."""
    parts = max(1, -(-n // part_rows))
    cuts = upper_cuts(samples, parts)
    return df.withColumn("part", part_of(F.col(value), cuts)).repartitionById(len(cuts) + 1, F.col("part")).sortWithinPartitions(value)


def balanced_split(df: DataFrame, value: str, samples: DataFrame, workers: int) -> DataFrame:
    """worker, rows, imbalance: rows of each worker when the value's range is cut at the fences, and its relative distance from the mean."""
    cuts = upper_cuts(samples, workers)
    counted = df.where(F.col(value).isNotNull()).groupBy(part_of(F.col(value), cuts).alias("worker")).agg(F.count(F.lit(1)).alias("rows"))
    mean = counted.agg(F.sum("rows").alias("n"))
    return counted.crossJoin(F.broadcast(mean)).select("worker", "rows", F.round(F.abs(F.col("rows") * workers - F.col("n")) / F.col("n"), 6).alias("imbalance"))


def discretize(df: DataFrame, cuts: dict[str, list]) -> DataFrame:
    """The rows with a column <name>_part for each column in `cuts`."""
    return df.select("*", *[part_of(F.col(c), cut).alias(f"{c}_part") for c, cut in cuts.items()])


def pair_support(parts: DataFrame, first: str, second: str) -> DataFrame:
    """first, second, rows: support of each part and each pair of parts; null stands for any."""
    return parts.groupingSets([[F.col(first), F.col(second)], [F.col(first)], [F.col(second)]], F.col(first), F.col(second)).agg(F.count(F.lit(1)).alias("rows"))


def vector_cuts(vectors: DataFrame, dimensions: int | None, fractions: list[Fraction], run: str, stride: int) -> DataFrame:
    """Fences of each component of `embedding`, or of the first `dimensions`: cut points of a grid for similarity search."""
    cells = vectors.select(F.expr(run).cast("long").alias("run"), F.posexplode("embedding" if dimensions is None else F.slice("embedding", 1, dimensions)).alias("dim", "v")).where("v is not null")
    samples = sample_runs_sql(cells.select("dim", "run", (F.col("v") + F.lit(0.0)).cast("double").alias("v")), stride=stride, keys=("dim",))
    return grouped_fences(samples, ("dim",), fractions)


def fence_report(df: DataFrame, value: str, fractions: list[Fraction], run_rows: int = 1 << 20, stride: int = 256) -> DataFrame:
    """Fences of a column of any size in one pass: the scalable entry point."""
    return quantile_fences(sample_runs_arrow(df, value, run_rows, stride=stride), fractions)


__all__ = ["balanced_split", "discretize", "equi_depth_histogram", "fence_report", "pair_support", "part_of", "partition_for_sort", "selectivity", "upper_cuts", "vector_cuts"]
