"""Interval join without a nested loop: both sides meet in cells of the axis, then the ends are compared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def interval_join(points: DataFrame, at: str, intervals: DataFrame, start: str, end: str, width: float) -> DataFrame:
    """Points and intervals with start <= at < end, all columns of both; names must differ.

    The axis (numbers) is cut into cells of `width`, and for longer intervals into cells twice, four times, ...
    as wide: an interval lies in at most two cells of the first level that is as wide as itself, however long
    it is, and a point is in one cell of each level that occurs.  The join is on equal level and cell, which
    adaptive execution can split where one is crowded.  Choose `width` near the usual length of an interval.
    Nulls match nothing; an interval without length holds nothing.
    """
    real = intervals.where(F.col(start) < F.col(end))
    level = F.greatest(F.ceil(F.log2((F.col(end) - F.col(start)).cast("double") / F.lit(float(width)))), F.lit(0)).cast("int")
    cell = lambda c: F.floor(F.col(c).cast("double") / (F.lit(float(width)) * F.pow(F.lit(2.0), F.col("_level")))).cast("long")
    touched = real.withColumn("_level", level).withColumn("_cell", F.explode(F.array_distinct(F.array(cell(start), cell(start) + 1, cell(end)))))
    levels = [r["_level"] for r in real.select(level.alias("_level")).distinct().collect()]  # doublings of the width, not data
    dealt = points.where(F.col(at).isNotNull()).withColumn("_level", F.explode(F.array(*map(F.lit, levels)) if levels else F.array().cast("array<int>"))).withColumn("_cell", cell(at))
    return dealt.join(touched, ["_level", "_cell"]).where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_level", "_cell")
