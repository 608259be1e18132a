"""Accuracy measures: span, gap and shift errors of fences, point errors of rivals, lemma audits."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankfence.operators.ir import normalised


def counts_around(df: DataFrame, value: str, points: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """For each row of `points` (few) and each named column x: rows < x and rows <= x, as x_lt and x_le.

    One scan of the value column; the points are broadcast (a row for each quantile) and the counts are
    combined before the shuffle.
    """
    v = normalised(F.col(value), df.schema[value].dataType)
    rows = df.where(F.col(value).isNotNull()).select(v.alias("_v"))
    crossed = rows.crossJoin(F.broadcast(points))
    sums = [F.sum(F.when(F.col("_v") < F.col(c), 1).otherwise(0)).alias(f"{c}_lt") for c in columns] + [F.sum(F.when(F.col("_v") <= F.col(c), 1).otherwise(0)).alias(f"{c}_le") for c in columns]
    return crossed.groupBy(*points.columns).agg(F.count(F.lit(1)).alias("n"), *sums)


def positions(df: DataFrame, value: str, fence_rows: DataFrame, exact_rows: DataFrame) -> DataFrame:
    """num, den, alpha, lo, hi, value and the counts around them, with the signed-safe distances below and above.

    rows_below: rows strictly above lo whose rank is at most alpha; rows_above: rows strictly below hi whose
    rank is over alpha.  Both are 0 where ties carry a fence over the truth.
    """
    points = fence_rows.select("num", "den", "alpha", "lo", "hi").join(exact_rows.select("num", "den", "value"), ["num", "den"])
    counted = counts_around(df, value, points, ("lo", "hi", "value"))
    return counted.withColumn("rows_below", F.greatest(F.col("alpha") - F.col("lo_le"), F.lit(0))).withColumn("rows_above", F.greatest(F.col("hi_lt") - F.col("alpha"), F.lit(0)))


def span_error(located: DataFrame) -> DataFrame:
    """num, den, span and open_span in percent: rows between the fences, ends included or not, less copies of the truth, over all rows."""
    closed = F.col("hi_le") - F.col("lo_lt")
    inner = F.greatest(F.col("hi_lt") - F.col("lo_le"), F.lit(0))
    copies = F.col("value_le") - F.col("value_lt")
    inside = F.when((F.col("value") > F.col("lo")) & (F.col("value") < F.col("hi")), copies).otherwise(0)
    return located.select("num", "den", F.round((closed - copies) / F.col("n") * 100, 6).alias("span"), F.round((inner - inside) / F.col("n") * 100, 6).alias("open_span"))


def gap_error(located: DataFrame, q: int, last_gap: bool = True) -> DataFrame:
    """gap in percent: worst relative difference between the rows separating successive quantiles and those separating successive fences.

    With last_gap the fraction q/q takes part as the last quantile.
    """
    used = located if last_gap else located.where(F.col("num") < q)
    order = Window.partitionBy("den").orderBy("num")
    low, high = F.col("alpha") - F.col("rows_below"), F.col("alpha") + F.col("rows_above")
    steps = used.select("den", "num", "alpha", low.alias("low"), high.alias("high"))
    for c in ("alpha", "low", "high"):
        steps = steps.withColumn(f"step_{c}", F.lead(c).over(order) - F.col(c))
    off = lambda c: F.abs(F.col("step_alpha") - F.col(f"step_{c}")) / F.col("step_alpha")
    return steps.where("step_alpha > 0").agg(F.round(F.max(F.greatest(off("low"), off("high"))) * 100, 6).alias("gap"))


def shift_error(located: DataFrame, q: int) -> DataFrame:
    """shift in percent: worst distance of a fence from its quantile, in rows, over n / q."""
    worst = F.greatest("rows_below", "rows_above")
    return located.where(F.col("num") < q).agg(F.round(F.max(worst * q / F.col("n")) * 100, 6).alias("shift"))


def point_error(df: DataFrame, value: str, estimates: DataFrame, n: int) -> DataFrame:
    """num, den, error in percent of rivals' estimates (num, den, alpha, estimate): distance of the estimate's nearest rank from alpha."""
    counted = counts_around(df, value, estimates.select("num", "den", "alpha", "estimate"), ("estimate",))
    off = F.greatest(F.col("estimate_lt") + 1 - F.col("alpha"), F.col("alpha") - F.greatest(F.col("estimate_le"), F.lit(1)), F.lit(0))
    return counted.select("num", "den", F.round(off / F.lit(n) * 100, 6).alias("error"))


def lemma_audit(located: DataFrame, slack: int) -> DataFrame:
    """Greatest distances seen against their limits: slack below, slack - 1 above, 2 * slack - 1 together."""
    limit_above = max(slack - 1, 0)
    return located.agg(F.max("rows_below").cast("long").alias("max_below"), F.max("rows_above").cast("long").alias("max_above"), F.max(F.col("rows_below") + F.col("rows_above")).cast("long").alias("max_total")).select(
        "*",
        (F.col("max_below") <= slack).alias("below_ok"),
        (F.col("max_above") <= limit_above).alias("above_ok"),
        (F.col("max_total") <= max(2 * slack - 1, 0)).alias("total_ok"),
    )


def encloses(located: DataFrame) -> DataFrame:
    """Whether lo <= exact value <= hi for every quantile."""
    return located.agg(F.bool_and((F.col("lo") <= F.col("value")) & (F.col("value") <= F.col("hi"))).alias("encloses"))


def order_sensitivity(measured: list[tuple[str, float, float, float]], spark) -> DataFrame:
    """Spread of span, gap and shift over layouts: rows (layout, span, gap, shift) and their ranges."""
    table = spark.createDataFrame(measured, "layout string, span double, gap double, shift double")
    return table.agg(*[(F.max(c) - F.min(c)).alias(f"{c}_spread") for c in ("span", "gap", "shift")])
