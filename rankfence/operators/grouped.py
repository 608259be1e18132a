"""Fences for each group, and compaction of sample lists."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankfence.functions.ranks import Fraction
from rankfence.operators.ir import ONE_TASK_ROWS, Totals, prefix_weights, written_count


def grouped_fences(samples: DataFrame, keys: tuple[str, ...], fractions: list[Fraction], one_task_rows: int = ONE_TASK_ROWS) -> DataFrame:
    """keys, num, den, alpha, lo, hi, lo_is_min, slack for each group of a sample table with `keys` in front; a null key is a group.

    Samples are written once and equal values folded.  Up to one_task_rows samples the running weights are
    windows of the groups; beyond, they are taken over the order of (keys, v) part by part and the weight of
    the groups before is subtracted, so that no group, however large, is one task's work.
    """
    by = list(keys)
    samples, count = written_count(samples, "grouped-samples")
    meta = samples.groupBy(*by, "run").agg(F.sum("w").alias("size"), F.max("w").alias("max_w"), F.min("vmin").alias("vmin"))
    total = meta.groupBy(*by).agg(F.sum("size").alias("n"), F.sum(F.col("max_w") - 1).alias("slack"), F.min("vmin").alias("least"))
    folded = samples.groupBy(*by, "v").agg(F.sum("w").alias("w"))
    if count <= one_task_rows:
        merged = folded.withColumn("cum", F.sum("w").over(Window.partitionBy(*by).orderBy("v").rowsBetween(Window.unboundedPreceding, 0)))
        total = total.withColumn("before", F.lit(0).cast("long"))
    else:
        merged = prefix_weights(folded, [*by, "v"], {"w": "cum"})
        total = prefix_weights(total, by, {"n": "upto"}).withColumn("before", F.col("upto") - F.col("n")).drop("upto")
    named = total.select(*[F.col(c).alias(f"_{c}") for c in by], "n", "slack", "least", "before")
    same = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in by]
    placed = merged.join(named, reduce(lambda a, b: a & b, same)).drop(*[f"_{c}" for c in by]).withColumn("cum_w", F.col("cum") - F.col("before")).drop("cum")
    wanted = F.array(*[F.struct(F.lit(f.num).alias("num"), F.lit(f.den).alias("den")) for f in fractions])
    ranked = placed.withColumn("f", F.explode(wanted)).select("*", "f.num", "f.den").withColumn("alpha", F.expr("least(greatest((num * n + den - 1) div den, 1), n)"))
    low = F.max(F.when(F.col("cum_w") - F.col("w") + F.col("slack") + 1 <= F.col("alpha"), F.col("v")))
    high = F.min(F.when(F.col("cum_w") >= F.col("alpha"), F.col("v")))
    found = ranked.groupBy(*by, "num", "den", "alpha", "least", "slack").agg(low.alias("lo"), high.alias("hi"))
    return found.select(*by, "num", "den", "alpha", F.coalesce("lo", "least").alias("lo"), "hi", F.col("lo").isNull().alias("lo_is_min"), "slack")


def compact(merged: DataFrame, total: Totals, keep: int) -> tuple[DataFrame, Totals]:
    """A merged list cut to about `keep` values: the last value of each step of n / keep rows stays with its running weight.

    What was between goes into the next kept value's weight, so the slack grows by the largest new weight less
    one; the new totals carry that.
    """
    step = max(1, -(-total.n // keep))
    stepped = merged.withColumn("_step", F.expr(f"(cum_w - 1) div {step}"))
    last = stepped.groupBy("_step").agg(F.max("v").alias("v"), F.max("cum_w").alias("cum_w"), F.sum("points").alias("points"), F.max("cum_points").alias("cum_points"))
    before = F.coalesce(F.lag("cum_w").over(Window.orderBy("_step")), F.lit(0))  # over at most `keep` rows
    out = last.withColumn("cum_before", before).withColumn("w", F.col("cum_w") - F.col("cum_before")).drop("_step")
    heaviest = out.agg(F.max("w")).first()[0] or 1
    return out, Totals(total.n, total.runs, total.slack + int(heaviest) - 1, total.vmin, total.vmax)
