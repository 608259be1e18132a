"""Fences: two elements of the data that enclose a quantile, from the merged samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankfence.functions.ranks import Fraction
from rankfence.operators.ir import ONE_TASK_ROWS, Totals, prefix_weights, run_meta, running_max, totals, written_count
from rankfence.session import materialise

#: Up to so many fractions the fences are conditional extremes of one aggregation; beyond, as-of lookups.
FEW_FRACTIONS = 128


def merge_global(samples: DataFrame, tight: bool = False, few: bool = False) -> DataFrame:
    """The merged list: one row a distinct sample value, v, w, points, cum_w, cum_points, cum_before, and for the tight form turn and cum_turn.

    Equal values are folded before the range shuffle, which takes the skew out of heavy ties.  `turn` is how
    much the sum over runs of (weight of the next sample - 1) changes after the value, and cum_turn its running
    sum including the value.  With `few` one task sorts the folded values.
    """
    sums = {"w": "cum_w", "points": "cum_points"}
    folds = [F.sum("w").alias("w"), F.count(F.lit(1)).alias("points")]
    if tight:
        after = F.lead("w").over(Window.partitionBy("run").orderBy("seq"))
        samples = samples.select("v", "w", (F.coalesce(after - 1, F.lit(0)) - (F.col("w") - 1)).alias("turn"))
        folds.append(F.sum("turn").alias("turn"))
        sums["turn"] = "cum_turn"
    summed = prefix_weights(samples.groupBy("v").agg(*folds), ["v"], sums, few=few)
    return summed.withColumn("cum_before", F.col("cum_w") - F.col("w"))


def _rank(f: Fraction, n: str) -> Column:
    return F.expr(f"least(greatest(({f.num}L * {n} + {f.den - 1}) div {f.den}, 1L), {n})")


def _slack(tight: bool) -> tuple[Column, Column]:
    """Most rows that can lie below a value beyond its running weight, and the same at the value after it."""
    if not tight:
        return F.col("_slack"), F.col("_slack")
    return F.col("_first") + F.col("cum_turn") - F.col("turn"), F.col("_first") + F.col("cum_turn")


def _conditional(merged: DataFrame, total: DataFrame, fractions: list[Fraction], tight: bool) -> DataFrame:
    """Fences as conditional extremes in one pass over the merged list; `total` is one row (_n, _slack, _least, _first)."""
    here, after = _slack(tight)
    above = F.greatest(here - 1, F.lit(0)).cast("long")
    found = [F.max("_n").alias("n"), F.max("_least").alias("least"), F.max("_first" if tight else "_slack").cast("long").alias("lowest")]
    for i, f in enumerate(fractions):
        low, high = F.col("cum_before") + here + 1 <= _rank(f, "_n"), F.col("cum_w") >= _rank(f, "_n")
        kept = [F.struct("v", after.cast("long").alias("rows")), F.struct("v", above.alias("rows"))] if tight else [F.struct("v")] * 2
        extremes = [F.max(F.when(low, kept[0])), F.min(F.when(high, kept[1]))] if tight else [F.max(F.when(low, F.col("v"))), F.min(F.when(high, F.col("v")))]
        found += [x.alias(f"{name}{i}") for name, x in zip("lh", extremes, strict=True)]
    row = merged.crossJoin(F.broadcast(total)).agg(*found).where("n > 0")
    entries = []
    for i, f in enumerate(fractions):
        low, high = (F.col(f"{c}{i}.v") if tight else F.col(f"{c}{i}") for c in "lh")
        below = F.coalesce(F.col(f"l{i}.rows"), F.col("lowest")) if tight else F.col("lowest")
        top = F.col(f"h{i}.rows") if tight else F.greatest(F.col("lowest") - 1, F.lit(0))
        entries.append(
            F.struct(
                F.lit(f.num).alias("num"), F.lit(f.den).alias("den"), _rank(f, "n").cast("long").alias("alpha"), F.coalesce(low, F.col("least")).alias("lo"), high.alias("hi"),
                F.isnull(F.col(f"l{i}")).alias("lo_is_min"), below.cast("long").alias("max_rows_below"), top.cast("long").alias("max_rows_above"),
            )
        )
    return row.select(F.explode(F.array(*entries)).alias("f")).select("f.*")


def _looked_up(merged: DataFrame, total: DataFrame, n: int, fractions: list[Fraction], tight: bool) -> DataFrame:
    """The same for any number of fractions: the ranks are probes of as-of joins with the running weights."""
    here, after = _slack(tight)
    wide = merged.crossJoin(F.broadcast(total)).withColumn("_reach", F.col("cum_before") + here)
    ranks = merged.sparkSession.createDataFrame([(i, f.num, f.den, f.rank(n), f.rank(n) - 1) for i, f in enumerate(fractions)], "i int, num int, den int, alpha long, x long")
    low = as_of(ranks, wide, ("v",), "_reach").select("i", "num", "den", "alpha", F.col("v").alias("lo"))
    high = as_of(ranks.select("x", "i"), wide, ("v",), "cum_before").select("i", F.col("v").alias("hi"))
    both = low.join(high, "i").crossJoin(F.broadcast(total))
    if tight:
        both = both.join(wide.select(F.col("v").alias("lo"), after.alias("_below")), "lo", "left").join(wide.select(F.col("v").alias("hi"), F.greatest(here - 1, F.lit(0)).alias("_above")), "hi", "left")
        below, above = F.coalesce("_below", "_first"), F.col("_above")
    else:
        below, above = F.col("_slack"), F.greatest(F.col("_slack") - 1, F.lit(0))
    return both.select("num", "den", "alpha", F.coalesce("lo", "_least").alias("lo"), "hi", F.isnull(F.col("lo")).alias("lo_is_min"), below.cast("long").alias("max_rows_below"), above.cast("long").alias("max_rows_above"))


def fences(merged: DataFrame, total: Totals, fractions: list[Fraction], tight: bool = False, first_weights: int | None = None) -> DataFrame:
    """num, den, alpha, lo, hi, lo_is_min, max_rows_below, max_rows_above for each fraction.

    lo is the greatest sample that at most alpha - 1 rows can lie below, hi the least sample with at least
    alpha rows up to it.  With `tight` (a list merged with it) the slack of each value is what the runs' next
    samples leave open, not the worst of every run, and so are the limits of rows.  Where no sample is low
    enough lo is the column's minimum, flagged.
    """
    spark, kind = merged.sparkSession, merged.schema["v"].dataType
    if not total.n or not fractions:
        return spark.createDataFrame([], f"num int, den int, alpha long, lo {kind.simpleString()}, hi {kind.simpleString()}, lo_is_min boolean, max_rows_below long, max_rows_above long")
    fields = [T.StructField("_n", T.LongType()), T.StructField("_slack", T.LongType()), T.StructField("_least", kind), T.StructField("_first", T.LongType())]
    row = spark.createDataFrame([(total.n, total.slack, total.vmin, first_weights)], T.StructType(fields))
    return _conditional(merged, row, fractions, tight) if len(fractions) <= FEW_FRACTIONS else _looked_up(merged, row, total.n, fractions, tight)


def opening_slack(samples: DataFrame) -> int:
    """Sum over runs of (weight of the first sample - 1), from which the tight slack starts."""
    return int(samples.where("seq = 1").agg(F.sum(F.col("w") - 1)).first()[0] or 0)


def quantile_fences(samples: DataFrame, fractions: list[Fraction], tight: bool = False) -> DataFrame:
    """Fences from a sample table; the samples are written once, so that a sampling pass is not repeated.

    A list that one task can sort is merged, summed and read in one job with its totals; a longer one is dealt
    by range.  The answers are the same.
    """
    kept, count = written_count(samples, "samples")
    if count <= ONE_TASK_ROWS and 0 < len(fractions) <= FEW_FRACTIONS:
        opening = F.sum(F.when(F.col("seq") == 1, F.col("w") - 1))
        row = run_meta(kept).agg(F.sum("size").alias("_n"), F.sum(F.col("max_w") - 1).alias("_slack"), F.min("vmin").alias("_least"))
        row = row.crossJoin(F.broadcast(kept.agg(opening.alias("_first")))) if tight else row.withColumn("_first", F.lit(None).cast("long"))
        return _conditional(merge_global(kept, tight, few=True), row, fractions, tight)
    return fences(merge_global(kept, tight), totals(kept), fractions, tight, opening_slack(kept) if tight else None)


def fences_indexed(merged: DataFrame, n: int, run_rows: int, samples_per_run: int, runs: int, fractions: list[Fraction], least: object) -> DataFrame:
    """Fences by position in the sorted sample list, for equal runs and strides; whole-number arithmetic throughout."""
    spark = merged.sparkSession
    table = spark.createDataFrame([(least,)], T.StructType([T.StructField("least", merged.schema["v"].dataType)]))
    found, entries = [], []
    for i, f in enumerate(fractions):
        a = f.rank(n)
        low = (a * samples_per_run - (runs - 1) * (run_rows - samples_per_run)) // run_rows
        high = -(-a * samples_per_run // run_rows)
        found += [F.max(F.when(F.col("cum_points") - F.col("points") < low, F.col("v"))).alias(f"l{i}"), F.min(F.when(F.col("cum_points") >= high, F.col("v"))).alias(f"h{i}")]
        lower = F.col("least") if low < 1 else F.col(f"l{i}")
        entries.append(F.struct(F.lit(f.num).alias("num"), F.lit(f.den).alias("den"), F.lit(a).cast("long").alias("alpha"), lower.alias("lo"), F.col(f"h{i}").alias("hi"), F.lit(low < 1).alias("lo_is_min")))
    return merged.agg(*found).crossJoin(F.broadcast(table)).select(F.explode(F.array(*entries)).alias("f")).select("f.*")


def as_of(probes: DataFrame, merged: DataFrame, columns: tuple[str, ...] = ("cum_w",), key: str = "v") -> DataFrame:
    """For each probe (x, and any other columns) the columns of the last merged row with key <= x, null where there is none.

    An as-of join without a window over all rows: both sides are dealt by range together, the running maximum
    of the columns, which ascend with the key, is taken inside each part, and what earlier parts hold comes
    from a table of one row a part.
    """
    others = [c for c in probes.columns if c != "x"]
    both = merged.select(F.col(key).alias("x"), F.lit(False).alias("_probe"), *[F.lit(None).cast(probes.schema[c].dataType).alias(c) for c in others], *[F.col(c).alias(f"_{c}") for c in columns]).unionByName(
        probes.select("x", F.lit(True).alias("_probe"), *others, *[F.lit(None).cast(merged.schema[c].dataType).alias(f"_{c}") for c in columns])
    )
    count = int(merged.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = materialise(both.repartitionByRange(count, "x", "_probe").withColumn("_part", F.spark_partition_id()), "as-of")
    found = running_max(parts, {f"_{c}": f"_found_{c}" for c in columns}, ["x", "_probe"])
    return found.where("_probe").select("x", *others, *[F.col(f"_found_{c}").alias(c) for c in columns])


def rank_bounds(probes: DataFrame, merged: DataFrame, total: Totals) -> DataFrame:
    """For each probe x: bounds of the number of rows <= x and < x."""
    found = as_of(probes, merged.withColumn("cum_upto", F.col("cum_w")), ("cum_w",))
    exact = merged.select(F.col("v").alias("_v"), F.col("w").alias("_w"))
    low = F.coalesce("cum_w", F.lit(0))
    joined = found.join(exact, F.col("x") == F.col("_v"), "left").withColumn("_under", low - F.coalesce("_w", F.lit(0)))
    others = [c for c in probes.columns if c != "x"]
    top = F.lit(total.n).cast("long")
    return joined.select("x", *others, low.alias("le_low"), F.least(low + total.slack, top).alias("le_high"), F.col("_under").alias("lt_low"), F.least(F.col("_under") + total.slack, top).alias("lt_high"))
