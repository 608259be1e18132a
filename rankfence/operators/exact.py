"""Exact quantiles with one more pass between the fences."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankfence.functions.cells import cell_of
from rankfence.functions.ranks import Fraction
from rankfence.operators.fences import FEW_FRACTIONS, as_of, quantile_fences
from rankfence.operators.ir import ONE_TASK_ROWS, normalised, prefix_weights, written_count
from rankfence.operators.sampling import sample_runs_arrow
from rankfence.session import materialise


def candidates(df: DataFrame, value: str, bounds: list[tuple[object, object]]) -> DataFrame:
    """(cell, v, cnt): the axis cut at all ends of the bounds; values are kept, with their counts, only inside some bounds.

    Overlapping bounds of many quantiles share their cells, so one scan and one aggregation serve them all, and
    a value tied over a whole cell is one row.
    """
    kind = df.schema[value].dataType
    cuts = sorted({x for pair in bounds for x in pair})
    place = {x: 2 * i + 1 for i, x in enumerate(cuts)}
    inside = sorted({c for low, high in bounds for c in range(place[low], place[high] + 1)})
    rows = df.where(F.col(value).isNotNull()).select(normalised(F.col(value), kind).alias("v"))
    cell, kept = cell_of(F.col("v"), cuts, inside)
    return rows.groupBy(cell.cast("long").alias("cell"), F.when(kept, F.col("v")).alias("v")).agg(F.count(F.lit(1)).alias("cnt"))


def exact_from_bounds(df: DataFrame, value: str, wanted: list[tuple[Fraction, int, object, object]]) -> DataFrame:
    """num, den, alpha, value: the exact elements, given for each fraction its rank and two enclosing elements."""
    spark, kind = df.sparkSession, df.schema[value].dataType
    schema = T.StructType([T.StructField("num", T.IntegerType()), T.StructField("den", T.IntegerType()), T.StructField("alpha", T.LongType()), T.StructField("value", kind)])
    if not wanted:
        return spark.createDataFrame([], schema)
    folded, count = written_count(candidates(df, value, [(low, high) for *_, low, high in wanted]), "candidates")
    summed = prefix_weights(folded, ["cell", "v"], {"cnt": "cum"}, few=count <= ONE_TASK_ROWS)
    if len(wanted) > FEW_FRACTIONS:
        # The kept row that a rank falls in is the last with a kept value and fewer rows before it.
        ranks = spark.createDataFrame([(f.num, f.den, alpha, alpha - 1) for f, alpha, *_ in wanted], "num int, den int, alpha long, x long")
        held = materialise(summed.where("v is not null").select((F.col("cum") - F.col("cnt")).alias("before"), "v"), "held")
        return as_of(ranks, held, ("v",), "before").select("num", "den", "alpha", F.col("v").alias("value"))
    row = summed.agg(*[F.min(F.when((F.col("cum") >= alpha) & F.col("v").isNotNull(), F.col("v"))).alias(f"e{i}") for i, (_, alpha, _, _) in enumerate(wanted)])
    entries = F.array(*[F.struct(F.lit(f.num).alias("num"), F.lit(f.den).alias("den"), F.lit(alpha).cast("long").alias("alpha"), F.col(f"e{i}").alias("value")) for i, (f, alpha, _, _) in enumerate(wanted)])
    return row.select(F.explode(entries).alias("e")).select("e.*")


def enclosing(fence_rows: DataFrame) -> list[tuple[Fraction, int, object, object]]:
    """The few fence rows as arguments of exact_from_bounds."""
    return [(Fraction(r["num"], r["den"]), r["alpha"], r["lo"], r["hi"]) for r in fence_rows.collect()]


def exact_quantiles(df: DataFrame, value: str, fractions: list[Fraction], samples: DataFrame | None = None, run_rows: int = 1 << 20, stride: int = 256, max_candidates: int | None = None) -> DataFrame:
    """num, den, alpha, value: one sampling pass (unless samples are given) and one pass between the fences.

    With max_candidates, fences that enclose more rows are narrowed first: the rows between them are sampled
    anew, at most three times, each with a finer stride.
    """
    if samples is None:
        samples = sample_runs_arrow(df, value, run_rows, stride=stride)
    wanted = enclosing(quantile_fences(samples, fractions))
    if max_candidates is not None:
        wanted = [_narrow(df, value, *w, max_candidates, run_rows, stride) for w in wanted]
    return exact_from_bounds(df, value, wanted)


def _narrow(df: DataFrame, value: str, fraction: Fraction, alpha: int, low: object, high: object, limit: int, run_rows: int, stride: int) -> tuple[Fraction, int, object, object]:
    kind = df.schema[value].dataType
    for _ in range(3):
        v = normalised(F.col(value), kind)
        counts = df.agg(F.count(F.when(v < F.lit(low).cast(kind), 1)).alias("below"), F.count(F.when((v > F.lit(low).cast(kind)) & (v < F.lit(high).cast(kind)), 1)).alias("inside"), F.count(F.when(v <= F.lit(low).cast(kind), 1)).alias("upto")).first()
        if counts["inside"] <= limit or not counts["upto"] < alpha <= counts["upto"] + counts["inside"]:
            break
        stride = max(2, stride // 16)
        part = df.where((v > F.lit(low).cast(kind)) & (v < F.lit(high).cast(kind)))
        row = quantile_fences(sample_runs_arrow(part, value, run_rows, stride=stride), [Fraction(alpha - counts["upto"], counts["inside"])]).first()
        if row is None:
            break
        low, high = row["lo"], row["hi"]
    return fraction, alpha, low, high
