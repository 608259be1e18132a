"""The intermediate tables: samples of runs, their totals, and the merged list with its prefix weights."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankfence.session import materialise

#: Rows that one task sorts and sums; beyond, running sums are taken part by part.
ONE_TASK_ROWS = 1 << 20
#: Columns of a sample table: run, number in the run, element, rows it stands for, least element of the run.
SAMPLE_COLUMNS = ("run", "seq", "v", "w", "vmin")


@dataclass(frozen=True)
class Totals:
    """Scalars of a sample table: rows, runs, slack (sum of the largest weight of each run less one), least and greatest element."""

    n: int
    runs: int
    slack: int
    vmin: object
    vmax: object


def normalised(value: Column, kind: T.DataType) -> Column:
    """Negative zero becomes zero, so that equal numbers are one value."""
    return value + F.lit(0.0).cast(kind) if isinstance(kind, (T.DoubleType, T.FloatType)) else value


def run_meta(samples: DataFrame) -> DataFrame:
    """run, size, max_w, n_samples, vmin, vmax."""
    return samples.groupBy("run").agg(F.sum("w").alias("size"), F.max("w").alias("max_w"), F.count(F.lit(1)).alias("n_samples"), F.min("vmin").alias("vmin"), F.max("v").alias("vmax"))


def totals(samples: DataFrame) -> Totals:
    """One row for the driver."""
    row = run_meta(samples).agg(F.sum("size"), F.count(F.lit(1)), F.sum(F.col("max_w") - 1), F.min("vmin"), F.max("vmax")).first()
    return Totals(int(row[0] or 0), int(row[1]), int(row[2] or 0), row[3], row[4])


def running_max(parts: DataFrame, values: dict[str, str], order: list[str]) -> DataFrame:
    """Running maxima over numbered parts that ascend by `order`: inside each part, and over what earlier parts hold (a row a part on the driver)."""
    carried, running = [], [None] * len(values)
    for row in sorted(parts.groupBy("_part").agg(*[F.max(c).alias(c) for c in values]).collect(), key=lambda r: r["_part"]):
        carried.append((row["_part"], *running))
        running = [r if row[c] is None else row[c] for c, r in zip(values, running, strict=True)]
    fields = [T.StructField("_part", T.IntegerType()), *[T.StructField(f"_c_{c}", parts.schema[c].dataType) for c in values]]
    table = parts.sparkSession.createDataFrame(carried, T.StructType(fields))
    inside = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    joined = parts.join(F.broadcast(table), "_part")
    for c, name in values.items():
        joined = joined.withColumn(name, F.coalesce(F.max(c).over(inside), F.col(f"_c_{c}")))
    return joined.drop(*[f"_c_{c}" for c in values])


def prefix_weights(rows: DataFrame, order: list[str], weights: dict[str, str], partitions: int | None = None, few: bool = False) -> DataFrame:
    """Running sums over the order of `order` without a window over all rows.

    weights maps a column to the name of its running sum, the row itself included.  The rows are dealt by
    range and written with their part's number; each part's sums reach the driver (one row a part), come back
    as offsets, and the running sums are then taken inside the parts.  With `few` the caller vouches for at
    most ONE_TASK_ROWS rows, which one task sorts and sums without a job of its own.
    """
    if few:
        every = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
        return rows.select("*", *[F.sum(c).over(every).alias(name) for c, name in weights.items()])
    count = partitions or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = materialise(rows.repartitionByRange(count, *order).withColumn("_part", F.spark_partition_id()), "prefix")
    sums = sorted(parts.groupBy("_part").agg(*[F.sum(c).alias(c) for c in weights]).collect(), key=lambda r: r["_part"])
    offsets, running = [], dict.fromkeys(weights, 0)
    for row in sums:
        offsets.append((row["_part"], *[int(running[c]) for c in weights]))
        for c in weights:
            running[c] += row[c]
    if not offsets:
        return parts.drop("_part").select("*", *[F.lit(0).cast("long").alias(name) for name in weights.values()])
    table = rows.sparkSession.createDataFrame(offsets, "_part int, " + ", ".join(f"_o_{c} long" for c in weights))
    inside = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    joined = parts.join(F.broadcast(table), "_part")
    for c, name in weights.items():
        joined = joined.withColumn(name, F.sum(c).over(inside) + F.col(f"_o_{c}"))
    return joined.drop("_part", *[f"_o_{c}" for c in weights])


def written_count(rows: DataFrame, label: str) -> tuple[DataFrame, int]:
    """A materialised table and its number of rows, counted as it is written."""
    seen = Observation(label)
    kept = materialise(rows.observe(seen, F.count(F.lit(1)).alias("n")), label)
    return kept, int(seen.get["n"])
