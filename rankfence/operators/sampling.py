"""Runs and their regular samples, by key in SQL or by layout in one Arrow pass."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankfence.functions.selection import cut_ranks, select_ranks
from rankfence.operators.ir import SAMPLE_COLUMNS, normalised


def runs_by_key(df: DataFrame, value: str, key: str, run_rows: int | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """(run, v), with the columns named in `keys` in front: rows whose key (an SQL expression) divided by run_rows is the same are a run.

    Without run_rows the key is the run itself.  Nulls are no elements.
    """
    run = F.expr(f"({key}) div {run_rows}" if run_rows else key)
    return df.select(*keys, run.cast("long").alias("run"), normalised(F.col(value), df.schema[value].dataType).alias("v")).where("v is not null")


def runs_by_layout(df: DataFrame, value: str, run_rows: int) -> DataFrame:
    """(run, v): run_rows rows at a time as they lie in each partition, without a shuffle."""
    kind = df.schema[value].dataType
    numbered = df.where(F.col(value).isNotNull()).select(normalised(F.col(value), kind).alias("v"), F.monotonically_increasing_id().alias("_id"))
    per_part = 1 << 33
    part, offset = F.floor(F.col("_id") / F.lit(per_part)), F.pmod("_id", F.lit(per_part))
    return numbered.select((part * F.lit(per_part) + F.floor(offset / F.lit(run_rows))).cast("long").alias("run"), "v")


def sample_runs_sql(runs: DataFrame, samples_per_run: int | None = None, stride: int | None = None, keys: tuple[str, ...] = ()) -> DataFrame:
    """Samples of runs (run, v), with the columns named in `keys` in front: ranks inside each run, then a filter.

    With a stride every stride-th rank is kept, with samples_per_run the rounded-up multiples of size / points;
    the run's last element always is.  Each sample's weight is the gap to the rank kept before it.
    """
    if (samples_per_run is None) == (stride is None):
        raise ValueError("give either samples_per_run or stride")
    part = Window.partitionBy(*keys, "run")
    ranked = runs.withColumn("rk", F.row_number().over(part.orderBy("v")).cast("long")).withColumn("size", F.count(F.lit(1)).over(part)).withColumn("vmin", F.min("v").over(part))
    if stride is not None:
        kept = ranked.where((F.col("rk") % stride == 0) | (F.col("rk") == F.col("size")))
    else:
        points = f"least({int(samples_per_run)}L, size)"
        kept = ranked.where(F.expr(f"(rk * {points}) div size > ((rk - 1) * {points}) div size"))
    order = part.orderBy("rk")
    seq = F.row_number().over(order)
    return kept.withColumn("w", F.col("rk") - F.lag("rk", 1, 0).over(order)).withColumn("seq", seq).select(*keys, *SAMPLE_COLUMNS)


def sample_runs_arrow(df: DataFrame, value: str, run_rows: int, samples_per_run: int | None = None, stride: int | None = None, selector: str = "bisect") -> DataFrame:
    """Samples in one pass over one column, inside the scan's tasks, without a shuffle.

    A task buffers run_rows elements at a time across Arrow batches, picks the sample points by multi-selection
    and emits only them; the rest of a partition is a short run.  A run's least element comes with its samples
    in the same stream, so a repeated task cannot mix two attempts.  Numbers, dates and times are selected as
    numbers; other orderable types by sorting.
    """
    kind = df.schema[value].dataType

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        number = (context.partitionId() if context else 0) << 33
        parts: list[pa.Array] = []
        held = 0

        def flush(column: pa.Array) -> pa.RecordBatch:
            ranks = cut_ranks(len(column), samples_per_run, stride)
            if pa.types.is_integer(column.type) or pa.types.is_floating(column.type) or pa.types.is_temporal(column.type):
                raw = column.view(pa.int64()) if pa.types.is_timestamp(column.type) else column.view(pa.int32()) if pa.types.is_date32(column.type) else column
                values = raw.to_numpy(zero_copy_only=False)
                picked = pa.array(select_ranks(values, ranks, selector), raw.type).view(column.type)
                least = pa.array([values.min() if not (values.dtype.kind == "f" and np.isnan(values).any()) else np.sort(values)[0]], raw.type).view(column.type)
            else:
                by = pa.compute.sort_indices(column)
                picked, least = column.take(by.take(pa.array(ranks - 1))), column.take(by[:1])
            count = len(ranks)
            weights = np.diff(np.r_[0, ranks])
            return pa.RecordBatch.from_arrays(
                [pa.array(np.full(count, number), pa.int64()), pa.array(np.arange(1, count + 1), pa.int32()), picked, pa.array(weights, pa.int64()), pa.concat_arrays([least] * count) if count < 2 else least.take(pa.array(np.zeros(count, dtype=np.int64)))],
                names=list(SAMPLE_COLUMNS),
            )

        import pyarrow.compute  # noqa: F401

        for batch in batches:
            column = batch.column(0).drop_null()
            while len(column):
                take = min(run_rows - held, len(column))
                parts.append(column[:take])
                held += take
                column = column[take:]
                if held == run_rows:
                    yield flush(pa.concat_arrays(parts))
                    number += 1
                    parts, held = [], 0
        if held:
            yield flush(pa.concat_arrays(parts))

    name = kind.simpleString()
    narrow = df.select(normalised(F.col(value), kind).alias("v"))
    return narrow.mapInArrow(run, f"run long, seq int, v {name}, w long, vmin {name}")
