"""Measured costs: phases, share of input, scale-up, size-up, speed-up, passes, and work of the merges."""

from __future__ import annotations

import time
from math import log, sqrt

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from rankfence.functions.ranks import Fraction, qtiles
from rankfence.operators import apps, baselines, exact
from rankfence.operators.fences import fences, merge_global, quantile_fences
from rankfence.operators.ir import ONE_TASK_ROWS, totals
from rankfence.operators.measures import counts_around
from rankfence.operators.merge import into_blocks, merge_bitonic, merge_by_splitters, merge_local
from rankfence.operators.sampling import sample_runs_arrow
from rankfence.session import materialise


def _seconds(action) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


def _drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def _fenced(df: DataFrame, value: str, run_rows: int, samples_per_run: int, q: int = 10) -> None:
    """The whole method, from the scan to the fences on the driver."""
    quantile_fences(sample_runs_arrow(df, value, run_rows, samples_per_run), qtiles(q)).collect()


def warm_up(spark: SparkSession) -> None:
    """Start the workers and compile the plans once, so that the first measurement does not pay for it."""
    rows = materialise(spark.range(0, 100_000, 1, 8).withColumnRenamed("id", "v"), "warm-up")
    for _ in range(2):
        _fenced(rows, "v", 4096, 64)


def phase_profile(df: DataFrame, value: str, p: int, run_rows: int, samples_per_run: int, q: int = 10) -> DataFrame:
    """p, rows, phase, seconds, fraction: scan, sampling (less the scan), local merge, global merge, fences.

    Each phase's result is written inside its clock, so none pays for another.
    """
    spark = df.sparkSession
    column = df.select(value)
    rows = column.count()
    scan = _seconds(lambda: _drain(column))
    held: dict = {}

    def sample() -> None:
        held["samples"] = materialise(sample_runs_arrow(column, value, run_rows, samples_per_run), "samples")

    sampling = max(_seconds(sample) - scan, 0.0)
    count = held["samples"].count()
    local = _seconds(lambda: _drain(merge_local(into_blocks(held["samples"], p))))

    def merge() -> None:
        held["merged"] = materialise(merge_global(held["samples"], few=count <= ONE_TASK_ROWS), "merged")
        held["totals"] = totals(held["samples"])

    whole = _seconds(merge)
    last = _seconds(lambda: fences(held["merged"], held["totals"], qtiles(q)).collect())
    phases = {"scan": scan, "sampling": sampling, "local_merge": local, "global_merge": whole, "fences": last}
    total = sum(phases.values())
    return spark.createDataFrame([(p, rows, k, s, s / total) for k, s in phases.items()], "p int, rows long, phase string, seconds double, fraction double")


def io_share(df: DataFrame, value: str, run_rows: int, samples_per_run: int) -> float:
    """Time of the scan alone over time of the whole method."""
    column = df.select(value)
    scan = _seconds(lambda: _drain(column))
    return min(1.0, scan / _seconds(lambda: _fenced(column, value, run_rows, samples_per_run)))


def scale_report(kind: str, make, value: str, workers: list[int], rows: int, run_rows: int, samples_per_run: int, spark: SparkSession) -> DataFrame:
    """kind, p, rows, seconds, ratio of the whole method, scan to fences.

    scale_up: rows for each worker fixed; size_up: workers fixed (the first), the sizes are rows times each
    number; speed_up: rows in all fixed.  make(rows, parts) gives the data, written before the clock starts.
    """
    if kind not in ("scale_up", "size_up", "speed_up"):
        raise ValueError(f"unknown report {kind}")
    out, first = [], None
    for w in workers:
        size = rows if kind == "speed_up" else rows * w
        parts = workers[0] if kind == "size_up" else w
        data = materialise(make(size, parts), "scale")
        seconds = _seconds(lambda data=data, parts=parts: _fenced(data.coalesce(parts), value, run_rows, samples_per_run))
        first = first or seconds
        out.append((kind, w, size, seconds, first / seconds if kind == "speed_up" else seconds / first))
    return spark.createDataFrame(out, "kind string, p int, rows long, seconds double, ratio double")


def passes(df: DataFrame, value: str, run_rows: int, stride: int) -> DataFrame:
    """rows, rows_seen, rows_kept: how many rows the sampler pulled from the base data, and how many samples it kept."""
    seen = Observation("base")
    watched = df.select(value).observe(seen, F.count(F.lit(1)).alias("rows_seen"))
    kept = materialise(sample_runs_arrow(watched, value, run_rows, stride=stride), "samples")
    return df.sparkSession.createDataFrame([(df.count(), int(seen.get["rows_seen"]), kept.count())], "rows long, rows_seen long, rows_kept long")


def _watched(df: DataFrame, seen) -> DataFrame:
    """The same rows, added to an accumulator as they are pulled."""

    def run(batches):
        for batch in batches:
            seen.add(batch.num_rows)
            yield batch

    return df.mapInArrow(run, df.schema)


def measured_traits(df: DataFrame, value: str, key: str, memory: int, fractions: list[Fraction]) -> DataFrame:
    """method, passes, memory_rows, passes_ok, memory_ok: rows pulled from the base data over its rows, and rows or cells held, against the traits.

    One-pass methods must pull every row once, the fixed grid without a known range twice, the others more
    often; memory counts the samples, cells, or markers that reach the end, all rows for the exact in-memory method.
    """
    spark, n = df.sparkSession, df.where(F.col(value).isNotNull()).count()
    run_rows = -(-n // 5)
    points = max(1, memory // 5)
    sampled = lambda rows: materialise(sample_runs_arrow(rows.coalesce(1), value, run_rows, samples_per_run=points), "samples")
    methods = {
        "run_fences": (lambda rows: sampled(rows).count(), "one", memory),
        "adaptive_grid": (lambda rows: memory * len(baselines.adaptive_grid(rows.coalesce(1), value, memory, fractions).take(1)), "one", memory),
        "random_sample": (lambda rows: memory * len(baselines.random_sample(rows, value, key, memory, 7, fractions).take(1)), "one", memory),
        "fixed_grid": (lambda rows: memory * len(baselines.fixed_grid(rows, value, memory, fractions).take(1)), "more", memory),
        "constant_markers": (lambda rows: 5 * len(baselines.marker_quantiles(rows.coalesce(1), value, fractions).collect()), "one", 5 * len(fractions)),
        "recursive_partition": (lambda rows: baselines.partition_select(rows, value, fractions).count(), "more", len(fractions)),
        "full_memory": (lambda rows: n * len(baselines.full_memory_quantile(rows, value, fractions).take(1)), "one", n),
        "narrowing": (lambda rows: memory * baselines.narrowing_select(rows, value, fractions[len(fractions) // 2], memory, key).count(), "more", memory),
    }
    out = []
    for name, (run, stated, most) in methods.items():
        seen = spark.sparkContext.accumulator(0)
        held = run(_watched(df, seen))
        passes = seen.value / max(n, 1)
        out.append((name, passes, held, passes == 1 if stated == "one" else passes > 1, held <= most))
    return spark.createDataFrame(out, "method string, passes double, memory_rows long, passes_ok boolean, memory_ok boolean")


def kept_bounds(df: DataFrame, value: str, key: str, memory: int) -> DataFrame:
    """method, n, alpha, value, kept: whether each method's median of all rows lies where its bound says; no rows without elements.

    The fences must enclose the true element and keep their limits of rows, the exact methods must return it.
    The sample may be off by what `memory` draws exceed once in a million times, whatever the distribution
    (sqrt(ln(2 / 1e-6) / 2 memory) of the rows); methods without a bound get 5 % of the rows.
    """
    half = Fraction(1, 2)
    n = df.where(F.col(value).isNotNull()).count()
    if not n:
        return df.sparkSession.createDataFrame([], f"method string, n long, alpha long, value {df.schema[value].dataType.simpleString()}, kept boolean")
    fence = apps.fence_report(df, value, [half]).first()
    drawn, near = int(n * sqrt(log(2e6) / (2 * memory))), int(n * 0.05)
    answers = [
        ("adaptive_grid", baselines.adaptive_grid(df, value, memory, [half]).first()["estimate"], near),
        ("random_sample", baselines.random_sample(df, value, key, memory, 7, [half]).first()["estimate"], drawn),
        ("fixed_grid", baselines.fixed_grid(df, value, memory, [half]).first()["estimate"], near),
        ("constant_markers", baselines.marker_quantiles(df, value, [half]).first()["estimate"], near),
        ("recursive_partition", baselines.partition_select(df, value, [half]).first()["value"], 0),
        ("full_memory", baselines.full_memory_quantile(df, value, [half]).first()["value"], 0),
        ("narrowing", baselines.narrowing_select(df, value, half, memory, key).first()["value"], 0),
    ]
    points = [("run_fences", fence["lo"], fence["hi"], fence["max_rows_below"], fence["max_rows_above"] + 1)] + [(m, float(x), float(x), rows, rows) for m, x, rows in answers]
    counted = counts_around(df, value, df.sparkSession.createDataFrame(points, "method string, lo double, hi double, below long, above long"), ("lo", "hi"))
    alpha = F.lit(half.rank(n)).cast("long")
    limits = (alpha - F.greatest("lo_le", F.lit(1)) <= F.col("below")) & (F.col("hi_lt") + 1 - alpha <= F.col("above"))
    encloses = (F.col("method") != "run_fences") | ((F.col("lo_lt") < alpha) & (F.col("hi_le") >= alpha))
    truth = exact.exact_quantiles(df, value, [half]).first()["value"]
    return counted.select("method", F.col("n"), alpha.alias("alpha"), F.lit(truth).alias("value"), (limits & encloses).alias("kept"))


def merge_counts(samples: DataFrame, p: int, s_prime: int) -> DataFrame:
    """method, rounds, rows_moved of the merges on p blocks, counted while they run (the bitonic one pads its blocks)."""
    rows = []
    for name, run in (("bitonic", lambda t: merge_bitonic(samples, p, t)), ("splitters", lambda t: merge_by_splitters(samples, p, s_prime, t))):
        trace: list[int] = []
        _drain(run(trace))
        rows.append((name, len(trace), sum(trace)))
    return samples.sparkSession.createDataFrame(rows, "method string, rounds int, rows_moved long")


def merge_work(samples: int, p: int) -> dict[str, tuple[int, int]]:
    """Shuffle rounds and rows moved by each merge of `samples` rows on p blocks."""
    steps = (p.bit_length() - 1) * p.bit_length() // 2
    return {"range": (1, samples), "splitters": (1, samples), "bitonic": (steps, steps * samples)}
