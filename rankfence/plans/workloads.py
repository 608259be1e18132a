"""The experiments on generated keys at their published sizes: python -m rankfence.plans.workloads NAME [rows].

accuracy: errors for three sample sizes; sizes: errors for growing data; memory: rivals with 3,000 points;
parallel: errors on eight workers, up to 32M keys; merges: times of the merge methods, lists of 1K to 128K;
io: share of input; phases, scale_up, size_up, speed_up: measured times of the whole method; layouts: skew, ties
and sorted arrival.

A worker is a task, and as many run at once as the machine has cores: workers beyond them (16 were published)
say nothing about time here, so the timed experiments stop at 8; `merges` has 16 logical workers too.
"""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankfence.functions import costmodel
from rankfence.functions.ranks import qtiles
from rankfence.operators import baselines, exact, measures, merge
from rankfence.operators.fences import fences, merge_global
from rankfence.operators.ir import totals
from rankfence.operators.sampling import sample_runs_arrow
from rankfence.plans import profile
from rankfence.session import materialise, ship_package
from rankfence.sources.datagen import gen_uniform, gen_zipf

MAKERS = {"uniform": gen_uniform, "zipf": gen_zipf}
RUN_ROWS = 100_000


def keys(spark: SparkSession, kind: str, n: int, parts: int, seed: int = 1) -> DataFrame:
    """Generated keys, written once so that the clock never covers the generator; each part is a worker's share."""
    return materialise(MAKERS[kind](spark, n, seed=seed, parts=parts).select("v"), "keys")


def errors(df: DataFrame, run_rows: int, points: int, q: int = 10) -> dict:
    """Span error of each decile, gap and shift errors of one data set, in percent."""
    kept = materialise(sample_runs_arrow(df, "v", run_rows, samples_per_run=points), "samples")
    rows = materialise(fences(merge_global(kept), totals(kept), qtiles(q, last=True)), "fences")
    located = materialise(measures.positions(df, "v", rows, exact.exact_from_bounds(df, "v", exact.enclosing(rows))), "located")
    spans = [r["span"] for r in measures.span_error(located.where(F.col("num") < q)).orderBy("num").collect()]
    return {"span": spans, "gap": measures.gap_error(located, q).first()[0], "gap_without_last": measures.gap_error(located, q, last_gap=False).first()[0], "shift": measures.shift_error(located, q).first()[0]}


def _row(label: str, found: dict) -> tuple:
    return (label, *[round(x, 3) for x in found["span"]], found["gap"], found["gap_without_last"], found["shift"])


_ERRORS = "setting string, " + ", ".join(f"p{i}0 double" for i in range(1, 10)) + ", gap double, gap_without_last double, shift double"


def accuracy(spark: SparkSession, n: int = 10**6) -> DataFrame:
    """Sample sizes 250, 500 and 1,000, runs of 100,000, uniform and Zipf keys."""
    rows = []
    for kind in MAKERS:
        data = keys(spark, kind, n, 1)
        rows += [_row(f"{kind} s={s}", errors(data, RUN_ROWS, s)) for s in (250, 500, 1000)]
    return spark.createDataFrame(rows, _ERRORS)


def sizes(spark: SparkSession, n: int = 10**6) -> DataFrame:
    """1, 5 and 10 times n keys, 1,000 samples a run."""
    return spark.createDataFrame([_row(f"{kind} n={k * n}", errors(keys(spark, kind, k * n, 1), RUN_ROWS, 1000)) for kind in MAKERS for k in (1, 5, 10)], _ERRORS)


def memory(spark: SparkSession, n: int = 10**6) -> DataFrame:
    """Errors by decile with 3,000 points or cells for each method; five runs, 600 samples each."""
    rows = []
    for kind, make in MAKERS.items():
        data = materialise(make(spark, n, seed=1, parts=1), "keys")
        rows += [(kind, "run_fences", i + 1, e) for i, e in enumerate(errors(data.select("v"), n // 5, 600)["span"])]
        alphas = spark.createDataFrame([(f.num, f.den, f.rank(n)) for f in qtiles(10)], "num int, den int, alpha long")
        rivals = {
            "adaptive_grid": baselines.adaptive_grid(data, "v", 3000, qtiles(10)),
            "random_sample": baselines.random_sample(data, "v", "id", 3000, 7, qtiles(10)).join(alphas, ["num", "den"]),
            "fixed_grid": baselines.fixed_grid(data, "v", 3000, qtiles(10)),
            "constant_markers": baselines.marker_quantiles(data, "v", qtiles(10)),
        }
        for name, found in rivals.items():
            rows += [(kind, name, r["num"], r["error"]) for r in measures.point_error(data, "v", found, n).collect()]
    return spark.createDataFrame(rows, "keys string, method string, decile int, error double")


def parallel(spark: SparkSession, n: int = 10**6, workers: int = 8) -> DataFrame:
    """Errors on eight workers with runs of 128K and 1K samples, n / 2 to 32 n keys in all; short runs where a worker has less."""
    return spark.createDataFrame([_row(f"n={size}", errors(keys(spark, "uniform", size, workers), 1 << 17, 1000)) for size in (n // 2, *(n << k for k in range(6)))], _ERRORS)


def merges(spark: SparkSession, n: int = 1 << 17) -> DataFrame:
    """Seconds of both merges of sorted lists of 1,024 to n elements, doubling, on 2 to 16 logical workers, and what the cost model says."""
    rows = []
    for p in (2, 4, 8, 16):
        size = 1024
        while size <= n:
            drawn = gen_uniform(spark, p * size, seed=p, parts=p)
            lists = materialise(drawn.select(F.pmod("id", F.lit(p)).alias("run"), F.col("v"), F.lit(1).cast("long").alias("w")), "lists")
            for name, run in (("bitonic", lambda lists=lists, p=p: merge.merge_bitonic(lists, p)), ("splitters", lambda lists=lists, p=p: merge.merge_by_splitters(lists, p, p * p))):
                began = time.perf_counter()
                run().write.format("noop").mode("overwrite").save()
                model = costmodel.bitonic_cost(costmodel.Machine(), size * p, p, 1, 1) if name == "bitonic" else costmodel.splitter_cost(costmodel.Machine(), size * p, p, 1, 1, p * p)
                rows.append((p, size, name, round(time.perf_counter() - began, 3), model["merge"]))
            size *= 2
    return spark.createDataFrame(rows, "p int, list_rows int, method string, seconds double, modelled double")


def io(spark: SparkSession, n: int = 4 * 10**6) -> DataFrame:
    """Share of input in the whole method, n / 8 to n keys for each of 1 to 8 workers."""
    rows = [(p, size, profile.io_share(keys(spark, "uniform", size * p, p), "v", 1 << 17, 1024)) for size in (n // 8, n // 4, n // 2, n) for p in (1, 2, 4, 8)]
    return spark.createDataFrame(rows, "p int, rows_each long, io_share double")


def phases(spark: SparkSession, n: int = 4 * 10**6) -> DataFrame:
    """Shares of the phases, n keys for each of 1, 2, 4 and 8 workers; the scan's share is the share of input."""
    out = None
    for p in (1, 2, 4, 8):
        part = profile.phase_profile(keys(spark, "uniform", n * p, p), "v", p, 1 << 17, 1024)
        out = part if out is None else out.unionByName(part)
    return out


def _scale(kind: str):
    def run(spark: SparkSession, n: int = 4 * 10**6) -> DataFrame:
        return profile.scale_report(kind, lambda size, parts: gen_uniform(spark, size, parts=parts).select("v"), "v", [1, 2, 4, 8], n, 1 << 17, 1024, spark)

    return run


def layouts(spark: SparkSession, n: int = 10**6) -> DataFrame:
    """Errors with other arrivals and shapes: sorted, skewed, and heavily tied keys."""
    plain = keys(spark, "uniform", n, 1)
    shapes = {
        "uniform": plain,
        "sorted": materialise(plain.coalesce(1).sortWithinPartitions("v"), "keys"),
        "skew 0.3": materialise(gen_zipf(spark, n, theta=0.3, parts=1).select("v"), "keys"),
        "50 values": materialise(gen_uniform(spark, n, 50, parts=1).select("v"), "keys"),
    }
    return spark.createDataFrame([_row(name, errors(df, RUN_ROWS, 1000)) for name, df in shapes.items()], _ERRORS)


WORKLOADS = {"accuracy": accuracy, "sizes": sizes, "memory": memory, "parallel": parallel, "merges": merges, "io": io, "phases": phases, "scale_up": _scale("scale_up"), "size_up": _scale("size_up"), "speed_up": _scale("speed_up"), "layouts": layouts}


def main(args: list[str]) -> None:
    """Run the named experiment; with `all`, every one."""
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    ship_package(spark)
    profile.warm_up(spark)
    for name in WORKLOADS if args[0] == "all" else args[:1]:
        print(name, flush=True)
        WORKLOADS[name](spark, *map(int, args[1:])).show(200, truncate=False)


if __name__ == "__main__":
    main(sys.argv[1:])
