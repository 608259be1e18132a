"""The cost models and the planner applied to the sizes, runs and samples that tables have."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import inf, log2

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import from_arrow_schema

from rankfence.functions import costmodel, planner


def by_row(table: DataFrame, rule: Callable[..., Iterator[tuple]], fields: pa.Schema) -> DataFrame:
    """What the rule gives for each row, passed by column name; it runs in the tasks, so the plan stays one that reads the table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [made for given in batch.to_pylist() for made in rule(**given)]
            yield pa.RecordBatch.from_pylist([dict(zip(fields.names, row, strict=True)) for row in rows], schema=fields)

    return table.mapInArrow(run, from_arrow_schema(fields))


def shapes(runs: DataFrame) -> DataFrame:
    """fixture, n, run_rows, samples of runs (fixture, size, n_samples): all rows, the largest run, and the most samples kept of one."""
    return runs.groupBy("fixture").agg(F.sum("size").alias("n"), F.max("size").alias("run_rows"), F.max("n_samples").alias("samples"))


def rows_needed(shaped: DataFrame, machine: costmodel.Machine, wanted: float, ps: list[int]) -> DataFrame:
    """For each shape, merge and p: the efficiency at the rows there are, log2 of the rows that keep the wanted one (null: no size does), and whether there are as many."""
    fields = pa.schema({"fixture": pa.string(), "n": pa.int64(), "run_rows": pa.int64(), "samples": pa.int64(), "merge": pa.string(), "p": pa.int32(), "efficiency": pa.float64(), "log2_rows": pa.float64(), "enough": pa.bool_()})

    def rule(fixture: str, n: int, run_rows: int, samples: int) -> Iterator[tuple]:
        for kind in ("bitonic", "splitters"):
            for p, least in costmodel.isoefficiency(machine, wanted, ps, kind, run_rows, samples).items():
                efficiency = costmodel.efficiency(machine, n, p, run_rows, samples, kind)
                yield fixture, n, run_rows, samples, kind, p, round(efficiency, 6), None if least == inf else round(log2(least), 4), least <= n

    return by_row(shaped, rule, fields)


def merge_times(runs: DataFrame, machine: costmodel.Machine, ps: list[int]) -> DataFrame:
    """For runs (fixture, run, n_samples) dealt in turn to p processors: the longest list on one, the time of either merge for it, and the winner."""
    fields = pa.schema({"fixture": pa.string(), "p": pa.int32(), "list_rows": pa.int64(), "bitonic": pa.float64(), "splitters": pa.float64(), "winner": pa.string()})

    def rule(fixture: str, p: int, list_rows: int) -> Iterator[tuple]:
        b = costmodel.bitonic_cost(machine, list_rows * p, p, 1, 1)["merge"]
        s = costmodel.splitter_cost(machine, list_rows * p, p, 1, 1, p * p)["merge"]
        yield fixture, p, list_rows, round(b, 3), round(s, 3), "bitonic" if b <= s else "splitters"

    dealt = runs.select("fixture", "run", "n_samples", F.explode(F.array(*[F.lit(p) for p in ps])).alias("p"))
    lists = dealt.groupBy("fixture", "p", F.pmod("run", "p").alias("at")).agg(F.sum("n_samples").alias("list_rows"))
    return by_row(lists.groupBy("fixture", "p").agg(F.max("list_rows").alias("list_rows")), rule, fields)


def plans(sizes: DataFrame, wanted: list[tuple[int, int, float]]) -> DataFrame:
    """For each column (source, n) and each (memory_rows, q, error): its runs, their rows and samples, the memory, whether that fits, and the quantiles that the memory allows."""
    fields = pa.schema({"source": pa.string(), "n": pa.int64(), "memory_rows": pa.int64(), "q": pa.int32(), "runs": pa.int64(), "run_rows": pa.int64(), "samples_per_run": pa.int64(), "memory": pa.int64(), "feasible": pa.bool_(), "most_quantiles": pa.int64()})

    def rule(source: str, n: int) -> Iterator[tuple]:
        for memory_rows, q, error in wanted:
            p = planner.plan(n, memory_rows, q, error)
            yield source, n, memory_rows, q, p.runs, p.run_rows, p.samples_per_run, p.memory, p.feasible, planner.most_quantiles(n, memory_rows)

    return by_row(sizes, rule, fields)


def step_counts(runs: DataFrame, per_run: tuple[int, ...], q: int) -> DataFrame:
    """For runs (fixture, run, size) and each number of samples, at most the rows of the largest run: steps of each phase for one processor, and the rows held."""
    fields = pa.schema({"fixture": pa.string(), "n": pa.int64(), "runs": pa.int64(), "s": pa.int64(), "read": pa.float64(), "select": pa.float64(), "merge": pa.float64(), "total": pa.float64(), "select_dominates": pa.bool_(), "memory": pa.float64()})

    def rule(fixture: str, n: int, runs: int, largest: int) -> Iterator[tuple]:
        m = n / runs
        for s in sorted({min(s, largest) for s in per_run}):
            c = costmodel.seq_cost(n, m, s, q)
            yield fixture, n, runs, s, *[round(c[k], 3) for k in ("read", "select", "merge", "total")], costmodel.select_dominates(n, m, s), round(costmodel.memory_rows(n, runs, s), 3)

    return by_row(runs.groupBy("fixture").agg(F.sum("size").alias("n"), F.count(F.lit(1)).alias("runs"), F.max("size").alias("largest")), rule, fields)
