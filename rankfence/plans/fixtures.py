"""Columns of the given tables that stand for the experiments' data, with their runs and sample sizes."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from rankfence.operators.sampling import runs_by_key, sample_runs_sql
from rankfence.sources.tables import load


@dataclass(frozen=True)
class Fixture:
    """A value column, the key and size of its runs, and either points a run or a stride."""

    table: str
    value: str
    key: str
    run_rows: int
    points: int | None = None
    stride: int | None = None

    def read(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return load(spark, sf_dir, self.table)

    def samples(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return sample_runs_sql(runs_by_key(self.read(spark, sf_dir), self.value, self.key, self.run_rows), self.points, self.stride)

    def but(self, **changes) -> Fixture:
        return replace(self, **changes)


UNIFORM = Fixture("orders", "o_totalprice", "o_orderkey", 1500, points=100)
SKEWED = Fixture("events", "value", "event_id", 1000, points=100)
UNEQUAL = Fixture("lineitem", "l_extendedprice", "l_orderkey", 1500, stride=60)
TIES = UNEQUAL.but(value="l_quantity")
FEW_VALUES = UNEQUAL.but(value="l_discount")
HEAVY_TAIL = Fixture("documents", "n_chars", "doc_id", 100, stride=4)
DATES = UNEQUAL.but(value="l_shipdate")
NEGATIVE = Fixture("customer", "c_acctbal", "c_custkey", 150, stride=5)
PAIRS = Fixture("part", "p_retailprice", "p_partkey", 200, stride=4)
TWO_VALUES = Fixture("labels", "toxic", "doc_id", 250, stride=5)
FRACTIONAL = UNIFORM.but(points=70)
TAIL_RUN = Fixture("orders", "o_totalprice", "o_orderkey", 4000, stride=40)

NUMERIC = {"uniform": UNIFORM, "skewed": SKEWED, "unequal": UNEQUAL, "ties": TIES, "few_values": FEW_VALUES, "heavy_tail": HEAVY_TAIL, "negative": NEGATIVE, "pairs": PAIRS, "two_values": TWO_VALUES}
