"""What the methods of the comparison promise, as rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Method, passes, deterministic, error bound, needs knowledge of the data, parallel form, cost of one more quantile.
TRAITS = [
    ("run_fences", "1", True, "hard, two-sided", False, True, "constant"),
    ("adaptive_grid", "1", True, "none", False, False, "constant"),
    ("random_sample", "1", False, "probabilistic", True, True, "constant"),
    ("fixed_grid", "1 with a known range, else 2", True, "none", True, True, "constant"),
    ("constant_markers", "1", True, "none", False, False, "more markers"),
    ("recursive_partition", "log n", True, "exact", False, True, "more passes"),
    ("full_memory", "1", True, "exact", False, True, "constant"),
    ("narrowing", "few, by memory", True, "exact", False, True, "more passes"),
]


def method_traits(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TRAITS, "method string, passes string, deterministic boolean, bound string, needs_prior boolean, parallel boolean, extra_quantile string")
