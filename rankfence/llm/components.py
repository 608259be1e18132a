"""Connected components of a graph too large for the driver, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import materialise, release

MAX_ROUNDS = 60


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large_star(edges: DataFrame) -> DataFrame:
    """Every node links its larger neighbours to the least of its neighbourhood."""
    arcs = _both_ways(edges)
    least = arcs.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    return arcs.where("b > a").join(least, "a").select(F.col("m").alias("a"), "b").where("a < b").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Every node links its smaller neighbours, and itself, to the least of them.  Edges have a < b."""
    least = edges.groupBy("b").agg(F.min("a").alias("m"))
    hung = edges.join(least, "b")
    own = least.select(F.col("m").alias("a"), "b")
    rest = hung.select(F.col("m").alias("a"), F.col("a").alias("b")).where("a < b")
    return own.unionByName(rest).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(id, component) for every node of the edges (a, b), component being the smallest id that it reaches.

    Each round halves the paths or better; the edges themselves never reach the driver, only their number and
    a checksum, by which the end is seen.  Hot nodes are pre-aggregated by the minimum and joined with their
    edges under adaptive skew handling.  Rounds without end are an error, not an answer.
    """
    clean = edges.where("a is not null and b is not null and a <> b")
    state = materialise(clean.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    mark = None
    for _ in range(MAX_ROUNDS):
        before, state = state, materialise(_small_star(_large_star(state)), "edges")
        release(before)
        found = state.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
        if found == mark:
            break
        mark = found
    else:
        raise RuntimeError(f"components have not settled after {MAX_ROUNDS} rounds")
    roots = state.select(F.col("a").alias("id")).distinct().withColumn("component", F.col("id"))
    return state.select(F.col("b").alias("id"), F.col("a").alias("component")).unionByName(roots)
