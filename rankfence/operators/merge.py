"""Other ways to merge sorted sample lists: locally, by deterministic splitters, and by a bitonic network."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankfence.functions.cells import cuts_below
from rankfence.operators.ir import written_count
from rankfence.session import materialise, release


def into_blocks(samples: DataFrame, p: int) -> DataFrame:
    """(block, v, w): the runs dealt round robin to p logical workers."""
    return samples.select(F.pmod("run", F.lit(p)).cast("int").alias("block"), "v", "w")


def merge_local(blocks: DataFrame) -> DataFrame:
    """Each worker's list in order: block, pos (from 0), v, w."""
    return blocks.withColumn("pos", (F.row_number().over(Window.partitionBy("block").orderBy("v", "w")) - 1).cast("long")).select("block", "pos", "v", "w")


def splitters(local: DataFrame, p: int, s_prime: int) -> list:
    """p - 1 cuts from s_prime candidates: each worker gives evenly spaced elements, the sorted candidates are cut evenly.

    Only s_prime values reach the driver, a number that the caller sets.
    """
    each = max(1, s_prime // p)
    sized = local.withColumn("size", F.count(F.lit(1)).over(Window.partitionBy("block")))
    chosen = sized.where(F.expr(f"((pos + 1) * {each}) div size > (pos * {each}) div size")).select("v")
    found = sorted(r["v"] for r in chosen.collect())
    return sorted({found[(i * len(found)) // p - 1 if (i * len(found)) // p else 0] for i in range(1, p)}) if found else []


def merge_by_splitters(samples: DataFrame, p: int, s_prime: int, trace: list[int] | None = None) -> DataFrame:
    """bucket, v, w: buckets ascend and each is sorted, one partition a bucket; no value straddles two buckets.

    The rows that each round sends are added to `trace`.
    """
    local = materialise(merge_local(into_blocks(samples, p)), "local-lists")
    # A value equal to a cut goes to the lower side; cuts that fall together leave empty buckets.
    cuts = splitters(local, p, s_prime)
    routed = local.select(cuts_below(F.col("v"), cuts).alias("bucket"), "v", "w")
    if trace is not None:
        trace.append(local.count())
    return routed.repartitionById(p, F.col("bucket")).sortWithinPartitions("bucket", "v", "w")


def bucket_expansion(merged: DataFrame, p: int) -> DataFrame:
    """Largest bucket over the mean bucket."""
    sizes = merged.groupBy("bucket").agg(F.count(F.lit(1)).alias("size"))
    return sizes.agg(F.round(F.max("size") * p / F.sum("size"), 6).alias("beta"))


def bitonic_schedule(p: int) -> list[tuple[int, int]]:
    """(stage, step) of each compare-split round on p blocks: log p * (1 + log p) / 2 of them."""
    if p < 1 or p & (p - 1):
        raise ValueError("the number of blocks must be a power of two")
    return [(k, j) for k in range(1, p.bit_length()) for j in range(k - 1, -1, -1)]


def merge_bitonic(samples: DataFrame, p: int, trace: list[int] | None = None) -> DataFrame:
    """block, pos, v, w in order over p equal blocks, padding stripped: the merge of p sorted lists by compare-split rounds.

    Every round is one shuffle that pairs blocks; a pair is merged and one block keeps the low half, the other
    the high half.  Blocks are padded to the size of the largest with rows without weight, which sort last.
    The rows that each round sends are added to `trace`.
    """
    state = materialise(merge_local(into_blocks(samples, p)).withColumn("pad", F.lit(0)), "bitonic")
    size = state.groupBy("block").count().agg(F.max("count")).first()[0] or 0
    kind = samples.schema["v"].dataType.simpleString()
    every = samples.sparkSession.range(p).select(F.col("id").cast("int").alias("block"))
    held = state.groupBy("block").agg(F.count(F.lit(1)).alias("held"))
    missing = every.join(held, "block", "left").select("block", F.coalesce("held", F.lit(0)).alias("held")).where(F.col("held") < size)
    padding = missing.select("block", F.explode(F.sequence(F.col("held"), F.lit(size - 1).cast("long"))).alias("pos"), F.lit(None).cast(kind).alias("v"), F.lit(0).cast("long").alias("w"), F.lit(1).alias("pad"))
    state = materialise(state.unionByName(padding), "bitonic")
    schema = f"block int, pos long, v {kind}, w long, pad int"
    for stage, step in bitonic_schedule(p):

        def halves(table: pa.Table, stage: int = stage, step: int = step) -> pa.Table:
            blocks = np.unique(table.column("block").to_numpy())
            low, high = int(blocks.min()), int(blocks.max())
            ascending = not (low >> stage) & 1
            ordered = table.sort_by([("pad", "ascending"), ("v", "ascending"), ("w", "ascending")])
            half = table.num_rows // 2
            first, second = (low, high) if ascending else (high, low)
            block = np.r_[np.full(half, first), np.full(table.num_rows - half, second)].astype(np.int32)
            pos = np.r_[np.arange(half), np.arange(table.num_rows - half)]
            return pa.table({"block": block, "pos": pos, "v": ordered.column("v"), "w": ordered.column("w"), "pad": ordered.column("pad")})

        pair = F.least(F.col("block"), F.col("block").bitwiseXOR(F.lit(1 << step)))
        before = state
        state, moved = written_count(state.withColumn("pair", pair).groupBy("pair").applyInArrow(halves_of(halves), schema), "bitonic")
        release(before)
        if trace is not None:
            trace.append(moved)
    return state.where("pad = 0").select("block", "pos", "v", "w")


def halves_of(split):
    """The compare-split of one pair as a function of the group's table alone."""

    def run(table: pa.Table) -> pa.Table:
        return split(table.drop_columns(["pair"]))

    return run
