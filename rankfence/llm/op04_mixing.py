"""Mixing sources to target weights.

Words per source are aggregated, a target and so a repetition rate is derived for each source, and each
document is emitted floor(rate) times plus one hash-seeded Bernoulli copy whose probability is the fraction
of the rate.  Everything stays in DataFrame operations: one partial aggregation, windows over the table of
sources only, one join back on the source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankfence.llm.common import WORD_PATTERN

#: A target never exceeds so many times its source's size.
MAX_REPEATS = 3
SEED = "mix-1"
#: Hash values are the first 8 hex digits of an MD5, so fractions are multiples of 2**-32.
_HASH_RANGE = 4294967296.0


def word_count(text: Column) -> Column:
    """Number of words, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_repeats: int = MAX_REPEATS) -> DataFrame:
    """(source, source_size) -> the same with `target` and `rate`.

    Sources in code point order, null last, weigh `weights`, repeating.  Their targets share the sum of all
    sizes by weight; a target stops at max_repeats times its source's size and the excess is shared again by
    weight until none is above.  That fixed point is a water level: with the sources ordered by
    cap / weight, the first k are capped, and the rest have level * weight, where the level is what is left
    over the weight that is left.  The windows run over one row per source, never over documents.
    A source without words has target 0 and rate 0.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    classes = F.array(*[F.lit(int(w)) for w in weights])
    weighed = sizes.withColumn("weight", F.element_at(classes, ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")).cast("long")).withColumn(
        "cap", F.col("source_size") * F.lit(max_repeats).cast("long")
    )
    by_ratio = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    everything = by_ratio.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    weight_left = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    levels = weighed.withColumn("level", left / weight_left).withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
    # The level of the first source, in ratio order, that is not capped holds for all after it.
    first_fit = levels.withColumn("water", F.first(F.when(F.col("fits"), F.col("level")), ignorenulls=True).over(everything))
    target = F.when(F.col("water").isNull() | (F.col("water") * F.col("weight") > F.col("cap")), F.col("cap").cast("double")).otherwise(
        F.col("water") * F.col("weight")
    )
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    return first_fit.withColumn("target", target).withColumn("rate", rate).select("source", "source_size", "target", "rate")


def unit_hash(doc_id: Column, text: Column, seed: str = SEED) -> Column:
    """A number in [0, 1) from the document id, or its text where it has no id, and the seed."""
    name = F.coalesce(doc_id.cast("string"), F.concat(F.lit("null:"), F.md5(F.coalesce(text, F.lit("")))))
    digits = F.substring(F.md5(F.concat(name, F.lit(":" + seed))), 1, 8)
    return F.conv(digits, 16, 10).cast("double") / F.lit(_HASH_RANGE)


def repetitions(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_repeats: int = MAX_REPEATS, seed: str = SEED, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, copies, taken, and the columns named in `keep`.

    Null text counts 0 words; null is a source of its own; repeated rows are decided alike, each on its own;
    rows without a doc_id are decided by their texts.  An empty table gives an empty result.  Other columns of
    `docs` are ignored.
    """
    sized = docs.select("doc_id", "source", *keep, word_count(F.col("text")).alias("size"), unit_hash(F.col("doc_id"), F.col("text"), seed).alias("_chance"))
    sources = source_targets(docs.select("source", word_count(F.col("text")).alias("size")).groupBy("source").agg(F.sum("size").alias("source_size")), weights, max_repeats)
    sources = sources.withColumnRenamed("source", "mix_source")
    whole = F.floor(F.col("rate"))
    extra = F.when(F.col("_chance") < F.col("rate") - whole, F.lit(1)).otherwise(F.lit(0))
    joined = sized.join(sources, F.col("source").eqNullSafe(F.col("mix_source")), "left")
    return (
        joined.withColumn("copies", (whole + extra).cast("long"))
        .withColumn("taken", F.col("size") * F.col("copies"))
        .select("doc_id", "size", "source_size", "target", "copies", "taken", *keep)
    )


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: every document as often as its `copies`, with the columns of `docs`.

    The columns travel as one struct, so names that clash with the operator's own do no harm.
    """
    packed = docs.select("doc_id", "source", "text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"))
    counted = repetitions(packed, keep=("_row",), **options)
    return counted.where("copies > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("_row.*")
