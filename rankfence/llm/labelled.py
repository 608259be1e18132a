"""A bounded, repeatable sample of labelled texts for models trained on the driver."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id as text, mod `modulus`; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(modulus).cast("long"))


@dataclass(frozen=True)
class Sample:
    """UTF-8 texts and their labels, in an order that depends on the ids only."""

    texts: list[bytes]
    labels: list[int]


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, usable: Column, per_class: int, most_bytes: int) -> Sample:
    """At most `per_class` texts of either label among the labels for which `usable` holds, in the order of a hash of the id.

    The ids are chosen from the labels alone, so the texts are found in one scan of the documents against a
    broadcast of at most 2 * per_class ids.  Whole texts are taken until `most_bytes` are reached.
    """
    known = labels.where(usable & F.col(column).isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(column).cast("int").alias("label"))
    order = F.xxhash64("doc_id")
    chosen = [known.where(F.col("label") == value).orderBy(order, "doc_id").limit(per_class) for value in (0, 1)]
    ids = F.broadcast(chosen[0].unionByName(chosen[1]).withColumnRenamed("doc_id", "_id"))
    found = docs.select("doc_id", "text").join(ids, F.col("doc_id") == F.col("_id")).withColumn("_size", F.octet_length(F.coalesce("text", F.lit(""))))
    # The sizes come first, so that no more than `most_bytes` of text reach the driver.
    total, keep = 0, []
    for row in sorted(found.select(order.alias("h"), "doc_id", "_size").distinct().collect()):
        if total + row["_size"] <= most_bytes:
            total += row["_size"]
            keep.append(row["doc_id"])
    if not keep:
        return Sample([], [])
    wanted = F.broadcast(docs.sparkSession.createDataFrame([(int(i),) for i in keep], "_keep long"))
    rows = found.join(wanted, F.col("doc_id") == F.col("_keep")).select("doc_id", "label", F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("data")).toPandas()
    place = {d: i for i, d in enumerate(keep)}
    rows = rows.drop_duplicates("doc_id").sort_values("doc_id", key=lambda c: c.map(place))
    return Sample([bytes(x) for x in rows["data"]], [int(x) for x in rows["label"]])
