"""A corpus from raw documents to token ids, in five stages.

Each stage takes (spark, docs, sf_dir) and returns the documents that it keeps, with the columns of
`documents`; the last returns token ids.  Between two stages the documents are written and read again, so a
stage that fails can start from what its predecessor wrote.  All stages take null texts, null ids, repeated
rows, columns of any name and empty tables, with the results that their operators state.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankfence.llm import op02_pieces, op03_quality, op04_mixing, op06_exact_dedup, op10_minhash
from rankfence.llm.common import materialise, read_table
from rankfence.session import ship_package

#: Vocabulary of the last stage, on the driver.
PIECE_MODEL = "/opt/tokenizers/piece_bpe_32k.model"


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go; null and empty texts have the score of the bias."""
    ship_package(spark)
    return op03_quality.accepted(docs, read_table(spark, sf_dir, "labels"))


def exact_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts stays, and just one row of it; null and empty texts are a group."""
    ship_package(spark)
    return op06_exact_dedup.without_repeats(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays; texts without words, and rows without an id, all stay."""
    ship_package(spark)
    return op10_minhash.without_near_duplicates(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated, or left out, so that the sources reach their target weights; null is a source."""
    ship_package(spark)
    return op04_mixing.mix(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids, round_trip, source of every document of the mix; null texts have no ids."""
    ship_package(spark)
    return op02_pieces.encode_documents(docs, op02_pieces.Vocabulary.load(PIECE_MODEL), keep=("source",))


STAGES = [("quality", quality), ("exact_duplicates", exact_duplicates), ("near_duplicates", near_duplicates), ("source_mix", source_mix), ("tokens", tokens)]

#: SQL cannot express the learned classifier, MinHash or piece encoding; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`."""
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
