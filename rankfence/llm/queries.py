"""The queries of the text operators, each over whole tables, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from hashlib import sha256

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankfence.llm import op01_suffix, op02_pieces, op03_quality, op04_mixing, op05_toxicity, op06_exact_dedup, op07_topk, op08_packing, op09_token_counts, op10_minhash
from rankfence.llm.bpe import ByteTokenizer
from rankfence.llm.common import read_table
from rankfence.llm.sql import ORACLE

#: Where the public tokenizers' vocabulary files lie on the driver.
TOKENIZERS = "/opt/tokenizers"


def op1_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op01_suffix.remove_repeats(read_table(spark, sf_dir, "documents")).drop("span_begins", "span_stops", "passage_begins", "passage_stops")


def op2_sentencepiece(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    vocabulary = op02_pieces.Vocabulary.load(f"{tokenizers}/piece_bpe_32k.model")
    return op02_pieces.encode_documents(read_table(spark, sf_dir, "documents"), vocabulary)


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return op03_quality.score(docs, op03_quality.fit(docs, read_table(spark, sf_dir, "labels")))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op04_mixing.repetitions(read_table(spark, sf_dir, "documents"))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return op05_toxicity.score(docs, op05_toxicity.fit(docs, read_table(spark, sf_dir, "labels")))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op06_exact_dedup.exact_dedup(read_table(spark, sf_dir, "documents"))


def op7_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = op07_topk.integer_vectors(read_table(spark, sf_dir, "embeddings"))
    return op07_topk.top_k(vectors.where("vec_id % 50 = 0"), vectors)


def op8_packed_rows(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    return op08_packing.pack(read_table(spark, sf_dir, "documents"), ByteTokenizer.load(f"{tokenizers}/byte_bpe_50k.tiktoken"))


def op9_token_counts(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    return op09_token_counts.section_counts(read_table(spark, sf_dir, "documents"), ByteTokenizer.load(f"{tokenizers}/byte_bpe_50k.tiktoken"))


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op10_minhash.near_duplicates(read_table(spark, sf_dir, "documents"))


# --- audits: what the operators made, put back together and held against the table ------------


def pieces_decoded(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    """Digest and length of every text, encoded to pieces and decoded again."""
    vocabulary = op02_pieces.Vocabulary.load(f"{tokenizers}/piece_bpe_32k.model")
    back = op02_pieces.decode_documents(op02_pieces.encode_documents(read_table(spark, sf_dir, "documents"), vocabulary), vocabulary)
    return back.select("doc_id", F.length("text").cast("long").alias("n_points"), F.sha2("text", 256).alias("text_sha256"))


def packed_documents(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    """Digest of every document that is in packed rows, put together from its segments."""
    tokenizer = ByteTokenizer.load(f"{tokenizers}/byte_bpe_50k.tiktoken")
    parts = op08_packing.segments(op08_packing.pack(read_table(spark, sf_dir, "documents"), tokenizer))
    whole = parts.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    shared = spark.sparkContext.broadcast(tokenizer)

    def run(batches):
        for batch in batches:
            texts = [shared.value.decode([i for p in parts for i in p["ids"]]) for parts in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([sha256(t).hexdigest() for t in texts])], names=["doc_id", "n_bytes", "text_sha256"])

    return whole.select("doc_id", "parts").mapInArrow(run, "doc_id long, n_bytes long, text_sha256 string")


def section_lines(spark: SparkSession, sf_dir: str, tokenizers: str = TOKENIZERS) -> DataFrame:
    """Lines of every text, and whether their tokens add up to the document's."""
    counted = op9_token_counts(spark, sf_dir, tokenizers)
    total = F.aggregate("section_tokens", F.lit(0).cast("long"), lambda s, x: s + x)
    return counted.select("doc_id", "n_sections", (total == F.col("n_tokens")).alias("adds_up"), (F.col("n_crossing") <= F.greatest(F.col("n_sections") - 1, F.lit(0))).alias("crossing_fits"))


AUDITS = (pieces_decoded, packed_documents, section_lines)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_suffix_array_dedup, op2_sentencepiece, op3_quality_classifier, op4_source_mixing, op5_toxicity, op6_exact_dedup, op7_exact_topk, op8_packed_rows, op9_token_counts, op10_minhash_near_dedup, *AUDITS)}


def oracle_sql() -> dict[str, str]:
    return {name: ORACLE[name] for name in queries() if name in ORACLE}
