"""Quality classifier: hashed word and character n-gram vectors, learned with the labels.

A document is the average of the vectors of its words, of its character n-grams (3 to 5 bytes, white space
marking the ends of words) and of a mark for every word that repeats the one before; a softmax layer turns
the average into probabilities.  Vectors and layer are trained together by stochastic gradient descent in
numpy.  A trained model scores with one number for each bucket, because the difference of the two outputs is
linear in the average.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import IS_SPACE, chunks_by_bytes, joined, mix64, prefix_hash, rows_by_bytes, short_pieces, span_hash, text_bytes, word_spans
from rankfence.llm.labelled import Sample, labelled_sample, remainder

#: Bounds of the training sample: texts of either label, and bytes in all.
TRAIN_PER_CLASS = 1200
TRAIN_BYTES = 12 << 20
BUCKET_BITS = 17
GRAMS = (3, 4, 5)
DIMENSIONS = 8
EPOCHS = 6
THRESHOLD = 0.3

_BUCKETS = 1 << BUCKET_BITS
_AGAIN = np.uint64(0xA5A5A5A5)


@dataclass(frozen=True)
class Features:
    """Bucket and document of every feature of a chunk of texts."""

    bucket: np.ndarray
    doc: np.ndarray


def _buckets(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(64 - BUCKET_BITS)).astype(np.int32)


_AGAIN_BUCKET = int(_buckets(mix64(np.array([_AGAIN])))[0])


def features(texts: list[bytes]) -> Features:
    """All features of whole texts; none crosses a text, and a text without words has none but its blanks' n-grams."""
    data, starts, ends = joined(texts)
    word_start, word_end = word_spans(data)
    hashes = span_hash(prefix_hash(data), word_start, word_end)
    word_doc = np.searchsorted(starts, word_start, side="right") - 1
    again = np.flatnonzero((hashes[1:] == hashes[:-1]) & (word_doc[1:] == word_doc[:-1])) + 1
    buckets = [_buckets(hashes), np.full(len(again), _AGAIN_BUCKET, dtype=np.int32)]
    docs = [word_doc, word_doc[again]]
    blank = IS_SPACE[data]
    plain = np.where(blank, np.uint8(32), data).astype(np.uint64)
    position_doc = np.repeat(np.arange(len(texts)), ends - starts + 1)
    packed = plain.copy()
    for n in range(2, max(GRAMS) + 1):
        packed = (packed[:-1] << np.uint64(8)) | plain[n - 1 :]
        if n not in GRAMS:
            continue
        # A gram belongs to the text that its second byte is in; it may begin and end with the blanks around it.
        count = len(packed)
        inner = np.zeros(count, dtype=bool)
        for k in range(1, n - 1):
            inner |= blank[k : k + count]
        at = np.flatnonzero(~inner)
        at = at[at + 1 < len(position_doc) + 1]
        buckets.append(_buckets((packed[at] + np.uint64(n)) * np.uint64(0x9E3779B97F4A7C15)))
        docs.append(position_doc[np.minimum(at, len(position_doc) - 1)])
    return Features(np.concatenate(buckets), np.concatenate(docs))


@dataclass(frozen=True)
class QualityModel:
    """One number for each bucket, and the bias: log odds of label 1 are bias + mean of the numbers."""

    weight: np.ndarray
    bias: float

    def score(self, texts: list[bytes]) -> np.ndarray:
        pieces, owner = short_pieces(texts)
        total, count = np.zeros(len(texts)), np.zeros(len(texts))
        if len(pieces) > len(texts):  # a word may repeat the last one of the piece before
            last, text = b"", -1
            for piece, i in zip(pieces, owner.tolist(), strict=True):
                last, text = (last if i == text else b""), i
                if last and piece.split(None, 1)[:1] == [last]:
                    total[i] += self.weight[_AGAIN_BUCKET]
                    count[i] += 1
                last = (piece.rsplit(None, 1)[-1:] or [last])[0]
        for a, b in chunks_by_bytes(pieces):
            found = features(pieces[a:b])
            doc = owner[a:b][found.doc]
            total += np.bincount(doc, weights=self.weight[found.bucket], minlength=len(texts))
            count += np.bincount(doc, minlength=len(texts))
        return 1 / (1 + np.exp(-np.clip(self.bias + total / np.maximum(count, 1), -30, 30)))


def train(sample: Sample, prior: float | None = None, epochs: int = EPOCHS, rate: float = 0.3, seed: int = 7) -> QualityModel:
    """Stochastic gradient descent, one document a step; both classes weigh alike, then `prior` (share of label 1) shifts the bias."""
    labels = np.asarray(sample.labels)
    if len(labels) == 0 or labels.min() == labels.max():
        share = float(np.clip(labels.mean(), 0.01, 0.99)) if len(labels) else 0.5
        return QualityModel(np.zeros(_BUCKETS, dtype=np.float32), float(np.log(share / (1 - share))))
    documents = []
    for a, b in chunks_by_bytes(sample.texts, 1 << 18):  # small chunks: this runs on the driver
        found = features(sample.texts[a:b])
        order = np.argsort(found.doc, kind="stable")
        bounds = np.searchsorted(found.doc[order], np.arange(b - a + 1))
        for i in range(b - a):
            bucket, count = np.unique(found.bucket[order[bounds[i] : bounds[i + 1]]], return_counts=True)
            documents.append((bucket.astype(np.int32), (count / max(1, count.sum())).astype(np.float32)))
    random = np.random.default_rng(seed)
    vectors = random.uniform(-1 / DIMENSIONS, 1 / DIMENSIONS, (_BUCKETS, DIMENSIONS)).astype(np.float32)
    layer, bias = np.zeros((2, DIMENSIONS), dtype=np.float32), np.zeros(2, dtype=np.float32)
    of_class = len(labels) / (2 * np.bincount(labels, minlength=2))
    steps, done = epochs * len(documents), 0
    for _ in range(epochs):
        for i in random.permutation(len(documents)):
            bucket, share = documents[i]
            hidden = share @ vectors[bucket]
            out = layer @ hidden + bias
            chance = np.exp(out - out.max())
            chance /= chance.sum()
            step = np.float32(rate * (1 - done / steps) * min(3.0, of_class[labels[i]]))
            error = -chance
            error[labels[i]] += 1
            back = error @ layer
            layer += step * np.outer(error, hidden)
            bias += step * 0.1 * error
            if len(bucket):
                # Scaled so that the step moves the average, not each vector, by the gradient.
                vectors[bucket] += (step * share / (share @ share))[:, None] * back * np.float32(0.2)
            done += 1
    weight = vectors @ (layer[1] - layer[0])
    shift = 0.0 if prior is None else float(np.log(prior / (1 - prior)))
    return QualityModel(weight.astype(np.float32), float(bias[1] - bias[0]) + shift)


def fit(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS, most_bytes: int = TRAIN_BYTES) -> QualityModel:
    """Train on at most per_class texts of either label, from rows whose crc32 remainder mod 5 is not 0.

    The share of label 1 among all such labels sets the bias.
    """
    usable = remainder(F.col("doc_id"), 5) != 0
    sample = labelled_sample(docs, labels, "quality", usable, per_class, most_bytes)
    counts = labels.where(usable & F.col("quality").isin(0, 1)).agg(F.avg("quality").alias("share")).first()
    prior = None if counts["share"] is None else min(0.99, max(0.01, float(counts["share"])))
    return train(sample, prior)


def score(docs: DataFrame, model: QualityModel, threshold: float = THRESHOLD, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score, predicted, and the columns named in `keep`, for every row.

    Null and empty texts have no features and get the score of the bias; repeated rows score alike; the whole
    text is read, and its score depends on nothing but its bytes; an empty table gives an empty result; columns
    that are not kept are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(batch.schema.get_field_index("text"))
            scores = [shared.value.score(text_bytes(column[a:b])) for a, b in rows_by_bytes(column, 1 << 20)]
            kept = [i for i, name in enumerate(batch.schema.names) if name != "text" or "text" in keep]
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i in kept], pa.array(np.concatenate(scores) if scores else np.zeros(0))], names=[*[batch.schema.names[i] for i in kept], "score"])

    used = docs.select("doc_id", *[c for c in dict.fromkeys((*keep, "text")) if c != "doc_id"])
    schema = ", ".join([*[f"`{c}` {used.schema[c].dataType.simpleString()}" for c in used.columns if c != "text" or "text" in keep], "score double"])
    scored = used.mapInArrow(run, schema)
    return scored.select("doc_id", (remainder(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), *[c for c in keep if c != "doc_id"])


def accepted(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that the classifier does not reject, with all their columns.

    Null and empty texts share the bias's fate, repeated rows one decision; columns travel as one struct, so
    names that clash do no harm; an empty table gives an empty result.
    """
    packed = docs.select("doc_id", "text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"))
    return score(packed, fit(docs, labels), threshold, keep=("_row",)).where("predicted = 1").select("_row.*")
