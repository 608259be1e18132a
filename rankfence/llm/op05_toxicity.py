"""Toxicity by compression distance.

Two dictionaries are made by zstandard's trainer, one from ordinary and one from toxic text.  A text is cut
into short windows at word starts; a window that the toxic dictionary compresses better than the ordinary one
by more than noise speaks for toxicity.  Sizes, thresholds and the scale of the score are chosen on labelled
texts that took no part in training the dictionaries.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import ASCII_LOWER, IS_SPACE, chunks_by_bytes, joined, text_bytes, word_spans
from rankfence.llm.labelled import Sample, labelled_sample, remainder

#: Bounds of the labelled sample: texts of either label, and bytes in all.
TRAIN_PER_CLASS = 3000
TRAIN_BYTES = 48 << 20
#: Bytes of a window, before it is stretched to the next word.
WINDOW = 48
LEVEL = 3
#: Bytes of the trained ordinary dictionary.
ORDINARY_BYTES = 16000
#: The longest beginning of a word, with its blank.
MOST_BEGINNING = 16
#: Tried on the calibration texts: least contrast of what the toxic dictionary is trained on, and its bytes.
CONTRASTS = (-1.0, 0.0, 1.0, 2.0, 2.5, 3.0)
TOXIC_BYTES = (1000, 2000)
#: Tried on the calibration texts: bytes that a window must save before they count.
FLOORS = (0, 1, 2)
#: End of both dictionaries, put before every window: a window alone is left raw where little is saved, with this
#: the compressor always goes on and a match of few bytes shows.
CARRIER = b"\x01qzxjwkvy\x02QZXJWKVY\x03zqjxkwyv\x04ZQJXKWYV"
THRESHOLD = 0.7

_FOLD = np.where(IS_SPACE, np.uint8(32), ASCII_LOWER)


_WORD_START = re.compile(rb"[\x20\x09-\x0D](?=[^\x20\x09-\x0D])")
_RUN = re.compile(rb"[^\x20\x09-\x0D]+")
#: A word of more windows' lengths than this is cut.
LONG_WORD = 4


def windows(texts: list[bytes], size: int = WINDOW, offsets: np.ndarray | None = None) -> tuple[list[bytes], np.ndarray]:
    """Windows of whole texts, lower-cased, each with the blank before its first word, and the text each belongs to.

    A window starts at the first word start of each stretch of `size` bytes and ends before the next one, or
    with its text; text without white space is cut every 4 * size bytes.  With `offsets` the texts are pieces
    that begin so far into theirs, and stretches are counted from there.
    """
    data, starts, ends = joined(texts)
    data = _FOLD[data]
    begin, end = word_spans(data)
    if not len(begin):
        return [], np.zeros(0, dtype=np.int64)
    length = end - begin
    pieces = -(-length // (LONG_WORD * size))
    if pieces.max() > 1:
        owner = np.repeat(np.arange(len(begin)), pieces)
        within = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        begin = begin[owner] + within * LONG_WORD * size
    doc = np.searchsorted(starts, begin, side="right") - 1
    stretch = (begin - starts[doc] + (0 if offsets is None else offsets[doc])) // size
    first = np.r_[True, (doc[1:] != doc[:-1]) | (stretch[1:] != stretch[:-1])]
    at, doc = begin[first], doc[first]
    stop = np.where(np.r_[doc[1:] == doc[:-1], False], np.r_[at[1:] - 1, 0], ends[doc])
    raw = data.tobytes()
    return [raw[a:b] for a, b in zip((at - 1).tolist(), stop.tolist(), strict=True)], doc


def stretch_pieces(texts: list[bytes], size: int = WINDOW, most: int = 4 << 20) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Texts in pieces of about `most` bytes, the text of each piece and how far into it the piece begins.

    A piece ends where the whole text has a window start, so its windows are those of the whole text; only a
    text without such a place makes a longer piece.
    """
    out, owner, offset = [], [], []
    for i, text in enumerate(texts):
        at = 0
        while len(text) - at > most:
            found = _WORD_START.search(text, -(-(at + most) // size) * size - 1)
            # Inside the stretch no part of a long word may have begun a window.
            while found:
                near = text[max(0, found.end() - (LONG_WORD + 2) * size) : found.end()]
                if all(m.end() <= len(near) - size or m.end() - m.start() <= LONG_WORD * size for m in _RUN.finditer(near)):
                    break
                found = _WORD_START.search(text, -(-(found.end() + 1) // size) * size - 1)
            if not found:
                break
            out.append(text[at : found.start()])
            owner.append(i)
            offset.append(at)
            at = found.end()
        out.append(text[at:])
        owner.append(i)
        offset.append(at)
    return out, np.array(owner, dtype=np.int64), np.array(offset, dtype=np.int64)


def _beginnings(word: bytes) -> list[bytes]:
    return [word[:k] for k in range(3, min(len(word), MOST_BEGINNING) + 1)]


def _words(text: bytes) -> list[bytes]:
    """Distinct words in order of appearance, each with a blank before it."""
    return [b" " + w for w in dict.fromkeys(_FOLD[np.frombuffer(text, dtype=np.uint8)].tobytes().split())]


def contrast(toxic: list[bytes], ordinary: list[bytes]) -> dict[bytes, float]:
    """For beginnings of words in three toxic texts or more: a low estimate, two deviations down, of the log ratio of their shares of toxic and of ordinary texts."""
    here: Counter[bytes] = Counter()
    for text in toxic:
        here.update({p for w in _words(text) for p in _beginnings(w)})
    here = Counter({p: n for p, n in here.items() if n > 2})
    there: Counter[bytes] = Counter()
    for text in ordinary:
        there.update({p for w in _words(text) for p in _beginnings(w)} & here.keys())
    base = math.log((len(ordinary) + 1) / (len(toxic) + 1))
    return {p: base + math.log((n + 0.5) / (there[p] + 0.5)) - 2 * math.sqrt(1 / (n + 0.5) + 1 / (there[p] + 0.5)) for p, n in here.items()}


def telling(texts: list[bytes], ratio: dict[bytes, float], least: float) -> list[list[bytes]]:
    """What the toxic dictionary is trained on: of each toxic text, the most telling beginning of every word that has one of `least` or more."""
    out = []
    for text in texts:
        best = (max(_beginnings(w), key=lambda p: (ratio.get(p, -math.inf), len(p)), default=b"") for w in _words(text))
        out.append([p for p in best if ratio.get(p, -math.inf) >= least])
    return [x for x in out if x]


def trained(samples: list[list[bytes]], size: int) -> bytes:
    """The last `size` bytes of a dictionary made by zstandard's trainer.

    Of few or very uniform samples the trainer makes less, or nothing: parts that it left out then fill the room,
    the most frequent last.
    """
    try:
        made = zstandard.train_dictionary(size + 300, [b"".join(x) for x in samples]).as_bytes()[-size:]
    except zstandard.ZstdError:
        made = b""
    if len(made) < size:
        rest = [p for p, _ in Counter(p for x in samples for p in x).most_common() if p not in made]
        made = (b"".join(reversed(rest)) + made)[-size:]
    return made


class Compressors:
    """The two dictionaries, ready to compress windows."""

    def __init__(self, ordinary: bytes, toxic: bytes, thorough: bool = False, level: int = LEVEL) -> None:
        # The level's own search passes over many matches of four to six bytes; the thorough one looks for them at every place.
        search = {"strategy": zstandard.STRATEGY_LAZY2, "min_match": 4} if thorough else {}
        chosen = zstandard.ZstdCompressionParameters.from_level(level, **search, write_content_size=False, write_checksum=False, write_dict_id=False)
        self.pair = []
        for content in (ordinary, toxic):
            trained = zstandard.ZstdCompressionDict(content + CARRIER, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            trained.precompute_compress(compression_params=chosen)
            self.pair.append(zstandard.ZstdCompressor(dict_data=trained, compression_params=chosen))

    def gains(self, pieces: list[bytes]) -> np.ndarray:
        """Bytes that the toxic dictionary saves over the ordinary one, for each window."""
        ordinary, toxic = self.pair[0].compress, self.pair[1].compress
        return np.fromiter((len(ordinary(x)) - len(toxic(x)) for x in (CARRIER + p for p in pieces)), dtype=np.int64, count=len(pieces))

    def evidence(self, texts: list[bytes], floors: tuple[int, ...]) -> np.ndarray:
        """For each floor and text: bytes saved beyond the floor a window, and the logarithm of the most that a window saved beyond it."""
        parts, owner, offset = stretch_pieces(texts)
        total, count, most = np.zeros((len(floors), len(texts))), np.zeros(len(texts)), np.zeros((len(floors), len(texts)))
        for a, b in chunks_by_bytes(parts):
            pieces, part = windows(parts[a:b], offsets=offset[a:b])
            doc = owner[a:b][part]
            gains = self.gains(pieces)
            count += np.bincount(doc, minlength=len(texts))
            for i, floor in enumerate(floors):
                over = np.maximum(gains - floor, 0)
                total[i] += np.bincount(doc, weights=over, minlength=len(texts))
                np.maximum.at(most[i], doc, over)
        return np.stack([total / np.maximum(count, 1), np.log1p(most)], axis=2)


@dataclass(frozen=True)
class ToxicityModel:
    """Dictionary contents, the calibrated scale of the evidence, the floor of a window and the search."""

    ordinary: bytes
    toxic: bytes
    weights: tuple[float, float]
    bias: float
    floor: int = 0
    thorough: bool = False

    def scorer(self):
        compressors = Compressors(self.ordinary, self.toxic, self.thorough)

        def run(texts: list[bytes]) -> np.ndarray:
            parts = [compressors.evidence(texts[a:b], (self.floor,))[0] @ np.asarray(self.weights) for a, b in chunks_by_bytes(texts)]
            return 1 / (1 + np.exp(-np.clip(self.bias + (np.concatenate(parts) if parts else np.zeros(0)), -30, 30)))

        return run


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int = 30) -> np.ndarray:
    """Weights and bias of a logistic regression, by Newton's method with a slight ridge."""
    full = np.column_stack([x, np.ones(len(x))])
    beta = np.zeros(full.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(full @ beta, -30, 30)))
        slope = full.T @ (y - p) - 1e-3 * beta
        curve = (full * (p * (1 - p) + 1e-9)[:, None]).T @ full + 1e-3 * np.eye(len(beta))
        beta = beta + np.clip(np.linalg.solve(curve, slope), -5, 5)
    return beta


def dictionaries(toxic: list[bytes], plain: list[bytes]) -> Iterator[tuple[bytes, bytes]]:
    """Pairs to choose from, ordinary and toxic, of equal length within a pair.

    First the two made by the trainer from all windows of either side.  In the others what the trainer makes
    from the telling beginnings goes after the ordinary dictionary, so that plain words cost the same in both;
    on the ordinary side its place is taken by zeros, to keep offsets and tables alike.
    """
    pieces = [[x] for x in windows(plain, 256)[0]]
    most = ORDINARY_BYTES + max(TOXIC_BYTES)
    longer, whole = trained(pieces, most), trained([[x] for x in windows(toxic, 256)[0]], most)
    width = max(len(longer), len(whole))
    yield longer.rjust(width, b"\x00"), whole.rjust(width, b"\x00")
    ratio = contrast(toxic, plain)
    ordinary = longer[-ORDINARY_BYTES:]
    for least in CONTRASTS:
        samples = telling(toxic, ratio, least)
        for special in dict.fromkeys(trained(samples, size) for size in TOXIC_BYTES) if samples else ():
            yield ordinary + b"\x00" * len(special), ordinary + special


def _best_cut(line: np.ndarray, y: np.ndarray, prior: float) -> tuple[float, float]:
    """The best F1 measure with toxic texts weighed to be `prior` of all, and the value of `line` that gives it."""
    weight = np.where(y == 1, prior / max(1, y.sum()), (1 - prior) / max(1, (1 - y).sum()))
    order = np.argsort(-line, kind="stable")
    right, taken = np.cumsum((weight * y)[order]), np.cumsum(weight[order])
    f1 = 2 * right / (taken + prior)
    f1[:-1][line[order][1:] == line[order][:-1]] = 0
    k = int(np.argmax(f1))
    return float(f1[k]), float((line[order][k] + line[order][k + 1]) / 2 if k + 1 < len(line) else line[order][k])


def train(sample: Sample, prior: float = 0.1, threshold: float = THRESHOLD) -> ToxicityModel:
    """Dictionaries from the even texts of the sample, settings and calibration from the odd ones.

    Of the settings the one with the best F1 measure on the odd texts is taken, and the bias is moved so that a
    score of `threshold` lies where that measure is reached.  Without texts of both labels every score is `prior`.
    """
    toxic = [t for t, y in zip(sample.texts, sample.labels, strict=True) if y == 1]
    plain = [t for t, y in zip(sample.texts, sample.labels, strict=True) if y == 0]
    flat = math.log(prior / (1 - prior))
    if len(toxic) < 4 or len(plain) < 4:
        return ToxicityModel(b"\x00" * 64, b"\x00" * 64, (0.0, 0.0), flat)
    texts, y = toxic[1::2] + plain[1::2], np.r_[np.ones(len(toxic[1::2])), np.zeros(len(plain[1::2]))]
    best, model = -1.0, None
    for pair, thorough in product(dictionaries(toxic[::2], plain[::2]), (False, True)):
        held = Compressors(*pair, thorough)
        for floor, x in zip(FLOORS, np.concatenate([held.evidence(texts[a:b], FLOORS) for a, b in chunks_by_bytes(texts)], axis=1), strict=True):
            beta = _logistic(x, y)
            f1, cut = _best_cut(x @ beta[:2], y, prior)
            if f1 > best:
                best, model = f1, ToxicityModel(*pair, (float(beta[0]), float(beta[1])), float(math.log(threshold / (1 - threshold)) - cut), floor, thorough)
    return model


def fit(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS, most_bytes: int = TRAIN_BYTES) -> ToxicityModel:
    """Train on at most per_class texts of either label, from rows whose crc32 remainder mod 3 is not 1."""
    usable = remainder(F.col("doc_id"), 3) != 1
    sample = labelled_sample(docs, labels, "toxic", usable, per_class, most_bytes)
    share = labels.where(usable & F.col("toxic").isin(0, 1)).agg(F.avg("toxic").alias("share")).first()["share"]
    return train(sample, 0.1 if share is None else min(0.9, max(0.01, float(share))))


def score(docs: DataFrame, model: ToxicityModel, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted for every row.

    Null, empty and blank texts have no window and get the least score; repeated rows score alike; whole texts
    are read, and a text's score depends on nothing but its bytes; an empty table gives an empty result; other
    columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = shared.value.scorer()
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scorer(text_bytes(batch.column(1))), type=pa.float64())], names=["doc_id", "score"])

    scored = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double")
    return scored.select("doc_id", (remainder(F.col("doc_id"), 3) == 1).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
