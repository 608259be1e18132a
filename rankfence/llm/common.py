"""Shared helpers of the text operators: tables, materialised steps, byte-level word splitting and hashing."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession

from rankfence.session import materialise, release

__all__ = ["ASCII_LOWER", "IS_SPACE", "WORD_PATTERN", "chunks_by_bytes", "joined", "materialise", "mix64", "prefix_hash", "read_table", "release", "rows_by_bytes", "short_pieces", "span_hash", "text_bytes", "word_spans"]

#: The white space of the contracts, space and U+0009 to U+000D.
WHITESPACE_BYTES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
#: Regular expression of a word under that white space.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"

IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[list(WHITESPACE_BYTES)] = True
ASCII_LOWER = np.arange(256, dtype=np.uint8)
ASCII_LOWER[65:91] += 32


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the data directory, through Spark's reader so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- byte level -------------------------------------------------------------------------------

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values (two multiply-xorshift rounds)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(31)
    x *= U64(0x7FB5D329728EA185)
    x ^= x >> U64(27)
    x *= U64(0x81DADEF4BC2DD44D)
    x ^= x >> U64(33)
    return x


class _Powers:
    """Powers of the hash base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = np.ones(1, dtype=U64)
        self.down = np.ones(1, dtype=U64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 1 << 20)
            up = np.full(size, _BASE, dtype=U64)
            down = np.full(size, _BASE_INVERSE, dtype=U64)
            up[0] = down[0] = 1
            self.up, self.down = np.cumprod(up, dtype=U64), np.cumprod(down, dtype=U64)
        return self.up, self.down


_POWERS = _Powers()
#: A random 64-bit value for every byte, so that the polynomial hash has no small coefficients.
_BYTE_VALUE = mix64(np.arange(1, 257, dtype=U64))


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Polynomial prefix hashes (mod 2**64) of a byte array; entry i covers the first i bytes."""
    up, _ = _POWERS.get(len(data) + 1)
    out = np.zeros(len(data) + 1, dtype=U64)
    np.cumsum(_BYTE_VALUE[data] * up[: len(data)], dtype=U64, out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the byte spans [start, end), equal for equal bytes at any place."""
    _, down = _POWERS.get(len(prefix))
    return mix64((prefix[end] - prefix[start]) * down[start] + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))


def word_spans(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs without white space."""
    inside = np.zeros(len(data) + 2, dtype=np.int8)
    inside[1:-1] = ~IS_SPACE[data]
    step = np.diff(inside)
    return np.flatnonzero(step == 1), np.flatnonzero(step == -1)


def text_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a text column; null is empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def rows_by_bytes(column: pa.Array, limit: int) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of about `limit` bytes of a text column each, so that only a range is turned into Python objects; a longer text stands alone."""
    sizes = pa.compute.fill_null(pa.compute.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    before = np.r_[0, np.cumsum(sizes)]
    a = 0
    while a < len(sizes):
        b = max(a + 1, int(np.searchsorted(before, before[a] + limit, side="right")) - 1)
        yield a, b
        a = b


def chunks_by_bytes(texts: list[bytes], limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of about `limit` bytes each; a longer text stands alone."""
    a = total = 0
    for i, text in enumerate(texts):
        if i > a and total + len(text) > limit:
            yield a, i
            a, total = i, 0
        total += len(text)
    if a < len(texts):
        yield a, len(texts)


def short_pieces(texts: list[bytes], most: int = 4 << 20) -> tuple[list[bytes], np.ndarray]:
    """Texts in pieces of about `most` bytes at most, cut at white space so that no word is divided, and the text of each piece.

    Memory for a text then depends on the piece; only a word longer than `most` makes a longer piece.
    """
    if all(len(t) <= most for t in texts):
        return texts, np.arange(len(texts))
    out, owner = [], []
    for i, text in enumerate(texts):
        at = 0
        while len(text) - at > most:
            blank = min((x for x in (text.find(bytes([b]), at + most) for b in WHITESPACE_BYTES) if x >= 0), default=-1)
            if blank < 0:
                break
            out.append(text[at:blank])
            owner.append(i)
            at = blank + 1
        out.append(text[at:])
        owner.append(i)
    return out, np.array(owner)


def joined(texts: list[bytes], separator: bytes = b"\n") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One byte array with a separator before, between and after the texts, and each text's start and end in it."""
    lengths = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
    data = np.frombuffer(separator + separator.join(texts) + separator, dtype=np.uint8)
    starts = 1 + np.concatenate([[0], np.cumsum(lengths + 1)[:-1]]) if len(texts) else np.zeros(0, dtype=np.int64)
    return data, starts.astype(np.int64), starts.astype(np.int64) + lengths
