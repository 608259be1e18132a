"""Byte-level tokenizer from a public rank file, read on the driver and rebuilt in each worker."""

from __future__ import annotations

import base64
import re
from pathlib import Path

import numpy as np

#: Fixed value: the public pattern that splits text before the merges of the rank files.
SPLIT_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Characters given to the tokenizer at a time.
LONGEST = 100_000
#: Where the pattern always splits: before white space after another character, and between letter and number.
_SAFE_CUT = re.compile(r"(?<=\S)(?=[ \t\n\r])|(?<=[A-Za-z])(?=[0-9])|(?<=[0-9])(?=[A-Za-z])")


def pieces(text: str, longest: int = LONGEST) -> list[str]:
    """A text in parts that are tokenized one by one.

    A part ends where the pattern always splits, so the tokens are those of the whole text; a part without such a
    place goes on to the next one, or to the end.
    """
    out, at = [], 0
    while len(text) - at > 2 * longest:
        found = _SAFE_CUT.search(text, at + longest)
        if not found:
            break
        cut = found.start()
        out.append(text[at:cut])
        at = cut
    out.append(text[at:])
    return out


class ByteTokenizer:
    """Ranks that can be broadcast; the encoder is built once in each process."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self._encoder = self._sizes = self._words = None

    @classmethod
    def load(cls, path: str) -> ByteTokenizer:
        lines = map(bytes.split, Path(path).read_bytes().splitlines())
        return cls({base64.b64decode(word): int(rank) for word, rank in lines})

    def __getstate__(self) -> dict:
        return {"ranks": self.ranks, "_encoder": None, "_sizes": None, "_words": None}

    def encode(self, text: str) -> np.ndarray:
        if self._encoder is None:
            import tiktoken

            self._encoder = tiktoken.Encoding("rankfence", pat_str=SPLIT_PATTERN, mergeable_ranks=self.ranks, special_tokens={})
        if not text:
            return np.zeros(0, dtype=np.int64)
        return np.concatenate([np.asarray(self._encoder.encode_ordinary(p), dtype=np.int64) for p in pieces(text)])

    def decode(self, ids: np.ndarray | list[int]) -> bytes:
        if self._words is None:
            self._words = {i: w for w, i in self.ranks.items()}
        return b"".join([self._words[int(i)] for i in ids])

    def sizes(self) -> np.ndarray:
        """Bytes of each token."""
        if self._sizes is None:
            self._sizes = np.zeros(max(self.ranks.values()) + 1, dtype=np.int64)
            self._sizes[np.fromiter(self.ranks.values(), dtype=np.int64)] = np.fromiter(map(len, self.ranks), dtype=np.int64)
        return self._sizes
