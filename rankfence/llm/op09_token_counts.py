"""Token counts of sections by offset mapping.

A document is encoded once, whole; the bytes of its tokens, added up, give every token's span of characters,
and the spans are joined with the spans of the sections by binary search.  A token of a part of a character
spans that character.  A token that crosses a boundary is allocated by a rule that the caller names.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from rankfence.llm.bpe import ByteTokenizer

#: most: the section with most of the token's characters, the first of equals; first: that of its first character; last: that of its last.
RULES = ("most", "first", "last")


def line_starts(text: str) -> np.ndarray:
    """Sections as lines: character offsets of their starts; a line owns the newline that ends it."""
    starts = np.cumsum([0, *(len(line) + 1 for line in text.split("\n"))])
    return starts[starts < len(text)].astype(np.int64)


def character_spans(token_sizes: np.ndarray, raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """First character and one past the last of each token, given the bytes of the tokens and of the text."""
    end = np.cumsum(token_sizes)
    character = np.cumsum((np.frombuffer(raw, dtype=np.uint8) & 0xC0) != 0x80) - 1
    return character[end - token_sizes], character[end - 1] + 1


def attribute(begin: np.ndarray, end: np.ndarray, starts: np.ndarray, size: int, rule: str = "most") -> tuple[np.ndarray, int]:
    """Tokens of each section, and how many tokens cross a boundary.  Sections cover characters 0 to `size`."""
    if rule not in RULES:
        raise ValueError(f"unknown rule {rule}")
    first = np.searchsorted(starts, begin, side="right") - 1
    last = np.searchsorted(starts, end - 1, side="right") - 1
    chosen = last.copy() if rule == "last" else first.copy()
    crossing = np.flatnonzero(last > first)
    if rule == "most":
        bounds = np.r_[starts, size]
        for t in crossing.tolist():
            edges = np.r_[begin[t], bounds[first[t] + 1 : last[t] + 1], end[t]]
            chosen[t] = first[t] + int(np.argmax(np.diff(edges)))
    return np.bincount(chosen, minlength=len(starts)), len(crossing)


def section_counts(docs: DataFrame, tokenizer: ByteTokenizer, sections: Callable[[str], np.ndarray] = line_starts, rule: str = "most") -> DataFrame:
    """doc_id, n_tokens, n_sections, n_crossing, section_tokens (their sum is n_tokens), for every row.

    Null and empty texts have neither tokens nor sections; repeated rows count alike; whole texts are read,
    whatever their length; an empty table gives an empty result; other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(tokenizer)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for value in batch.column(1):
                text = value.as_py() or ""
                sizes = shared.value.sizes()[shared.value.encode(text)]
                begin, end = character_spans(sizes, text.encode())
                rows.append((len(sizes), *attribute(begin, end, sections(text), len(text), rule)))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([r[0] for r in rows], pa.int64()),
                    pa.array([len(r[1]) for r in rows], pa.int64()),
                    pa.array([r[2] for r in rows], pa.int64()),
                    pa.array([r[1] for r in rows], pa.list_(pa.int64())),
                ],
                names=["doc_id", "n_tokens", "n_sections", "n_crossing", "section_tokens"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_tokens long, n_sections long, n_crossing long, section_tokens array<long>")
