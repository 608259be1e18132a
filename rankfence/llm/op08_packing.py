"""Token ids packed into rows of fixed length, best fit first.

Each task tokenizes its documents once and packs them in windows of a bounded number of tokens: documents
longer than a row are split without loss, the parts are sorted by length, and a segment tree over the room
left in open rows finds the fullest row that still takes a part.  No document leaves its task, so nothing is
shuffled and a lost executor costs its own tasks only.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.bpe import ByteTokenizer

ROW_LENGTH = 2048
#: Tokens that a task holds before it packs them.
WINDOW_TOKENS = 1 << 21
#: The vocabulary has ids below 50,256; this free one fills the ends of rows.
PAD_ID = 50256


class RoomTree:
    """Segment tree over room sizes 0 to `most`: which of them some open row has."""

    def __init__(self, most: int) -> None:
        self.width = 1 << (most + 1).bit_length()
        self.filled = bytearray(2 * self.width)
        self.rows: list[list[int]] = [[] for _ in range(most + 1)]

    def add(self, room: int, row: int) -> None:
        self.rows[room].append(row)
        node = room + self.width
        while node and not self.filled[node]:
            self.filled[node] = 1
            node >>= 1

    def take(self, need: int) -> tuple[int, int] | None:
        """An open row with the least room of at least `need`, removed from the tree, and its room."""
        node = need + self.width
        if not self.filled[node]:
            # Climb until a right neighbour holds a row, then descend to its least leaf.
            while node > 1 and (node & 1 or not self.filled[node + 1]):
                node >>= 1
            if node <= 1:
                return None
            node += 1
            while node < self.width:
                node = 2 * node if self.filled[2 * node] else 2 * node + 1
        room = node - self.width
        row = self.rows[room].pop()
        while node and not (self.rows[room] if node >= self.width else self.filled[2 * node] or self.filled[2 * node + 1]):
            self.filled[node] = 0
            node >>= 1
        return room, row


def best_fit_decreasing(lengths: np.ndarray, row_length: int) -> list[list[int]]:
    """Rows of part numbers; every part is in one row and no row is longer than row_length."""
    tree, rows = RoomTree(row_length), []
    for part in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[part])
        found = tree.take(need)
        room, row = found if found else (row_length, len(rows))
        if not found:
            rows.append([])
        rows[row].append(part)
        tree.add(room - need, row)
    return rows


def pack_window(ids: list[int], tokens: list[np.ndarray], row_length: int) -> list[dict]:
    """The rows of one window: input_ids, cu_seqlens, position_resets, doc_ids, doc_offsets."""
    parts = [(i, a) for i, t in enumerate(tokens) for a in range(0, len(t), row_length)]
    lengths = np.array([min(row_length, len(tokens[i]) - a) for i, a in parts], dtype=np.int64)
    out = []
    for members in best_fit_decreasing(lengths, row_length):
        sizes = lengths[members]
        filled = np.full(row_length, PAD_ID, dtype=np.int32)
        filled[: sizes.sum()] = np.concatenate([tokens[parts[m][0]][parts[m][1] : parts[m][1] + row_length] for m in members])
        bounds = np.r_[0, np.cumsum(sizes)].astype(np.int32)
        out.append({"input_ids": filled, "cu_seqlens": bounds, "position_resets": bounds[:-1], "doc_ids": [ids[parts[m][0]] for m in members], "doc_offsets": [parts[m][1] for m in members]})
    return out


def position_ids(cu_seqlens: np.ndarray, row_length: int) -> np.ndarray:
    """Positions that start again at 0 with each segment; the padding counts on by itself."""
    bounds = np.r_[cu_seqlens, row_length] if cu_seqlens[-1] < row_length else cu_seqlens
    return np.arange(row_length) - np.repeat(bounds[:-1], np.diff(bounds))


def pack(docs: DataFrame, tokenizer: ByteTokenizer, row_length: int = ROW_LENGTH, window_tokens: int = WINDOW_TOKENS) -> DataFrame:
    """One row a packed sequence: pack_id, n_tokens, input_ids (row_length, padded), cu_seqlens, position_resets, doc_ids, doc_offsets.

    doc_offsets tells where in its document a segment begins, so documents can be put together again.
    pack_id is a hash of the segments, the same whenever the same segments are packed together; rows of equal
    segments, which only repeated rows can make, share it.  Which documents meet in a window follows the order
    and the splits of the input.
    Null and empty texts have no tokens and are in no row; repeated rows are packed each; a null doc_id is a
    null in doc_ids; an empty table gives no rows; other columns are ignored.  A document longer than a window
    is a window of its own.
    """
    shared = docs.sparkSession.sparkContext.broadcast(tokenizer)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids: list[int] = []
        tokens: list[np.ndarray] = []
        held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            rows = pack_window(ids, tokens, row_length)
            for a in range(0, len(rows), 256):
                part = rows[a : a + 256]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([int(r["cu_seqlens"][-1]) for r in part], pa.int64()),
                        *[pa.array([r[c] for r in part], pa.list_(pa.int32())) for c in ("input_ids", "cu_seqlens", "position_resets")],
                        *[pa.array([r[c] for r in part], pa.list_(pa.int64())) for c in ("doc_ids", "doc_offsets")],
                    ],
                    names=["n_tokens", "input_ids", "cu_seqlens", "position_resets", "doc_ids", "doc_offsets"],
                )

        for batch in batches:
            texts = batch.column(1)
            for doc_id, text in zip(batch.column(0).to_pylist(), texts, strict=True):
                found = shared.value.encode(text.as_py() or "").astype(np.int32)
                if held and held + len(found) > window_tokens:
                    yield from flush()
                    ids, tokens, held = [], [], 0
                if len(found):
                    ids.append(doc_id)
                    tokens.append(found)
                    held += len(found)
        if held:
            yield from flush()

    schema = "n_tokens long, input_ids array<int>, cu_seqlens array<int>, position_resets array<int>, doc_ids array<long>, doc_offsets array<long>"
    packed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)
    return packed.select(F.xxhash64("doc_ids", "doc_offsets", "cu_seqlens").alias("pack_id"), "*")


def write_packs(packs: DataFrame, path: str) -> None:
    """Binary form of the rows for training readers: little-endian 32-bit numbers, as Parquet binaries.

    A row's `ids` is row_length numbers, so the column is the packed matrix end to end; `bounds` are the
    cumulative segment lengths and `resets` the places where positions start again at 0.  No rows make an
    empty table.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = [pa.array([np.asarray(x, dtype="<i4").tobytes() for x in batch.column(k).to_pylist()], pa.binary()) for k in (1, 2, 3)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["pack_id", "ids", "bounds", "resets"])

    written = packs.select("pack_id", "input_ids", "cu_seqlens", "position_resets").mapInArrow(run, "pack_id long, ids binary, bounds binary, resets binary")
    written.write.mode("overwrite").parquet(path)


def read_packs(packs: DataFrame) -> DataFrame:
    """Rows of write_packs as arrays again: pack_id, input_ids, cu_seqlens, position_resets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = [pa.array([np.frombuffer(x, dtype="<i4") for x in batch.column(k).to_pylist()], pa.list_(pa.int32())) for k in (1, 2, 3)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["pack_id", "input_ids", "cu_seqlens", "position_resets"])

    return packs.select("pack_id", "ids", "bounds", "resets").mapInArrow(run, "pack_id long, input_ids array<int>, cu_seqlens array<int>, position_resets array<int>")


def segments(packs: DataFrame) -> DataFrame:
    """doc_id, offset, ids of every segment of packed rows: documents are put together again in the order of offset."""
    place = F.posexplode("doc_ids").alias("_k", "doc_id")
    each = packs.select("input_ids", "cu_seqlens", "doc_offsets", place)
    at = lambda k: F.element_at("cu_seqlens", (F.col("_k") + k).cast("int"))
    return each.select("doc_id", F.element_at("doc_offsets", (F.col("_k") + 1).cast("int")).alias("offset"), F.slice("input_ids", at(1) + 1, at(2) - at(1)).alias("ids"))
