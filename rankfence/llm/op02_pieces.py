"""SentencePiece encoding and decoding by suffix-array matching.

The text of a batch is cut into units that no piece crosses (at the blank mark, and at characters that no
longer piece holds); units that occur often are indexed once.  A suffix array of the concatenated units is
searched for every piece of the vocabulary, each hit is an edge from its first to its last byte, and the
edges are sorted by position.  Relaxation then walks each unit down to its pieces: for merge models the
cheapest edge over two neighbours that are both reached is taken until none is left, which is the order of
merges of the model (all short units in step, a long one from a queue of its edges); for probability models
the best path is kept position by position.
"""

from __future__ import annotations

import heapq
import re
import struct
from collections.abc import Iterator
from dataclasses import dataclass, field
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from rankfence.llm.common import rows_by_bytes
from rankfence.llm.op01_suffix import suffix_array

#: Fixed value: the mark that stands for a blank in pieces.
BLANK = "▁"
#: Units remembered by a worker before it starts afresh.
MEMORY_UNITS = 400_000
#: Bytes of text that a task encodes at a time, about.
CHUNK_BYTES = 3 << 20
#: A unit of more characters takes its merges from a queue instead of in step with the others.
LONG_UNIT = 96
#: Bytes of the longest piece that an edge's key can hold.
LONGEST_PIECE = 255
_NEVER = np.iinfo(np.int32).max


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        value |= (byte & 127) << shift
        at, shift = at + 1, shift + 7
        if byte < 128:
            return value, at


def _fields(data: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Number and value of every field of a protocol buffer message."""
    at = 0
    while at < len(data):
        tag, at = _varint(data, at)
        if tag & 7 == 0:
            value, at = _varint(data, at)
        elif tag & 7 == 2:
            size, at = _varint(data, at)
            value, at = data[at : at + size], at + size
        else:
            size = 8 if tag & 7 == 1 else 4
            value, at = data[at : at + size], at + size
        yield tag >> 3, value


#: Kinds of pieces, and of models, in a model file.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
PROBABILITY, MERGES = 1, 2


@dataclass
class Vocabulary:
    """Pieces, scores and kinds of a SentencePiece model, small enough to broadcast."""

    pieces: list[str]
    scores: list[float]
    normal: list[bool]
    byte_ids: list[int]
    unknown: int
    merges: bool = True
    dummy_prefix: bool = True
    _ready: dict = field(default_factory=dict, repr=False)

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        """Read a model file on the driver.

        Models that this encoder would not follow are refused: those that rewrite their text (character maps,
        removal of blanks), pieces put in by users, pieces of more than 255 bytes or with a zero byte.
        """
        pieces, scores, kinds, kind_of_model = [], [], [], PROBABILITY
        prefix, trims, marks, rewrites = True, True, True, False
        for number, value in _fields(Path(path).read_bytes()):
            if number == 1:
                own = dict(_fields(value))
                pieces.append(own.get(1, b"").decode())
                scores.append(struct.unpack("<f", own[2])[0] if 2 in own else 0.0)
                kinds.append(own.get(3, NORMAL))
            elif number == 2:
                kind_of_model = dict(_fields(value)).get(3, PROBABILITY)
            elif number == 3:
                own = dict(_fields(value))
                rewrites, prefix, trims, marks = bool(own.get(2)), bool(own.get(3, 1)), bool(own.get(4, 1)), bool(own.get(5, 1))
        if rewrites or trims or not marks:
            raise ValueError("a model that rewrites its text is not supported")
        if kind_of_model not in (PROBABILITY, MERGES) or USER_DEFINED in kinds:
            raise ValueError("only merge and probability models without pieces of users are supported")
        byte_ids = [i for i, k in enumerate(kinds) if k == BYTE]
        byte_ids = sorted(byte_ids, key=lambda i: int(pieces[i][3:5], 16)) if len(byte_ids) == 256 else []
        return cls(pieces, scores, [k == NORMAL for k in kinds], byte_ids, kinds.index(UNKNOWN), kind_of_model == MERGES, prefix)

    def __post_init__(self) -> None:
        if any(len(p.encode()) > LONGEST_PIECE or "\x00" in p for p, ok in zip(self.pieces, self.normal, strict=True) if ok):
            raise ValueError("a piece is longer than 255 bytes or holds a zero byte")

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_ready": {}}

    def prepared(self) -> dict:
        """Tables derived once in each process."""
        if not self._ready:
            usable = [i for i, ok in enumerate(self.normal) if ok and self.pieces[i]]
            encoded = {self.pieces[i].encode(): i for i in usable}
            order = {s: r for r, s in enumerate(sorted({-self.scores[i] for i in usable}))}
            rank = np.full(len(self.pieces), _NEVER, dtype=np.int64)
            for i in usable:
                rank[i] = order[-self.scores[i]]
            longer = [self.pieces[i] for i in usable if len(self.pieces[i]) > 1]
            # A unit ends before a blank mark only if no piece holds one after another character.
            splits = not any(re.search(f"[^{BLANK}]{BLANK}", p) for p in longer)
            alone = "".join(c for c in "\n\t\r\x00" if not any(c in p for p in longer))
            pattern = f"[{re.escape(alone)}]|{BLANK}+[^{BLANK}{re.escape(alone)}]*|[^{BLANK}{re.escape(alone)}]+" if splits and alone else None
            table = [p.replace(BLANK, " ").encode() for p in self.pieces]
            for b, i in enumerate(self.byte_ids):
                table[i] = bytes([b])
            for i, ok in enumerate(self.normal):
                if not ok and i not in set(self.byte_ids):
                    table[i] = b" \xe2\x81\x87 " if i == self.unknown else b""
            names = sorted(encoded)
            self._ready.update(encoded=encoded, rank=rank, pattern=re.compile(pattern) if pattern else None, table=table, names=names, levels=_levels(names), lengths=np.array([len(n) for n in names], dtype=np.int64), name_ids=np.array([encoded[n] for n in names], dtype=np.int64), store=None)
        return self._ready


# --- matching ---------------------------------------------------------------------------------


def _eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place as one big-endian number, zero from the first separator on."""
    out = np.zeros(len(data), dtype=np.uint64)
    alive = np.ones(len(data), dtype=bool)
    for j in range(8):
        shifted = np.zeros(len(data), dtype=np.uint8)
        shifted[: max(0, len(data) - j)] = data[j:]
        alive &= shifted != 0
        out = (out << np.uint64(8)) | np.where(alive, shifted, 0).astype(np.uint64)
    return out


def _bound(values: np.ndarray, low: np.ndarray, high: np.ndarray, wanted: np.ndarray, right: bool) -> np.ndarray:
    """Binary search of each wanted number in its own stretch [low, high) of ascending values."""
    low, high = low.copy(), high.copy()
    while True:
        open_ = low < high
        if not open_.any():
            return low
        middle = (low + high) >> 1
        found = values[np.minimum(middle, len(values) - 1)]
        less = open_ & ((found <= wanted) if right else (found < wanted))
        low = np.where(less, middle + 1, low)
        high = np.where(open_ & ~less, middle, high)


def _levels(names: list[bytes]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each eight bytes of the names: the names that reach so far, and the least and greatest number they allow."""
    out = []
    for at in range(0, max(map(len, names)), 8):
        reach = [i for i, n in enumerate(names) if len(n) > at]
        bounds = [np.array([int.from_bytes(names[i][at : at + 8].ljust(8, pad), "big") for i in reach], dtype=np.uint64) for pad in (b"\x00", b"\xff")]
        out.append((np.array(reach), *bounds))
    return out


def occurrences(data: np.ndarray, order: np.ndarray, count: int, levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Range of places in the suffix array that begin with each of `count` names."""
    eights = _eights(data)
    low, high = np.zeros(count, dtype=np.int64), np.full(count, len(order), dtype=np.int64)
    for level, (reach, first, last) in enumerate(levels):
        left = low[reach] < high[reach]
        at = reach[left]
        if not len(at):
            break
        values = eights[np.minimum(order + 8 * level, len(data) - 1)]
        low[at], high[at] = _bound(values, low[at], high[at], first[left], False), _bound(values, low[at], high[at], last[left], True)
    return low, np.maximum(low, high)


def edges(units: list[bytes], vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Edges of all pieces over the units, sorted: key = start << 8 | length, and piece; also each unit's start and end."""
    ready = vocabulary.prepared()
    sizes = np.fromiter(map(len, units), dtype=np.int64, count=len(units))
    starts = np.cumsum(sizes + 1) - sizes - 1
    data = np.frombuffer(b"\x00".join(units) + b"\x00", dtype=np.uint8)
    symbols = data.astype(np.int64) + len(units)
    symbols[starts + sizes] = np.arange(len(units))
    order = suffix_array(symbols)[0].astype(np.int64)
    low, high = occurrences(data, order, len(ready["names"]), ready["levels"])
    count = high - low
    place = np.repeat(low - np.cumsum(count) + count, count) + np.arange(count.sum())
    packed = np.sort((order[place] << 32) | np.repeat((ready["lengths"] << 24) | ready["name_ids"], count))
    return packed >> 24, packed & 0xFFFFFF, starts, starts + sizes


def _find(keys: np.ndarray, pieces: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Piece over each span, -1 where there is none."""
    size = end - start
    wanted = (start << 8) | np.minimum(size, 255)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where((keys[at] == wanted) & (size < 256), pieces[at], -1)


# --- relaxation -------------------------------------------------------------------------------


def _characters(units: list[bytes], starts: np.ndarray, ends: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start of every character and the unit it is in."""
    heads = np.flatnonzero((data & 0xC0) != 0x80)
    unit = np.searchsorted(starts, heads, side="right") - 1
    inside = heads < ends[unit]
    return heads[inside], unit[inside]


def relax_merges(units: list[bytes], vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Piece ids under a merge model, end to end, and their number in each unit; all units are relaxed in step."""
    keys, pieces, starts, ends = edges(units, vocabulary)
    rank = vocabulary.prepared()["rank"]
    data = np.frombuffer(b"\x00".join(units) + b"\x00", dtype=np.uint8)
    token, unit = _characters(units, starts, ends, data)
    stop = np.where(np.r_[unit[1:] == unit[:-1], False], np.r_[token[1:], 0], ends[unit])
    lone = np.bincount(unit, minlength=len(units)) > LONG_UNIT

    def costs(first: np.ndarray, last: np.ndarray) -> np.ndarray:
        found = _find(keys, pieces, first, last)
        return np.where(found >= 0, rank[found], _NEVER)

    done_token, done_stop, done_unit = [token[lone[unit]][:0]], [stop[:0]], [unit[:0]]
    active = ~lone[unit]
    token, stop, unit = token[active], stop[active], unit[active]
    cost = np.full(len(token), _NEVER, dtype=np.int64)
    pair = np.flatnonzero(unit[1:] == unit[:-1])
    cost[pair] = costs(token[pair], stop[pair + 1])
    while len(token):
        head = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
        best = np.minimum.reduceat(cost * len(token) + np.arange(len(token)), head)
        more = best < _NEVER * len(token)
        if not more.all():
            finished = np.repeat(~more, np.diff(np.r_[head, len(token)]))
            done_token.append(token[finished])
            done_stop.append(stop[finished])
            done_unit.append(unit[finished])
            token, stop, unit, cost = token[~finished], stop[~finished], unit[~finished], cost[~finished]
            continue
        at = best % len(token)
        stop[at] = stop[at + 1]
        keep = np.ones(len(token), dtype=bool)
        keep[at + 1] = False
        shift = at - np.arange(len(at))  # one token of each earlier unit has gone
        token, stop, unit, cost = token[keep], stop[keep], unit[keep], cost[keep]
        for left in (shift, shift[shift > 0] - 1):
            inside = left[left + 1 < len(token)]
            joined = unit[inside] == unit[inside + 1]
            cost[left] = _NEVER
            cost[inside[joined]] = costs(token[inside[joined]], stop[inside[joined] + 1])
    token, stop, unit = np.concatenate(done_token), np.concatenate(done_stop), np.concatenate(done_unit)
    by = np.argsort(token)
    token, stop, unit = token[by], stop[by], unit[by]
    ids, sizes = _spelled(data, token, stop, unit, _find(keys, pieces, token, stop), len(units), vocabulary)
    if lone.any():
        parts = np.split(ids, np.cumsum(sizes)[:-1])
        for i in np.flatnonzero(lone).tolist():
            first, last = np.searchsorted(keys, [starts[i] << 8, ends[i] << 8])
            own = dict(zip((keys[first:last] - (starts[i] << 8)).tolist(), pieces[first:last].tolist(), strict=True))
            parts[i] = np.array(merge_queue(units[i], own, vocabulary), dtype=np.int32)
        ids, sizes = np.concatenate(parts), np.fromiter(map(len, parts), dtype=np.int64, count=len(parts))
    return ids, sizes


def _spelled(data: np.ndarray, token: np.ndarray, stop: np.ndarray, unit: np.ndarray, found: np.ndarray, count: int, vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Ids end to end and their number by unit; a character without a piece becomes its bytes, or the unknown piece."""
    size = np.where((found < 0) & bool(vocabulary.byte_ids), stop - token, 1)
    piece = np.repeat(found, size)
    if vocabulary.byte_ids:
        place = np.repeat(token - np.cumsum(size) + size, size) + np.arange(size.sum())
        ids = np.where(piece < 0, np.asarray(vocabulary.byte_ids)[data[place]], piece)
    else:
        ids = np.where(piece < 0, vocabulary.unknown, piece)
    return ids.astype(np.int32), np.bincount(unit, weights=size, minlength=count).astype(np.int64)


def merge_queue(unit: bytes, own: dict[int, int], vocabulary: Vocabulary) -> list[int]:
    """The same merges for one long unit, from a queue of its edges (start << 8 | length -> piece)."""
    rank = vocabulary.prepared()["rank"]
    heads = np.flatnonzero((np.frombuffer(unit, dtype=np.uint8) & 0xC0) != 0x80).tolist()
    after = dict(zip(heads, [*heads[1:], len(unit)], strict=True))  # the end of each part, by its start
    before = dict(zip(heads[1:], heads[:-1], strict=True))
    queue: list[tuple[int, int, int]] = []

    def offer(start: int) -> None:
        middle = after[start]
        if middle < len(unit):
            size = after[middle] - start
            piece = own.get(start << 8 | size) if size <= LONGEST_PIECE else None
            if piece is not None:
                heapq.heappush(queue, (int(rank[piece]), start, start + size))

    for head in heads:
        offer(head)
    while queue:
        _, start, stop = heapq.heappop(queue)
        middle = after.get(start, -1)
        if middle < 0 or middle >= len(unit) or after.get(middle) != stop:
            continue
        after[start] = stop
        del after[middle]
        if stop < len(unit):
            before[stop] = start
        offer(start)
        if start in before:
            offer(before[start])
    out: list[int] = []
    for start, stop in sorted(after.items()):
        piece = own.get(start << 8 | stop - start) if stop - start <= LONGEST_PIECE else None
        if piece is not None:
            out.append(piece)
        else:
            out.extend([vocabulary.byte_ids[x] for x in unit[start:stop]] if vocabulary.byte_ids else [vocabulary.unknown])
    return out


def relax_best_path(units: list[bytes], vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """The same under a probability model: the path of edges with the greatest sum of scores.

    A character that no edge starts from is crossed at ten below the least score.
    """
    keys, pieces, starts, ends = edges(units, vocabulary)
    floor = min(s for s, ok in zip(vocabulary.scores, vocabulary.normal, strict=True) if ok) - 10
    begin, length = keys >> 8, keys & 255
    out = []
    for unit, a, b in zip(units, starts.tolist(), ends.tolist(), strict=True):
        first, last = np.searchsorted(begin, [a, b])
        best, back = [-np.inf] * (len(unit) + 1), [(0, -1)] * (len(unit) + 1)
        best[0] = 0.0
        by_start: dict[int, list[tuple[int, int]]] = {}
        for s, n, p in zip((begin[first:last] - a).tolist(), length[first:last].tolist(), pieces[first:last].tolist(), strict=True):
            by_start.setdefault(s, []).append((n, p))
        for s in range(len(unit)):
            if best[s] == -np.inf:
                continue
            size = 1
            while s + size < len(unit) and unit[s + size] & 0xC0 == 0x80:
                size += 1
            options = [(n, p, vocabulary.scores[p]) for n, p in by_start.get(s, [])]
            if not any(n == size for n, _, _ in options):
                options.append((size, -1, floor))
            for n, p, value in options:
                if best[s] + value > best[s + n]:
                    best[s + n], back[s + n] = best[s] + value, (s, p)
        path, s = [], len(unit)
        while s:
            path.append((back[s][0], s, back[s][1]))
            s = back[s][0]
        ids: list[int] = []
        for x, y, p in reversed(path):
            ids.extend([p] if p >= 0 else [vocabulary.byte_ids[c] for c in unit[x:y]] if vocabulary.byte_ids else [vocabulary.unknown])
        out.append(ids)
    return np.array([x for ids in out for x in ids], dtype=np.int32), np.fromiter(map(len, out), dtype=np.int64, count=len(out))


# --- whole texts ------------------------------------------------------------------------------


class _Store:
    """Ids of the units met so far, end to end."""

    def __init__(self) -> None:
        self.index: dict[str, int] = {}
        self.ids = np.zeros(0, dtype=np.int32)
        self.bounds = np.zeros(1, dtype=np.int64)

    def add(self, units: list[str], ids: np.ndarray, sizes: np.ndarray) -> None:
        self.index.update(zip(units, range(len(self.index), len(self.index) + len(units)), strict=True))
        self.ids = np.concatenate([self.ids, ids])
        self.bounds = np.concatenate([self.bounds, self.bounds[-1] + np.cumsum(sizes)])


def encode(texts: list[str], vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Ids of whole texts end to end, and the bounds of each text in them."""
    ready = vocabulary.prepared()
    if ready["store"] is None or len(ready["store"].index) > MEMORY_UNITS:
        ready["store"] = _Store()
    store, pattern = ready["store"], ready["pattern"]
    units: list[str] = []
    counts = []
    for text in texts:
        marked = ((" " if vocabulary.dummy_prefix else "") + text).replace(" ", BLANK) if text else ""
        own = pattern.findall(marked) if pattern else [marked] * bool(marked)
        units.extend(own)
        counts.append(len(own))
    fresh = [u for u in set(units) if u not in store.index]
    if fresh:
        relax = relax_merges if vocabulary.merges else relax_best_path
        store.add(fresh, *relax([u.encode("utf-8", "surrogatepass") for u in fresh], vocabulary))
    which = np.fromiter(map(store.index.__getitem__, units), dtype=np.int64, count=len(units))
    size = store.bounds[which + 1] - store.bounds[which]
    total = np.r_[0, np.cumsum(size)]
    place = np.repeat(store.bounds[which] - total[:-1], size) + np.arange(total[-1])
    return store.ids[place], total[np.r_[0, np.cumsum(counts)].astype(np.int64)]


def decode(ids: list[int], vocabulary: Vocabulary) -> str:
    """The text of ids; bytes that are no UTF-8 become the replacement character; no ids are empty text."""
    table = vocabulary.prepared()["table"]
    text = b"".join([table[i] for i in ids]).decode("utf-8", "replace")
    return text[1:] if vocabulary.dummy_prefix and text.startswith(" ") else text


def encode_documents(docs: DataFrame, vocabulary: Vocabulary, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_tokens, ids, round_trip (whether decoding gives the text back), and the columns named in `keep`.

    Null and empty texts have no ids; repeated rows are encoded alike; whole texts are read, whatever their
    length; an empty table gives an empty result; other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)
    used = docs.select("doc_id", "text", *[c for c in keep if c not in ("doc_id", "text")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        table = known.prepared()["table"]
        for batch in batches:
            for a, b in rows_by_bytes(batch.column(1), CHUNK_BYTES):
                texts = [t or "" for t in batch.column(1)[a:b].to_pylist()]
                ids, bounds = encode(texts, known)
                back = []
                for i, text in enumerate(texts):
                    raw = b"".join([table[x] for x in ids[bounds[i] : bounds[i + 1]].tolist()])
                    back.append(raw[1 if known.dummy_prefix else 0 :] == text.encode())
                lists = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(ids, pa.int32()))
                kept = [batch.column(k)[a:b] for k in range(2, batch.num_columns)]
                yield pa.RecordBatch.from_arrays([batch.column(0)[a:b], pa.array(np.diff(bounds), pa.int64()), lists, pa.array(back, pa.bool_()), *kept], names=["doc_id", "n_tokens", "ids", "round_trip", *batch.schema.names[2:]])

    kind = lambda c: docs.schema[c].dataType.simpleString()
    extra = "".join(f", `{c}` {kind(c)}" for c in used.columns[2:])
    return used.mapInArrow(run, f"doc_id {kind('doc_id')}, n_tokens long, ids array<int>, round_trip boolean{extra}")


def decode_documents(encoded: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """doc_id and text of rows (doc_id, ids), each on its own; null ids give empty text, an empty table an empty result; other columns are ignored."""
    shared = encoded.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([decode(x or [], shared.value) for x in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {encoded.schema['doc_id'].dataType.simpleString()}, text string")
