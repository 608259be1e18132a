"""Removal of repeated passages with suffix arrays.

A byte goes if some string of `min_length` bytes that covers it also starts anywhere else in the corpus; what
strings of a shorter length cover is reported beside it.  Corpus-wide, the work is split by content: the
smallest hash among the short strings inside a window of the shorter length names an anchor, equal windows
have equal anchors, and so all occurrences of a window meet under one key.  A region is the run of consecutive
windows of a text with one anchor, with as many bytes after it as the longer length needs.  Anchors that occur
once need no more work, and regions with equal bytes are folded into one with a weight.  Under each key a
suffix array and its Burrows-Wheeler transform are built, and intervals are extended backwards breadth first:
common prefixes come out by increasing length, so the places that are not reached when the expansion has come
to a length are the windows of that length with an equal neighbour; it stops at min_length.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b, sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import chunks_by_bytes, materialise, prefix_hash, span_hash, text_bytes

MIN_LENGTH = 400
#: Length of the strings whose cover is only reported: about fifty words.
PASSAGE_LENGTH = 300
#: Bytes of the short strings that anchors are chosen from: long enough that a line which many texts share is none.
ANCHOR_BYTES = 96
#: Windows handled at a time; positions fit POSITION_BITS.
PIECE = 1 << 20
POSITION_BITS = 22
#: Bytes of regions that one suffix array covers, about.
BUCKET_BYTES = 1 << 20
#: An anchor with more distinct regions, some 4 MB, is split into its single windows.
HOT_REGIONS = 8192
#: Windows of neighbouring regions that nothing else is compared with, indexed as one stretch.
STRETCH = 1 << 16


# --- the transform ----------------------------------------------------------------------------


def suffix_array(symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array and its inverse of symbols whose last one is unique, by prefix doubling on what is not yet sorted."""
    n = len(symbols)
    kind = np.int32 if n < 1 << 31 else np.int64
    bits = max(1, int(symbols.max()).bit_length())
    packed = max(1, 63 // bits)
    key = np.zeros(n, dtype=np.int64)
    for j in range(packed):
        key <<= bits
        key[: max(0, n - j)] |= symbols[j:]
    order = np.argsort(key)
    key = key[order]
    order = order.astype(kind)
    differs = key[1:] != key[:-1]
    number = np.arange(n, dtype=kind)
    rank = np.empty(n, dtype=kind)
    rank[order] = np.maximum.accumulate(np.where(np.r_[True, differs], number, 0))
    length, width = packed, n.bit_length()
    place = np.flatnonzero(~np.r_[True, differs] | ~np.r_[differs, True]).astype(kind)
    while len(place):
        suffix = order[place]
        pair = (rank[suffix].astype(np.int64) << width) | rank[suffix + length]
        if 3 * width < 64:  # sorting one packed number is far faster than an indirect sort
            pair <<= width
            pair |= number[: len(place)]
            pair.sort()
            suffix = suffix[pair & ((1 << width) - 1)]
            pair >>= width
        else:
            by = np.argsort(pair)
            suffix, pair = suffix[by], pair[by]
        order[place] = suffix
        differs = pair[1:] != pair[:-1]
        rank[suffix] = place[np.maximum.accumulate(np.where(np.r_[True, differs], number[: len(place)], 0))]
        place = place[~np.r_[True, differs] | ~np.r_[differs, True]]
        length *= 2
    return order, rank


def short_prefixes(symbols: np.ndarray, order: np.ndarray, rank: np.ndarray, lengths: tuple[int, ...]) -> list[np.ndarray]:
    """For each of the ascending lengths and each place of the suffix array, and one past it: whether it shares fewer symbols with the place before.

    The transform is followed through the inverse array.  An interval of the places that begin with one string
    is extended by every symbol before it; the extension's end tells the common prefix at the place after it,
    and only intervals that told something new are extended again, level by level, up to the last length.
    """
    n, kind = len(symbols), order.dtype.type
    back = rank[order - 1]  # order 0 wraps to the last symbol, which is unique
    first_symbol = symbols[order]
    following = order + 1
    following[following == n] = 0
    forward = rank[following]
    same = np.r_[first_symbol[1:] == first_symbol[:-1], False]
    after = np.where(same[back], forward[np.minimum(back + 1, n - 1)], kind(n))
    before = np.where(np.r_[False, same[:-1]][back], forward[np.maximum(back - 1, 0)], kind(-1))
    known = np.zeros(n + 1, dtype=bool)
    known[0] = known[n] = True
    low, high = np.zeros(1, dtype=kind), np.full(1, n - 1, dtype=kind)
    out = []
    for level in range(1, lengths[-1] + 1):
        if len(low):
            single = low == high
            alone, low, high = low[single], low[~single], high[~single]
            width = high - low + 1
            place = np.arange(width.sum(), dtype=kind) + np.repeat(low - np.cumsum(width, dtype=kind) + width, width)
            extended = back[alone]
            next_high = np.sort(np.concatenate([back[place[after[place] > np.repeat(high, width)]], extended]))
            next_low = np.sort(np.concatenate([back[place[before[place] < np.repeat(low, width)]], extended]))
            new = ~known[next_high + 1]
            low, high = next_low[new], next_high[new]
            known[high + 1] = True
        out += [known.copy()] * lengths.count(level)
    return out


def repeated_windows(regions: list[bytes], windows: np.ndarray, weights: np.ndarray, lengths: tuple[int, ...]) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each length the windows that occur more than once, a region counting `weights` times: (region, start), ascending.

    Only the first `windows` places of a region are starts; the bytes after them complete the windows.
    """
    sizes = np.fromiter(map(len, regions), dtype=np.int64, count=len(regions))
    stops = np.cumsum(sizes + 1) - 1
    data = np.frombuffer(b"\x00".join(regions) + b"\x00", dtype=np.uint8)
    symbols = data.astype(np.int64) + len(regions)
    symbols[stops] = np.arange(len(regions))
    order, rank = suffix_array(symbols)
    owner = np.repeat(np.arange(len(regions), dtype=np.int32), sizes + 1)
    start = np.arange(len(symbols)) - np.repeat(stops - sizes, sizes + 1)
    out = []
    for length, known in zip(lengths, short_prefixes(symbols, order, rank, lengths), strict=True):
        whole = start < np.repeat(np.minimum(windows, sizes - length + 1), sizes + 1)
        group = np.cumsum(known[:-1], dtype=order.dtype)[rank]
        total = np.bincount(group[whole], weights=np.repeat(weights, sizes + 1)[whole], minlength=len(known))
        at = np.flatnonzero(whole & (total > 1)[group])
        out.append((owner[at], start[at]))
    return out


def covered(part: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(part, begin, stop) of the maximal spans covered by windows of one length at ascending starts in ascending parts."""
    if not len(starts):
        return part, starts, starts
    fresh = np.r_[True, (part[1:] != part[:-1]) | (np.diff(starts) > length)]
    return part[fresh], starts[fresh], starts[np.r_[fresh[1:], True]] + length


# --- regions ----------------------------------------------------------------------------------


def cut_regions(texts: list[bytes], lengths: tuple[int, ...] = (PASSAGE_LENGTH, MIN_LENGTH), anchor_bytes: int = ANCHOR_BYTES, most_starts: int | None = None) -> list[np.ndarray]:
    """text, start, windows, anchor, digest and size of every region; each window of the least length of each text belongs to just one.

    With `most_starts` only windows that start before it are cut.  The digest is of all bytes of a region.
    """
    least, most = lengths[0], lengths[-1]
    sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
    ends = np.cumsum(sizes)
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    n, span = len(data), least - anchor_bytes + 1
    if n < least:
        return [np.zeros(0, dtype=np.int64)] * 6
    prefix = prefix_hash(data)
    at = np.arange(n - anchor_bytes + 1)
    hashes = span_hash(prefix, at, at + anchor_bytes)
    low_bits = np.uint64((1 << POSITION_BITS) - 1)
    key = (hashes & ~low_bits) | at.astype(np.uint64)
    blocks = -(-len(key) // span)
    padded = np.full(blocks * span, np.uint64(0xFFFFFFFFFFFFFFFF))
    padded[: len(key)] = key
    shaped = padded.reshape(blocks, span)
    up = np.minimum.accumulate(shaped, axis=1).ravel()
    down = np.minimum.accumulate(shaped[:, ::-1], axis=1)[:, ::-1].ravel()
    count = n - least + 1
    anchor = (np.minimum(down[:count], up[span - 1 : span - 1 + count]) & low_bits).astype(np.int64)
    text = np.repeat(np.arange(len(texts)), sizes)[:count]
    valid = np.arange(count) + least <= ends[text]
    begins = np.flatnonzero(valid & np.r_[True, (anchor[1:] != anchor[:-1]) | (text[1:] != text[:-1])])
    owner = text[begins]
    base = (ends - sizes)[owner]
    last = np.minimum(np.r_[begins[1:], n] - 1, ends[owner] - least)
    if most_starts is not None:
        last = np.minimum(last, base + most_starts - 1)
        inside = begins <= last
        begins, owner, base, last = begins[inside], owner[inside], base[inside], last[inside]
    stop = np.minimum(last + most, ends[owner])
    return [owner, begins - base, last - begins + 1, hashes[anchor[begins]].view(np.int64), span_hash(prefix, begins, stop).view(np.int64), stop - begins]


def _pieces(texts: list[bytes], most: int) -> Iterator[tuple[list[bytes], list[int], list[int], int | None]]:
    """Texts in groups of about PIECE bytes, long ones cut into pieces that overlap: (bytes, row, offset in the text, starts of a piece)."""
    for a, b in chunks_by_bytes(texts, PIECE):
        if b - a > 1 or len(texts[a]) <= 2 * PIECE:
            yield texts[a:b], list(range(a, b)), [0] * (b - a), None
        else:
            for offset in range(0, len(texts[a]), PIECE):
                yield [texts[a][offset : offset + PIECE + most - 1]], [a], [offset], PIECE


#: A region is known by its anchor and a digest of its bytes, 64 bits each: two regions that differ are taken for one
#: with probability 2**-64 for each pair under one anchor.
_REGION = "id long, row_key long, anchor long, region long, start int, windows int, size int"


def _rows(ids: np.ndarray, keys: np.ndarray, anchor: np.ndarray, region: np.ndarray, *whole: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(keys), pa.array(anchor), pa.array(region), *[pa.array(x, pa.int32()) for x in whole]], names=["id", "row_key", "anchor", "region", "start", "windows", "size"])


def _cut(lengths: tuple[int, ...], anchor_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, keys, texts = batch.column(0).to_numpy(), batch.column(1).to_numpy(), text_bytes(batch.column(2))
            for pieces, rows, offsets, starts in _pieces(texts, lengths[-1]):
                owner, start, windows, anchor, digest, size = cut_regions(pieces, lengths, anchor_bytes, starts)
                row = np.asarray(rows)[owner]
                yield _rows(ids[row], keys[row], anchor, digest, start + np.asarray(offsets)[owner], windows, size)

    return run


def _split(lengths: tuple[int, ...]):
    """Texts with the regions of hot anchors -> their single windows of each length, each an anchor and a region of its own.

    Only digests leave the task; bytes are fetched later, once for each window that turns out to occur again.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, keys, texts = batch.column(0).to_numpy(), batch.column(1).to_numpy(), text_bytes(batch.column(2))
            for i, wanted in enumerate(batch.column(3).to_pylist()):
                text = texts[i]
                for length in dict.fromkeys(lengths):
                    at = np.array([p for r in wanted for p in range(r["start"], r["start"] + r["windows"]) if p + length <= len(text)], dtype=np.int64)
                    digests = np.frombuffer(b"".join(blake2b(text[p : p + length], digest_size=16).digest() for p in at.tolist()), dtype=np.int64).reshape(-1, 2)
                    one = np.ones(len(at), dtype=np.int64)
                    yield _rows(one * ids[i], one * keys[i], digests[:, 0], digests[:, 1], at, one, one * length)

    return run


_PARTS = "array<struct<anchor:long,region:long,windows:int>>"


def _stretches(wanted: list[dict]) -> Iterator[list[dict]]:
    """The regions wanted of a text; neighbours that nothing else is compared with, and that weigh alike, together."""
    held: list[dict] = []
    total = 0
    for r in sorted(wanted, key=lambda r: (not r["lone"], r["start"], r["size"])):
        follows = held and r["lone"] and held[-1]["lone"] and r["weight"] == held[-1]["weight"] and r["start"] == held[-1]["start"] + held[-1]["windows"] and total < STRETCH
        if held and not follows:
            yield held
            held, total = [], 0
        held.append(r)
        total += r["windows"]
    if held:
        yield held


def _fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts with the regions wanted of them -> the bytes to index, and the regions that they are made of."""
    for batch in batches:
        texts = text_bytes(batch.column(2))
        for text, wanted in zip(texts, batch.column(3).to_pylist(), strict=True):
            held = list(_stretches(wanted))
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([h[0]["anchor"] for h in held], pa.int64()),
                    pa.array([h[0]["weight"] for h in held], pa.int64()),
                    pa.array([[{k: r[k] for k in ("anchor", "region", "windows")} for r in h] for h in held], pa.list_(pa.struct([("anchor", pa.int64()), ("region", pa.int64()), ("windows", pa.int32())]))),
                    pa.array([text[h[0]["start"] : h[-1]["start"] + h[-1]["size"]] for h in held], pa.binary()),
                ],
                names=["anchor", "weight", "parts", "bytes"],
            )


_FOUND = "anchor long, region long, short_begins array<int>, short_stops array<int>, begins array<int>, stops array<int>"


def _lists(part: np.ndarray, values: np.ndarray, count: int) -> pa.ListArray:
    """One list of values for each of `count` parts, given the ascending part of every value."""
    return pa.ListArray.from_arrays(pa.array(np.searchsorted(part, np.arange(count + 1)), pa.int32()), pa.array(values, pa.int32()))


def _expand(lengths: tuple[int, ...]):
    """One bucket of byte strings -> the spans, in each region, that repeated windows of each length cover."""
    names = [x.split()[0] for x in _FOUND.split(", ")]

    def run(table: pa.Table) -> pa.Table:
        lists = table.column("parts").combine_chunks()
        bounds, parts = lists.offsets.to_numpy().astype(np.int64) - lists.offsets[0].as_py(), lists.flatten()
        width = parts.field("windows").to_numpy().astype(np.int64)
        # Where each part begins in its string: what the parts before it hold, less what earlier strings hold.
        before = np.cumsum(width) - width
        offset = before - np.repeat(before[bounds[:-1]], np.diff(bounds))
        total = np.add.reduceat(width, bounds[:-1])
        string = np.repeat(np.arange(len(total)), np.diff(bounds))
        columns, hit = [], np.zeros(len(width), dtype=bool)
        for (owner, start), length in zip(repeated_windows(table.column("bytes").to_pylist(), total, table.column("weight").to_numpy(), lengths), lengths, strict=True):
            # Strings and parts ascend together, so one packed number finds the part of a window.
            part = np.searchsorted((string << 32) | offset, (owner.astype(np.int64) << 32) | start, side="right") - 1
            part, begin, stop = covered(part, start - offset[part], length)
            hit[part] = True
            columns += [_lists(part, begin, len(width)), _lists(part, stop, len(width))]
        return pa.table([parts.field("anchor"), parts.field("region"), *columns], names=names).filter(pa.array(hit))

    return run


def _merge(begins: np.ndarray, stops: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of spans; those that touch become one."""
    if not len(begins):
        return begins, stops
    order = np.argsort(begins, kind="stable")
    begins, stops = begins[order], np.maximum.accumulate(stops[order])
    new = np.flatnonzero(np.r_[True, begins[1:] > stops[:-1]])
    return begins[new], stops[np.r_[new[1:] - 1, len(stops) - 1]]


def _spans_of(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Begins and stops of each row's spans, merged."""
    bounds, values = column.offsets.to_numpy(), column.values
    begins, stops = (values.field(k).to_numpy().astype(np.int64) for k in "ab")
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        yield _merge(begins[a:b], stops[a:b])


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for text, (short_begins, short_stops), (begins, stops) in zip(text_bytes(batch.column(1)), _spans_of(batch.column(2)), _spans_of(batch.column(3)), strict=True):
            kept = b"".join(text[a:b] for a, b in zip(np.r_[0, stops].tolist(), np.r_[begins, len(text)].tolist(), strict=True)) if len(begins) else text
            rows.append((len(text), len(text) - len(kept), len(begins), int((short_stops - short_begins).sum()), sha256(kept).hexdigest(), begins, stops, short_begins, short_stops))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *[pa.array([r[k] for r in rows], pa.int64()) for k in range(4)], pa.array([r[4] for r in rows], pa.string()), *[pa.array([r[k] for r in rows], pa.list_(pa.int64())) for k in range(5, 9)]],
            names=["doc_id", "n_bytes", "n_removed", "n_spans", "n_passage", "kept_sha256", "span_begins", "span_stops", "passage_begins", "passage_stops"],
        )


_ROW = ["id", "row_key"]


def repeated_spans(docs: DataFrame, lengths: tuple[int, ...] = (PASSAGE_LENGTH, MIN_LENGTH), anchor_bytes: int = ANCHOR_BYTES, bucket_bytes: int = BUCKET_BYTES, hot_regions: int = HOT_REGIONS) -> DataFrame:
    """(id, row_key, short_spans, spans) of the rows of `docs` (id, row_key, text) with repeated strings; spans are arrays of (a, b).

    Regions are counted by anchor and folded by their bytes before the shuffle, so a passage of any number of
    texts sends one row from each task; the two joins that carry a row for each region of a text have nothing
    but a shuffle on that side, so that adaptive execution can split a hot key.
    """
    regions = materialise(docs.mapInArrow(_cut(lengths, anchor_bytes), _REGION), "regions")
    anchors = materialise(regions.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("anchor"), "anchors")
    shared = materialise(regions.join(anchors, "anchor", "left_semi").select(*regions.columns), "shared-regions")
    first = F.min(F.struct("id", "row_key", "start", "windows", "size")).alias("first")
    fold = lambda rows: rows.groupBy("anchor", "region").agg(F.count(F.lit(1)).alias("weight"), first)
    folded = materialise(fold(shared), "folded-regions")
    variants = materialise(folded.groupBy("anchor").agg(F.count(F.lit(1)).alias("variants")), "variants")
    hot = variants.where(F.col("variants") > hot_regions).select("anchor")
    if not hot.isEmpty():
        asked = shared.join(hot, "anchor", "left_semi").groupBy(*_ROW).agg(F.collect_list(F.struct("start", "windows")).alias("wanted"))
        single = materialise(docs.join(asked, _ROW).select(*_ROW, "text", "wanted").mapInArrow(_split(lengths), _REGION), "single-windows")
        folded = materialise(folded.join(hot, "anchor", "left_anti").unionByName(fold(single).where("weight > 1")), "folded-windows")
        shared = shared.join(hot, "anchor", "left_anti").select(*regions.columns).unionByName(single)

    volume = folded.agg(F.sum("first.size")).first()[0] or 0
    buckets = max(1, -(-int(volume) // bucket_bytes))
    marked = folded.join(variants, "anchor", "left").withColumn("lone", F.coalesce(F.col("variants") == 1, F.lit(False)))
    one = F.struct("anchor", "region", "weight", "lone", *[F.col(f"first.{c}").alias(c) for c in ("start", "windows", "size")]).alias("one")
    wanted = marked.select("first.id", "first.row_key", one).groupBy(*_ROW).agg(F.collect_list("one").alias("wanted"))
    fetched = docs.join(wanted, _ROW).select(*_ROW, "text", "wanted").mapInArrow(_fetch, f"anchor long, weight long, parts {_PARTS}, bytes binary")
    placed = fetched.withColumn("bucket", F.pmod(F.xxhash64("anchor"), F.lit(buckets).cast("long"))).drop("anchor")
    found = materialise(placed.groupBy("bucket").applyInArrow(_expand(lengths), _FOUND), "found-regions")

    moved = lambda a, b: F.transform(F.arrays_zip(a, b), lambda x: F.struct((x[a] + F.col("start")).alias("a"), (x[b] + F.col("start")).alias("b")))
    spans = shared.join(found, ["anchor", "region"]).select(*_ROW, moved("short_begins", "short_stops").alias("short_spans"), moved("begins", "stops").alias("spans"))
    return spans.groupBy(*_ROW).agg(*[F.flatten(F.collect_list(c)).alias(c) for c in ("short_spans", "spans")])


def remove_repeats(docs: DataFrame, min_length: int = MIN_LENGTH, passage_length: int = PASSAGE_LENGTH, **options) -> DataFrame:
    """Every row: doc_id, n_bytes, n_removed, n_spans, n_passage, kept_sha256, and byte offsets span_begins, span_stops, passage_begins, passage_stops.

    Removed are the bytes under strings of min_length bytes that also start anywhere else; n_passage counts the
    bytes under such strings of passage_length bytes (at most min_length), which are reported and not removed.
    Texts are UTF-8 bytes, null is empty; strings never cross texts; all strings are judged on the input.
    Texts shorter than the lengths keep all bytes; repeated rows count as separate texts, so both lose what they
    share; an empty table gives an empty result; other columns are ignored.  An anchor whose regions are many
    is split into single windows, so no key gathers an unbounded group.
    """
    # The key tells rows with one doc_id but different texts apart.
    rows = docs.select("doc_id", F.coalesce("doc_id", F.lit(-1)).cast("long").alias("id"), F.xxhash64("doc_id", "text").alias("row_key"), "text")
    spans = repeated_spans(rows.select(*_ROW, "text"), (min(passage_length, min_length), min_length), **options)
    whole = rows.join(spans, _ROW, "left").select("doc_id", "text", "short_spans", "spans")
    kind = docs.schema["doc_id"].dataType.simpleString()
    arrays = ", ".join(f"{c} array<long>" for c in ("span_begins", "span_stops", "passage_begins", "passage_stops"))
    return whole.mapInArrow(_remove, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, n_passage long, kept_sha256 string, {arrays}")
