"""MinHash near-duplicate detection with circulant permutations.

Two permutations stand for all hash functions of a signature: the first scatters the shingles over a ring of
places, the second gives each place a value, and coordinate k of the signature is the least value found k
places further on.  The coordinates of one shingle are therefore a contiguous slice of one table, and a
signature is the element-wise minimum of such slices.  Signatures are banded; documents that share a band
are candidates, and every link is confirmed on the full shingle sets.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import ASCII_LOWER, chunks_by_bytes, joined, materialise, mix64, prefix_hash, release, rows_by_bytes, short_pieces, span_hash, text_bytes, word_spans
from rankfence.llm.components import components

WORDS = 5
#: A pair is linked when 100 * intersection >= SIMILARITY * union.
SIMILARITY = 75
#: 32 bands of 4 coordinates: a pair at 0.75 is missed with probability 5e-6.
BANDS, ROWS = 32, 4
RING_BITS = 20
#: Bytes of text that a task turns into sets at a time, about.
CHUNK_BYTES = 2 << 20
#: Documents in a block of a bucket, and their shingles; shingles that a task compares, about (8 bytes each).
BLOCK_ROWS = 512
BLOCK_SHINGLES = 1 << 17
TASK_SHINGLES = 1 << 19

_RING = 1 << RING_BITS
_COORDINATES = BANDS * ROWS


def _ring_values(seed: int = 20) -> np.ndarray:
    """The second permutation, with its beginning repeated at the end so that a slice never wraps."""
    values = np.random.default_rng(seed).permutation(_RING).astype(np.uint32)
    return np.concatenate([values, values[:_COORDINATES]])


_VALUES: list[np.ndarray] = []


def _slices() -> np.ndarray:
    if not _VALUES:
        _VALUES.append(np.lib.stride_tricks.sliding_window_view(_ring_values(), _COORDINATES))
    return _VALUES[0]


def shingle_sets(texts: list[bytes], words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text.

    A text of fewer words than `words` has one shingle, its whole sequence; a text without words has none.
    """
    multiplier = mix64(np.arange(1, words + 1, dtype=np.uint64)) | np.uint64(1)
    pieces, owner = short_pieces(texts)
    hashes: list[np.ndarray] = []
    counts = np.zeros(len(texts), dtype=np.int64)
    for a, b in chunks_by_bytes(pieces):
        data, starts, _ = joined(pieces[a:b])
        data = ASCII_LOWER[data]
        begin, end = word_spans(data)
        hashes.append(span_hash(prefix_hash(data), begin, end))
        counts += np.bincount(owner[a:b][np.searchsorted(starts, begin, side="right") - 1], minlength=len(texts))
    flat = np.concatenate(hashes) if hashes else np.zeros(0, dtype=np.uint64)
    count = max(0, len(flat) - words + 1)
    rolled = np.zeros(count, dtype=np.uint64)
    for k in range(words):
        rolled += flat[k : k + count] * multiplier[k]
    rolled = mix64(rolled)
    out: list[np.ndarray] = []
    bounds = np.r_[0, np.cumsum(counts)].tolist()
    for first, last in zip(bounds[:-1], bounds[1:], strict=True):
        n = last - first
        if n >= words:
            out.append(np.unique(rolled[first : last - words + 1]))
        elif n:
            whole = (flat[first:last] * multiplier[:n]).sum(dtype=np.uint64, keepdims=True)
            out.append(mix64(whole + np.full(1, n, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)))
        else:
            out.append(np.zeros(0, dtype=np.uint64))
    return out


def signature(shingles: np.ndarray) -> np.ndarray:
    """The circulant signature of a set that is not empty."""
    place = (mix64(shingles ^ np.uint64(0x5851F42D4C957F2D)) >> np.uint64(64 - RING_BITS)).astype(np.int64)
    least = np.full(_COORDINATES, _RING, dtype=np.uint32)
    for a in range(0, len(place), 4096):
        np.minimum(least, _slices()[place[a : a + 4096]].min(axis=0), out=least)
    return least


def band_keys(signatures: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band of each signature; the band's number is part of the key."""
    rows = signatures.reshape(len(signatures), BANDS, ROWS).astype(np.uint64)
    keys = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), rows.shape[:2])
    for k in range(ROWS):
        keys = mix64(keys * np.uint64(0x9E3779B97F4A7C15) + rows[:, :, k] + np.uint64(1))
    return keys.view(np.int64)


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b in rows_by_bytes(batch.column(2), CHUNK_BYTES):
            sets = shingle_sets(text_bytes(batch.column(2)[a:b]))
            full = [i for i, s in enumerate(sets) if len(s)]
            keys = band_keys(np.stack([signature(sets[i]) for i in full])) if full else np.zeros((0, BANDS), dtype=np.int64)
            bands: list = [None] * len(sets)
            digests: list = [None] * len(sets)
            for row, i in enumerate(full):
                bands[i], digests[i] = keys[row], blake2b(sets[i].tobytes(), digest_size=16).digest()
            yield pa.RecordBatch.from_arrays(
                [batch.column(0)[a:b], batch.column(1)[a:b], pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary()), pa.array(bands, pa.list_(pa.int64()))],
                names=["doc_id", "text_key", "n_shingles", "digest", "bands"],
            )


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b in rows_by_bytes(batch.column(1), CHUNK_BYTES):
            sets = shingle_sets(text_bytes(batch.column(1)[a:b]))
            yield pa.RecordBatch.from_arrays([batch.column(0)[a:b], pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["id", "shingles"])


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs with both sets -> the pairs that are linked."""
    for batch in batches:
        left, right = batch.column(2), batch.column(3)
        keep = []
        for i in range(len(batch)):
            x, y = left[i].values.to_numpy(), right[i].values.to_numpy()
            common = len(x) + len(y) - len(np.unique(np.concatenate([x, y])))
            keep.append(100 * common >= SIMILARITY * (len(x) + len(y) - common))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))


def shared_counts(left: list[np.ndarray], right: list[np.ndarray], columns: int = 4096) -> np.ndarray:
    """Sizes of the intersections of every set on the left with every set on the right."""
    sizes = np.array([len(s) for s in (*left, *right)])
    flat, owner = np.concatenate([*left, *right]), np.repeat(np.arange(len(sizes)), sizes)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    number = np.cumsum(np.r_[True, flat[1:] != flat[:-1]]) - 1
    on_left, on_right = np.bincount(number, weights=owner < len(left)), np.bincount(number, weights=owner >= len(left))
    useful = ((on_left > 0) & (on_right > 0))[number]
    owner = owner[useful]
    number = np.unique(number[useful], return_inverse=True)[1] if useful.any() else number[:0]
    out = np.zeros((len(left), len(right)))
    for a in range(0, int(number.max()) + 1 if len(number) else 0, columns):
        first, last = np.searchsorted(number, [a, a + columns])
        marks = np.zeros((len(sizes), columns), dtype=np.float32)
        marks[owner[first:last], number[first:last] - a] = 1
        out += marks[: len(left)] @ marks[len(left) :].T
    return out.astype(np.int64)


def block_links(ids: np.ndarray, labels: np.ndarray, sets: list[np.ndarray], first: np.ndarray, second: np.ndarray) -> list[tuple[int, int]]:
    """Links between rows `first` and rows `second` of a block whose components differ: enough of them to join all that are linked."""
    sizes = np.array([len(s) for s in sets])
    common = shared_counts([sets[i] for i in first], [sets[j] for j in second])
    union = sizes[first][:, None] + sizes[second][None, :] - common
    rows, cols = np.nonzero((100 * common >= SIMILARITY * union) & (labels[first][:, None] != labels[second][None, :]))
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.get(x, x) != x:
            x = parent[x]
        return x

    links = []
    for i, j in zip(first[rows].tolist(), second[cols].tolist(), strict=True):
        x, y = root(int(labels[i])), root(int(labels[j]))
        if x != y:
            parent[max(x, y)] = min(x, y)
            links.append((int(ids[i]), int(ids[j])))
    return links


def _across(table: pa.Table) -> pa.Table:
    """The blocks of buckets dealt to one task -> links between their components."""
    table = table.combine_chunks().sort_by([("band", "ascending"), ("one", "ascending"), ("two", "ascending")])
    band, one, two, block, ids, labels = (table.column(c).to_numpy() for c in ("band", "one", "two", "block", "id", "component"))
    lists = table.column("shingles").combine_chunks()
    offsets, values = lists.offsets.to_numpy(), lists.values.to_numpy()
    sets = [values[a:b] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
    heads = np.flatnonzero(np.r_[True, (band[1:] != band[:-1]) | (one[1:] != one[:-1]) | (two[1:] != two[:-1])]) if len(band) else []
    links: set[tuple[int, int]] = set()
    for a, b in zip(heads, np.r_[heads[1:], len(band)], strict=True):
        rows = np.arange(a, b)
        first, second = rows[block[a:b] == one[a]], rows[block[a:b] == two[a]]
        if len(first) and len(second):
            links.update(block_links(ids, labels, sets, first, second))
    return pa.table({"a": pa.array([x for x, _ in links], pa.int64()), "b": pa.array([y for _, y in links], pa.int64())})


def sketches(docs: DataFrame) -> DataFrame:
    """doc_id, text_key, n_shingles, digest of the set, band keys; the last two are null for an empty set."""
    return docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_key"), "text").mapInArrow(_sketch, "doc_id long, text_key long, n_shingles long, digest binary, bands array<long>")


def confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) of ids whose full sets are similar enough; pairs whose sizes alone rule them out go first."""
    of = lambda side: sets.select(F.col("id").alias(side), F.size("shingles").alias(f"n_{side}"))
    possible = pairs.join(of("a"), "a").join(of("b"), "b").where(f"100 * least(n_a, n_b) >= {SIMILARITY} * greatest(n_a, n_b)").select("a", "b").distinct()
    possible = materialise(possible, "pairs")
    left = sets.join(possible.select(F.col("a").alias("id")).distinct(), "id", "left_semi").select(F.col("id").alias("a"), F.col("shingles").alias("left"))
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("right"))
    return possible.join(right, "b").join(left, "a").select("a", "b", "left", "right").mapInArrow(_confirm, "a long, b long")


def links_across(members: DataFrame, reached: DataFrame, sets: DataFrame, block_rows: int = BLOCK_ROWS, block_shingles: int = BLOCK_SHINGLES, task_shingles: int = TASK_SHINGLES) -> DataFrame:
    """Links between different components that share a bucket (band, id, n_shingles) of a band.

    Buckets that hold one component have nothing to tell.  In the others the rows of the largest component have
    nothing to tell each other, so only the rest of a bucket, the strays, are compared, with each other and
    with all of that component.  Either part is split into blocks of bounded rows and shingles (a bucket that
    fits one block is left whole); every block of strays meets every block in one task, which compares the full
    sets and returns as many links as join what is linked.  A row is repeated for each block of strays, not for
    each block, so a hot bucket of one family costs its rows once; the output is bounded by the documents and
    no list of pairs is ever made.
    """
    placed = materialise(members.join(reached, "id", "left").select("band", "id", "n_shingles", F.coalesce("component", "id").alias("component")), "placed")
    sizes = placed.groupBy("band", "component").agg(F.count(F.lit(1)).alias("rows"), F.sum("n_shingles").alias("shingles"))
    open_ = sizes.groupBy("band").agg(F.max(F.struct("rows", "shingles", "component")).alias("main"), F.sum("rows").alias("rows"), F.sum("shingles").alias("shingles")).where("rows > main.rows")
    blocks = lambda rows, shingles: F.ceil(F.greatest(rows / F.lit(block_rows), shingles / F.lit(block_shingles))).cast("long")
    whole = blocks(F.col("rows"), F.col("shingles")) <= 1
    strays = F.when(whole, F.lit(1).cast("long")).otherwise(blocks(F.col("rows") - F.col("main.rows"), F.col("shingles") - F.col("main.shingles")))
    main_blocks = F.when(whole, F.lit(0).cast("long")).otherwise(blocks(F.col("main.rows"), F.col("main.shingles")))
    open_ = materialise(open_.select("band", F.col("main.component").alias("main"), strays.alias("strays"), main_blocks.alias("main_blocks")), "open-buckets")
    # Strays are in the blocks below `strays`, the largest component in those from there on.
    inside = (F.col("component") == F.col("main")) & (F.col("main_blocks") > 0)
    block = F.when(inside, F.col("strays") + F.pmod(F.xxhash64("id"), F.greatest("main_blocks", F.lit(1)))).otherwise(F.pmod(F.xxhash64("id"), F.col("strays")))
    last = F.when(F.col("block") < F.col("strays"), F.col("strays") + F.col("main_blocks")).otherwise(F.col("strays"))
    meets = F.transform(F.sequence(F.lit(0).cast("long"), last - 1), lambda x: F.struct(F.least(x, F.col("block")).alias("one"), F.greatest(x, F.col("block")).alias("two")))
    apart = placed.join(open_, "band").withColumn("block", block)
    dealt = materialise(apart.withColumn("meets", F.explode(meets)).select("band", "id", "n_shingles", "component", "block", "meets.one", "meets.two"), "apart")
    release(placed, open_)
    volume = dealt.agg(F.sum("n_shingles")).first()[0] or 0
    tasks = max(1, -(-int(volume) // task_shingles))
    tasked = dealt.drop("n_shingles").withColumn("task", F.pmod(F.xxhash64("band", "one", "two"), F.lit(tasks).cast("long")))
    return tasked.join(sets, "id").groupBy("task").applyInArrow(_across, "a long, b long")


def near_duplicates(docs: DataFrame, **blocks: int) -> DataFrame:
    """Every row: doc_id, n_shingles, component_id, kept.

    Documents with equal sets are folded into a class first, represented by its smallest doc_id, so copies
    cost one row each whatever their number.  Each bucket of a band names as its head the representative with
    the most company over all bands, which in a family of copies is the text they were made from; each
    representative is first checked against the head that it shares most bands with.  What those links leave
    apart is not given up: in every bucket that holds different components by then, all pairs between them are
    checked, block by block.

    A doc_id names one document: rows that repeat it with the same text get the same answer, and rows that
    repeat it with other texts are linked through any of them.  `blocks` are the sizes of links_across.  Null and empty texts have an empty set and are
    linked with nothing; a null doc_id is linked with nothing and kept.  An empty table gives an empty result;
    other columns are ignored.
    """
    sketch = materialise(sketches(docs), "sketches")
    named = sketch.where("digest is not null and doc_id is not null")
    repeated = materialise(named.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("_id")), "repeated-ids")
    twice = not repeated.isEmpty()
    once = lambda rows, *keys: rows.dropDuplicates(list(keys)) if twice else rows
    classes = named.groupBy("digest").agg(F.min(F.struct("doc_id", "text_key")).alias("first"))
    classes = materialise(classes.select("digest", F.col("first.doc_id").alias("id"), F.col("first.text_key").alias("text_key")), "classes")
    leaders = named.select(F.col("doc_id").alias("id"), "text_key", "n_shingles", "bands").join(classes.select("id", "text_key"), ["id", "text_key"])
    banded = materialise(once(leaders.select("id", "n_shingles", F.explode("bands").alias("band")), "id", "band"), "bands")
    buckets = materialise(banded.groupBy("band").agg(F.count(F.lit(1)).alias("members")).where("members > 1"), "full-buckets")
    members = materialise(banded.join(buckets, "band").select("band", "id", "n_shingles", "members"), "buckets")
    release(banded, buckets)

    company = materialise(members.groupBy("id").agg(F.sum("members").alias("company")), "company")
    ranked = members.join(company, "id").select("band", "id", "company")
    heads = ranked.groupBy("band").agg(F.max(F.struct("company", (-F.col("id")).alias("minus"))).alias("head")).select("band", F.col("head.company").alias("weight"), (-F.col("head.minus")).alias("head"))
    stars = members.select("band", "id").join(heads, "band").where("id <> head").groupBy("id", "head", "weight").agg(F.count(F.lit(1)).alias("shared"))
    nearest = stars.groupBy("id").agg(F.max(F.struct("shared", "weight", (-F.col("head")).alias("minus"))).alias("best")).select((-F.col("best.minus")).alias("a"), F.col("id").alias("b"))

    wanted = classes.join(company, "id", "left_semi").select("id", "text_key")
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), F.xxhash64("text").alias("text_key"), "text").join(wanted.hint("merge"), ["id", "text_key"])  # never by a broadcast that the next size would not get
    texts = once(texts, "id", "text_key")
    sets = materialise(texts.select("id", "text").mapInArrow(_sets, "id long, shingles array<long>"), "sets")
    first = materialise(confirmed(nearest, sets), "links")
    links = first.unionByName(links_across(members.select("band", "id", "n_shingles"), components(first), sets, **blocks))
    if twice:  # a document with several sets is in several classes
        several = named.join(repeated, F.col("doc_id") == F.col("_id"), "left_semi").join(classes.select("digest", "id"), "digest")
        links = links.unionByName(several.select(F.col("id").alias("a"), F.col("doc_id").alias("b")).where("a <> b").distinct())
    reached = components(links)
    release(members, company, sets)
    labelled = classes.join(reached, "id", "left").select(F.col("digest").alias("set"), F.coalesce("component", "id").alias("component"))
    labelled = materialise(labelled, "labelled")
    release(classes)
    component = F.coalesce(F.when(F.col("doc_id").isNotNull(), F.col("component")), F.col("doc_id"))
    return sketch.join(labelled, sketch["digest"] == F.col("set"), "left").select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def without_near_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that stay, one document of each group, with all their columns.

    Of rows that repeat a kept doc_id one stays; rows without a doc_id are linked with nothing and all stay.
    Null and empty texts stay; an empty table gives an empty result.
    """
    stay = near_duplicates(docs).where("kept and doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    stay = materialise(stay.select(F.col("doc_id").alias("_stays"), "n"), "staying")
    alike = materialise(stay.where("n > 1").select("_stays"), "alike")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("doc_id").cast("long").alias("_id"))
    nameless = packed.where("_id is null").select("_row")
    winning = packed.join(stay.where("n = 1").hint("merge"), F.col("_id") == F.col("_stays"), "left_semi").select("_row").unionByName(nameless)
    if not alike.isEmpty():
        winning = winning.unionByName(packed.join(alike, F.col("_id") == F.col("_stays"), "left_semi").groupBy("_id").agg(F.first("_row").alias("_row")).select("_row"))
    return winning.select("_row.*")
