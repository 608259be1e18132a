"""Exact duplicate removal over a minimal perfect hash of historical digests.

The distinct digests of the history form an index without empty slots: a digest picks a bucket, the bucket's
pilot value turns it into a slot of its shard, and the slot holds the full digest and the locator of the row
that stays.  The pilots are found shard by shard (a shard is of bounded size, whatever the number of copies);
each distinct digest is looked up once, by two equality joins on small keys and a comparison of the full
digest, so a member finds its winner and a digest that was never seen cannot match.  Non-members are grouped
among themselves.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankfence.llm.common import materialise, mix64, release

#: Digests per shard and per bucket aimed at; a shard is one task's work and some 100 bytes a digest.
SHARD_DIGESTS = 1 << 15
BUCKET_DIGESTS = 4

_REMOVED = "\\x20\\x09-\\x0D"


def normalised(text: Column) -> Column:
    """The text without white space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), f"[{_REMOVED}]+", "")


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, n_points (code points of the original text), digest (32 bytes), text_key, row (a number that is unique once written)."""
    points = F.length(F.coalesce(F.col("text"), F.lit(""))).cast("long").alias("n_points")
    return docs.select("doc_id", points, F.unhex(F.sha2(normalised(F.col("text")), 256)).alias("digest"), F.xxhash64("text").alias("text_key"), F.monotonically_increasing_id().alias("row"))


def winners(rows: DataFrame) -> DataFrame:
    """One row per distinct digest: winner (most code points, then smallest doc_id, null last), its row, and group_size.

    Counts and winners are combined before the shuffle, so a digest with any number of copies sends one row
    from each task.
    """
    # Negated length, then null ids after all others, then the id, then any one row: the least of these stays.
    rank = F.struct((-F.col("n_points")).alias("shorter"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "row")
    best = rows.groupBy("digest").agg(F.min(rank).alias("best"), F.count(F.lit(1)).alias("group_size"))
    return best.select("digest", F.col("best.doc_id").cast("long").alias("winner"), F.col("best.row").alias("winner_row"), "group_size")


def _words(column: pd.Series) -> np.ndarray:
    """The digests as rows of four 64-bit words."""
    return np.frombuffer(b"".join(bytes(x) for x in column), dtype="<u8").reshape(-1, 4)


def _slots(words: np.ndarray, pilot: np.ndarray, size: np.ndarray | int) -> np.ndarray:
    """Slot of each digest under a pilot; a negative pilot names the slot itself."""
    hashed = mix64(words[..., 2] ^ mix64(words[..., 3] + pilot.astype(np.uint64))) % np.asarray(size).astype(np.uint64)
    return np.where(pilot < 0, -pilot - 1, hashed.astype(np.int64))


def _build_shard(frame: pd.DataFrame) -> pd.DataFrame:
    """Pilots and slots of one shard.

    The fullest buckets choose first, each the first pilot that sends its digests to free slots; buckets of
    one digest come last and take the slots that are still free, so that none stays empty.
    """
    n = len(frame)
    words, bucket = _words(frame["digest"]), frame["bucket"].to_numpy()
    order = np.argsort(bucket, kind="stable")
    starts = np.flatnonzero(np.r_[True, np.diff(bucket[order]) != 0])
    ends = np.r_[starts[1:], n]
    free = np.ones(n, dtype=bool)
    pilot, slot = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    by_size = np.argsort(starts - ends, kind="stable")
    many = by_size[(ends - starts)[by_size] > 1]
    for b in many:
        rows = order[starts[b] : ends[b]]
        base, step = 0, 64
        while True:
            tried = np.arange(base, base + step, dtype=np.int64)
            slots = _slots(words[rows][:, None, :], tried[None, :], n)
            ordered = np.sort(slots, axis=0)
            fits = free[slots].all(axis=0) & (ordered[1:] != ordered[:-1]).all(axis=0)
            if fits.any():
                k = int(np.argmax(fits))
                slot[rows], pilot[rows] = slots[:, k], base + k
                free[slots[:, k]] = False
                break
            base, step = base + step, min(step * 2, 8192)
    single = order[starts[(ends - starts) == 1]]
    slot[single] = np.flatnonzero(free)
    pilot[single] = -slot[single] - 1
    return frame[["shard", "bucket", "digest", "winner", "winner_row", "group_size"]].assign(pilot=pilot, slot=slot, shard_size=n)


def build_index(history: DataFrame, shard_digests: int = SHARD_DIGESTS) -> tuple[DataFrame, int]:
    """The index of a table (digest, winner, winner_row, group_size) of distinct digests, and its number of shards.

    Rows: shard, bucket, pilot, slot, shard_size, digest, winner, winner_row, group_size; within a shard the
    slots are 0 to shard_size - 1, each once.
    """
    shards = max(1, -(-history.count() // shard_digests))
    placed = _placed(history, shards, shard_digests)
    schema = "shard long, bucket long, digest binary, winner long, winner_row long, group_size long, pilot long, slot long, shard_size long"
    return materialise(placed.groupBy("shard").applyInPandas(_build_shard, schema), "digest-index"), shards


def _placed(rows: DataFrame, shards: int, shard_digests: int) -> DataFrame:
    buckets = max(1, shard_digests // BUCKET_DIGESTS)
    return rows.withColumn("shard", F.pmod(F.xxhash64("digest"), F.lit(shards).cast("long"))).withColumn("bucket", F.pmod(F.xxhash64("digest", F.lit(1)), F.lit(buckets).cast("long")))


def _with_slot(batches):
    for frame in batches:
        known = frame["pilot"].notna().to_numpy()
        slot = np.full(len(frame), -1, dtype=np.int64)
        if known.any():
            part = frame[known]
            slot[known] = _slots(_words(part["digest"]), part["pilot"].to_numpy().astype(np.int64), part["shard_size"].to_numpy())
        yield frame[["digest", "shard"]].assign(slot=slot)


def look_up(distinct: DataFrame, index: DataFrame, shards: int, shard_digests: int = SHARD_DIGESTS) -> DataFrame:
    """Distinct digests -> digest, member, and winner, winner_row and group_size of the history, null for non-members."""
    pilots = index.groupBy("shard", "bucket").agg(F.first("pilot").alias("pilot"), F.first("shard_size").alias("shard_size"))
    piloted = _placed(distinct.select("digest"), shards, shard_digests).join(pilots, ["shard", "bucket"], "left").select("digest", "shard", "pilot", "shard_size")
    slotted = piloted.mapInPandas(_with_slot, "digest binary, shard long, slot long")
    held = index.select("shard", "slot", F.col("digest").alias("held_digest"), "winner", "winner_row", "group_size")
    member = F.coalesce(F.col("held_digest") == F.col("digest"), F.lit(False))
    found = slotted.join(held, ["shard", "slot"], "left")
    return found.select("digest", member.alias("member"), *[F.when(member, F.col(c)).alias(c) for c in ("winner", "winner_row", "group_size")])


def _decided(docs: DataFrame, history: DataFrame | None, shard_digests: int) -> DataFrame:
    """The digest rows of `docs` with winner, winner_row, group_size, known and kept.

    Distinct digests are looked up, not rows, and the answer is joined to the rows by digest with nothing else
    in that stage, so adaptive execution can split a hot digest.
    """
    rows = materialise(digests(docs), "digests")
    own = materialise(winners(rows), "winners")
    past = own if history is None else materialise(winners(digests(history)), "history-winners")
    index, shards = build_index(past, shard_digests)
    found = look_up(own, index, shards, shard_digests)
    names = ("winner", "winner_row", "group_size")
    if history is None:
        found = found.select("digest", *names, F.lit(False).alias("known"))
    else:
        mine = own.select("digest", *[F.col(c).alias(f"own_{c}") for c in names])
        found = found.join(mine, "digest").select("digest", *[F.when(F.col("member"), F.col(c)).otherwise(F.col(f"own_{c}")).alias(c) for c in names], F.col("member").alias("known"))
    found = materialise(found, "looked-up")
    release(index, own, past)
    return rows.join(found, "digest").withColumn("kept", ~F.col("known") & (F.col("row") == F.col("winner_row")))


def exact_dedup(docs: DataFrame, history: DataFrame | None = None, shard_digests: int = SHARD_DIGESTS) -> DataFrame:
    """Every row of `docs`: doc_id, keep_id, group_size, kept, text_sha256, known.

    Texts are equal when identical without white space (space, U+0009 to U+000D).  Without `history` the
    index is built over the distinct digests of `docs` itself, whose winners are the rows with the most code
    points, then the smallest doc_id; just one row of a group is kept, also where rows repeat.  With `history`
    (columns doc_id, text) members of it point to their historical winner and are not kept; the other rows are
    grouped by digest among themselves.
    Null and empty texts are one group; a null doc_id loses to any other.  An empty table gives an empty
    result; other columns are ignored.
    """
    shown = [F.col("winner").alias("keep_id"), F.col("group_size").cast("long").alias("group_size"), "kept", F.lower(F.hex("digest")).alias("text_sha256"), "known"]
    return _decided(docs, history, shard_digests).select("doc_id", *shown)


def without_repeats(docs: DataFrame, shard_digests: int = SHARD_DIGESTS) -> DataFrame:
    """The rows of `docs` that stay, just one of each group of equal texts, with all their columns.

    A row stays if its doc_id and its text are those of its group's winner.  Where such rows repeat literally
    (other columns may differ), one of them is taken: those groups alone are gathered, one row from each task.
    Rows without a doc_id, null texts and an empty table need nothing special.
    """
    decided = materialise(_decided(docs, None, shard_digests).where(F.col("doc_id").eqNullSafe(F.col("winner"))).select("doc_id", "text_key", "digest", "kept"), "winning")
    copies = decided.groupBy("digest", F.col("doc_id").alias("_id"), F.col("text_key").alias("_key")).agg(F.count(F.lit(1)).alias("n"), F.max("kept").alias("kept")).where("kept")
    stay = materialise(copies.select("_id", "_key", "n"), "staying")
    alike = materialise(stay.where("n > 1").select("_id", "_key"), "alike")
    release(decided)
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("doc_id").alias("_own"), F.xxhash64("text").alias("_text"))
    same = lambda t: F.col("_own").eqNullSafe(t["_id"]) & (F.col("_text") == t["_key"])
    winning = packed.join(stay, same(stay), "left_semi")
    if alike.isEmpty():
        return winning.select("_row.*")
    lone = winning.join(alike, same(alike), "left_anti").select("_row")
    first = winning.join(alike, same(alike), "left_semi").groupBy("_own", "_text").agg(F.first("_row").alias("_row")).select("_row")
    return lone.unionByName(first).select("_row.*")
