"""Streams: samples of every micro-batch into a store, and fences of event-time windows with bounded state."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter, StreamingQuery
from pyspark.sql.streaming.listener import StreamingQueryListener
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from rankfence.functions.ranks import Fraction
from rankfence.functions.selection import cut_ranks
from rankfence.operators.sampling import sample_runs_arrow
from rankfence.operators.store import SampleStore
from rankfence.session import ship_package

#: Points that a window keeps on each level of its samples.
KEEP = 4096


def into_store(stream: DataFrame, value: str, store: SampleStore, run_rows: int, stride: int, compact_every: int = 0, keep: int = KEEP) -> DataStreamWriter:
    """A writer whose micro-batches are sampled and added to the store; a batch that is played again replaces itself.

    With compact_every the store is compacted to `keep` points after each so many batches, so that it stays bounded.
    """

    def add(batch: DataFrame, batch_id: int) -> None:
        ship_package(batch.sparkSession)
        store.append(sample_runs_arrow(batch, value, run_rows, stride=stride), batch_id)
        if compact_every and batch_id % compact_every == compact_every - 1:
            store.compact(keep)

    return stream.writeStream.foreachBatch(add)


def late_rows(query: StreamingQuery) -> int:
    """Rows that the watermark dropped as too late, over the progress reports that the query still holds."""
    return sum(int(op["numRowsDroppedByWatermark"]) for report in query.recentProgress for op in report["stateOperators"])


class LateRows(StreamingQueryListener):
    """Adds up the late rows of all queries for as long as it is registered (spark.streams.addListener)."""

    def __init__(self) -> None:
        self.rows = 0

    def onQueryStarted(self, event) -> None: ...

    def onQueryProgress(self, event) -> None:
        self.rows += sum(int(op.numRowsDroppedByWatermark) for op in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None: ...

    def onQueryTerminated(self, event) -> None: ...


class WindowSamples:
    """What one window keeps: a buffer of at most run_rows elements, and the samples of the runs that were full.

    Samples are held on levels of at most `keep` points.  Two full lists of a level are merged and cut to `keep`
    points of the next, whose points stand for twice the rows; the slack grows by the largest new weight less
    one each time, so for n rows by about log2(n / keep) * n / keep in all, and the state by a level a doubling.
    """

    def __init__(self, run_rows: int, stride: int, keep: int = KEEP) -> None:
        self.run_rows, self.stride, self.keep = run_rows, stride, keep
        self.buffer: list[np.ndarray] = []
        self.held = 0
        self.fresh: list[tuple[np.ndarray, np.ndarray]] = []
        self.levels: list[tuple[np.ndarray, np.ndarray] | None] = []
        self.slack = 0
        self.least: float | None = None

    def add(self, values: np.ndarray) -> None:
        values = values[~np.isnan(values)]
        if not len(values):
            return
        self.least = float(min(values.min(), self.least if self.least is not None else values.min()))
        self.buffer.append(values)
        self.held += len(values)
        if self.held >= self.run_rows:
            whole = np.concatenate(self.buffer)
            full = len(whole) - len(whole) % self.run_rows
            for a in range(0, full, self.run_rows):
                self._close(whole[a : a + self.run_rows])
            self.buffer, self.held = [whole[full:]], len(whole) - full

    def _close(self, run: np.ndarray) -> None:
        ordered = np.sort(run)
        ranks = cut_ranks(len(ordered), stride=self.stride)
        weights = np.diff(np.r_[0, ranks])
        self.slack += int(weights.max()) - 1
        self.fresh.append((ordered[ranks - 1], weights))
        if sum(len(v) for v, _ in self.fresh) >= self.keep:
            self._push(_folded(self.fresh), 0)
            self.fresh = []

    def _push(self, points: tuple[np.ndarray, np.ndarray], level: int) -> None:
        while level < len(self.levels) and self.levels[level] is not None:
            v, w = _folded([self.levels[level], points])
            self.levels[level] = None
            cum = np.cumsum(w)
            step = -(-int(cum[-1]) // self.keep)
            last = np.r_[np.flatnonzero(np.diff((cum - 1) // step)), len(cum) - 1]
            if len(last) < len(v):
                v, w = v[last], np.diff(np.r_[0, cum[last]])
                self.slack += int(w.max()) - 1
            points, level = (v, w), level + 1
        self.levels += [None] * (level + 1 - len(self.levels))
        self.levels[level] = points

    def points(self) -> int:
        """Points and buffered elements held."""
        return self.held + sum(len(v) for v, _ in [*self.fresh, *filter(None, self.levels)])

    def fences(self, fractions: list[Fraction]) -> list[tuple]:
        """num, den, alpha, lo, hi, n; the rest of the buffer is a short run."""
        if self.held:
            self._close(np.concatenate(self.buffer))
            self.buffer, self.held = [], 0
        lists = [*self.fresh, *filter(None, self.levels)]
        if not lists:
            return []
        distinct, weights = _folded(lists)
        cum = np.cumsum(weights)
        before = cum - weights
        n = int(cum[-1])
        out = []
        for f in fractions:
            alpha = f.rank(n)
            low = np.searchsorted(before, alpha - self.slack - 1, side="right") - 1
            out.append((f.num, f.den, alpha, float(distinct[low]) if low >= 0 else self.least, float(distinct[np.searchsorted(cum, alpha)]), n))
        return out


def _folded(lists: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in order and their weights."""
    v, w = (np.concatenate(x) for x in zip(*lists, strict=True))
    distinct, place = np.unique(v, return_inverse=True)
    return distinct, np.bincount(place, weights=w).astype(np.int64)


def windowed_fences(stream: DataFrame, ts: str, value: str, window: str, lateness: str, fractions: list[Fraction], run_rows: int = 500, stride: int = 10, keep: int = KEEP) -> DataFrame:
    """window_start, num, den, alpha, lo, hi, n of event-time windows, emitted when the watermark passes their end.

    Later rows are dropped by the watermark; late_rows counts them.  A window's state is a run's buffer and at
    most `keep` points on each of a few levels, whatever its rows.  Timestamps without a zone are cast, as
    watermarks need them with one; the session's zone should be UTC.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        columns = ["window_start", "num", "den", "alpha", "lo", "hi", "n"]
        held = pickle.loads(state.get[0]) if state.exists else WindowSamples(run_rows, stride, keep)
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame([(key[0], *row) for row in held.fences(fractions)], columns=columns)
            return
        for frame in frames:
            held.add(frame["v"].to_numpy(dtype=np.float64))
        state.update((pickle.dumps(held),))
        state.setTimeoutTimestamp(int(pd.Timestamp(key[1]).timestamp() * 1000))

    timed = stream.select(F.col(ts).cast("timestamp").alias("ts"), F.col(value).cast("double").alias("v")).where("v is not null").withWatermark("ts", lateness)
    placed = timed.withColumn("w", F.window("ts", window)).select("ts", "v", F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"))
    return placed.groupBy("window_start", "window_end").applyInPandasWithState(
        step, "window_start timestamp, num int, den int, alpha long, lo double, hi double, n long", "held binary", "append", GroupStateTimeout.EventTimeTimeout
    )
