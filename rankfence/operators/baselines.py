"""The rivals: grids, samples, markers, exact methods of several passes, and the engine's own functions.

Sources describe most of them in a sentence; the rules below are ours where nothing more is said.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankfence.functions.ranks import Fraction
from rankfence.operators.ir import prefix_weights


#: Rounds of narrowing after which the method gives up; each should cut the interval to a share of it.
MOST_ROUNDS = 64


def _estimates(spark, found: list[tuple[Fraction, int, float]]) -> DataFrame:
    return spark.createDataFrame([(f.num, f.den, a, None if e is None else float(e)) for f, a, e in found], "num int, den int, alpha long, estimate double")


# --- grids ------------------------------------------------------------------------------------


class AdaptiveGrid:
    """At most k cells with counts; the fullest is halved, the lightest neighbours are joined, the ends widen."""

    def __init__(self, k: int) -> None:
        self.k = k
        self.edges: list[float] = []
        self.counts: list[float] = []
        self.seen = 0

    def add(self, values: np.ndarray) -> None:
        """Count a batch; its rows are placed in the cells as they were before the batch."""
        values = values[~np.isnan(values)]
        if not len(values):
            return
        if not self.edges:
            start = np.unique(values[: self.k])
            self.edges = list(np.linspace(start[0], start[-1] if start[-1] > start[0] else start[0] + 1, max(2, self.k // 2 + 1)))
            self.counts = [0.0] * (len(self.edges) - 1)
        self.edges[0], self.edges[-1] = min(self.edges[0], float(values.min())), max(self.edges[-1], float(values.max()))
        cell = np.clip(np.searchsorted(self.edges, values, side="right") - 1, 0, len(self.counts) - 1)
        self.counts = list(np.asarray(self.counts) + np.bincount(cell, minlength=len(self.counts)))
        self.seen += len(values)
        self.adjust()

    def adjust(self) -> None:
        for _ in range(4 * self.k):
            full = int(np.argmax(self.counts))
            if self.counts[full] <= 2 * self.seen / self.k or self.edges[full + 1] - self.edges[full] <= 1e-12 * max(1.0, abs(self.edges[full])):
                break
            middle, half = (self.edges[full] + self.edges[full + 1]) / 2, self.counts[full] / 2
            self.edges.insert(full + 1, middle)
            self.counts[full : full + 1] = [half, half]
            if len(self.counts) > self.k:
                self.join()

    def join(self) -> None:
        pairs = np.asarray(self.counts[:-1]) + np.asarray(self.counts[1:])
        light = int(np.argmin(pairs))
        self.counts[light : light + 2] = [float(pairs[light])]
        del self.edges[light + 1]

    def absorb(self, edges: list[float], counts: list[float]) -> None:
        """Add another grid: both are cut at the union of their ends, counts shared by width, then joined down to k."""
        if not self.edges:
            self.edges, self.counts = list(edges), list(counts)
        else:
            ends = np.union1d(self.edges, edges)
            total = np.interp(ends, self.edges, np.r_[0, np.cumsum(self.counts)]) + np.interp(ends, edges, np.r_[0, np.cumsum(counts)])
            self.edges, self.counts = list(ends), list(np.diff(total))
        self.seen = float(np.sum(self.counts))
        while len(self.counts) > self.k:
            self.join()

    def at(self, alpha: float) -> float | None:
        """The value where the running count reaches alpha, linear inside a cell."""
        if not self.edges:
            return None
        return float(np.interp(alpha, np.r_[0, np.cumsum(self.counts)], self.edges))


def adaptive_grid(df: DataFrame, value: str, k: int, fractions: list[Fraction]) -> DataFrame:
    """num, den, alpha, estimate of the one-pass grid; every task sends one grid of k cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grid = AdaptiveGrid(k)
        for batch in batches:
            values = batch.column(0).drop_null().to_numpy(zero_copy_only=False).astype(np.float64)
            for a in range(0, len(values), max(64, k)):
                grid.add(values[a : a + max(64, k)])
        if grid.edges:
            yield pa.RecordBatch.from_pydict({"edges": [grid.edges], "counts": [[float(c) for c in grid.counts]]})

    combined = AdaptiveGrid(k)
    grids = df.select(F.col(value).cast("double").alias("v")).mapInArrow(run, "edges array<double>, counts array<double>")
    for row in grids.toLocalIterator():
        combined.absorb(row["edges"], row["counts"])
    n = round(combined.seen)
    return _estimates(df.sparkSession, [(f, f.rank(n), combined.at(f.rank(n))) for f in fractions] if n else [])


def fixed_grid(df: DataFrame, value: str, k: int, fractions: list[Fraction], low: float | None = None, high: float | None = None) -> DataFrame:
    """num, den, alpha, estimate of k equal cells over a given range, or over the range found by a pass before."""
    v = F.col(value).cast("double")
    if low is None or high is None:
        row = df.agg(F.min(v), F.max(v)).first()
        low, high = row[0], row[1]
    if low is None:
        return _estimates(df.sparkSession, [])
    width = (high - low) / k or 1.0
    cell = F.least(F.greatest(F.floor((v - F.lit(low)) / F.lit(width)), F.lit(0)), F.lit(k - 1))
    counted = df.where(v.isNotNull()).groupBy(cell.cast("long").alias("cell")).agg(F.count(F.lit(1)).alias("cnt"))
    cum = counted.withColumn("cum", F.sum("cnt").over(Window.orderBy("cell")))  # at most k rows
    n = counted.agg(F.sum("cnt")).first()[0]
    wanted = df.sparkSession.createDataFrame([(f.num, f.den, f.rank(n)) for f in fractions], "num int, den int, alpha long")
    hit = cum.crossJoin(F.broadcast(wanted)).where("alpha > cum - cnt and alpha <= cum")
    return hit.select("num", "den", "alpha", (F.lit(low) + (F.col("cell") + (F.col("alpha") - (F.col("cum") - F.col("cnt"))) / F.col("cnt")) * F.lit(width)).alias("estimate"))


# --- samples and markers ----------------------------------------------------------------------


def random_sample(df: DataFrame, value: str, key: str, size: int, seed: int, fractions: list[Fraction]) -> DataFrame:
    """num, den, estimate: the rows with the `size` smallest seeded digests of their key are the sample; its ranks are read off.

    The choice depends on keys only, so reruns and other layouts draw the same sample.
    """
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")))
    drawn = df.where(F.col(value).isNotNull()).select(F.col(value).alias("v"), digest.alias("digest")).orderBy("digest").limit(size)
    ranked = drawn.withColumn("rk", F.row_number().over(Window.orderBy("v"))).withColumn("size", F.count(F.lit(1)).over(Window.partitionBy()))
    wanted = df.sparkSession.createDataFrame([(f.num, f.den) for f in fractions], "num int, den int")
    return ranked.crossJoin(F.broadcast(wanted)).where("rk = least(greatest((num * size + den - 1) div den, 1), size)").select("num", "den", F.col("v").alias("estimate"))


class Markers:
    """Five markers around one fraction, moved by at most one place a row and adjusted by a parabola through neighbours."""

    def __init__(self, p: float) -> None:
        self.p, self.first = p, []
        self.heights, self.places = [], [0.0, 1.0, 2.0, 3.0, 4.0]
        self.wanted, self.steps = [0.0, 2 * p, 4 * p, 2 + 2 * p, 4.0], [0.0, p / 2, p, (1 + p) / 2, 1.0]

    def add(self, x: float) -> None:
        if len(self.first) < 5:
            self.first.append(x)
            if len(self.first) == 5:
                self.heights = sorted(self.first)
            return
        h, n = self.heights, self.places
        h[0], h[4] = min(h[0], x), max(h[4], x)
        cell = next((i for i in range(3) if x < h[i + 1]), 3)
        for i in range(cell + 1, 5):
            n[i] += 1
        self.wanted = [a + b for a, b in zip(self.wanted, self.steps, strict=True)]
        for i in (1, 2, 3):
            off = self.wanted[i] - n[i]
            if (off >= 1 and n[i + 1] - n[i] > 1) or (off <= -1 and n[i - 1] - n[i] < -1):
                d = 1 if off > 0 else -1
                rise = (n[i] - n[i - 1] + d) * (h[i + 1] - h[i]) / (n[i + 1] - n[i]) + (n[i + 1] - n[i] - d) * (h[i] - h[i - 1]) / (n[i] - n[i - 1])
                guess = h[i] + d / (n[i + 1] - n[i - 1]) * rise
                h[i] = guess if h[i - 1] < guess < h[i + 1] else h[i] + d * (h[i + d] - h[i]) / (n[i + d] - n[i])
                n[i] += d

    def value(self) -> float | None:
        if self.heights:
            return self.heights[2]
        ordered = sorted(self.first)
        return ordered[min(len(ordered) - 1, int(self.p * len(ordered)))] if ordered else None


def marker_quantiles(df: DataFrame, value: str, fractions: list[Fraction], order: str | None = None) -> DataFrame:
    """num, den, alpha, estimate of constant-memory markers.

    Every task keeps its own markers; their weighted median is taken, which is a heuristic.  With `order` the
    rows first go to one task in that order, the sequential method itself.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [Markers(f.num / f.den) for f in fractions]
        seen = 0
        for batch in batches:
            for x in batch.column(0).drop_null().to_pylist():
                seen += 1
                for m in held:
                    m.add(x)
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array(range(len(held)), pa.int32()), pa.array([seen] * len(held), pa.int64()), pa.array([m.value() for m in held], pa.float64())], names=["i", "seen", "estimate"])

    narrow = df.select(F.col(value).cast("double").alias("v"), *([F.col(order).alias("o")] if order else []))
    if order:
        narrow = narrow.coalesce(1).sortWithinPartitions("o").select("v")
    rows = narrow.mapInArrow(run, "i int, seen long, estimate double").collect()  # one row a task and fraction
    out = []
    for i, f in enumerate(fractions):
        own = sorted((r["estimate"], r["seen"]) for r in rows if r["i"] == i)
        n = sum(s for _, s in own)
        reach = 0
        for estimate, seen in own:
            reach += seen
            if 2 * reach >= n:
                out.append((f, f.rank(n), estimate))
                break
    return _estimates(df.sparkSession, out)


# --- exact ------------------------------------------------------------------------------------


def partition_select(df: DataFrame, value: str, fractions: list[Fraction]) -> DataFrame:
    """num, den, alpha, value, passes: recursive partitioning about medians, all fractions in step.

    A pass counts the rows below, on and above each open interval's pivot; the next pivot is an approximate
    median of the side that holds the rank.
    """
    v = F.col(value)
    rows = df.where(v.isNotNull()).select(v.alias("v"))
    n = rows.count()
    state = {f: {"lo": None, "hi": None, "below": 0, "size": n, "value": None} for f in fractions} if n else {}
    passes = 0
    while any(s["value"] is None for s in state.values()):
        open_ = [f for f, s in state.items() if s["value"] is None]
        inside = [(F.col("v") > F.lit(s["lo"]) if s["lo"] is not None else F.lit(True)) & (F.col("v") < F.lit(s["hi"]) if s["hi"] is not None else F.lit(True)) for s in (state[f] for f in open_)]
        pivots = rows.agg(*[F.percentile_approx(F.when(c, F.col("v")), 0.5, 100).alias(f"p{i}") for i, c in enumerate(inside)]).first()
        counts = rows.agg(*[x for i, c in enumerate(inside) for x in (F.count(F.when(c & (F.col("v") < F.lit(pivots[i])), 1)).alias(f"b{i}"), F.count(F.when(c & (F.col("v") == F.lit(pivots[i])), 1)).alias(f"e{i}"))]).first()
        passes += 2
        for i, f in enumerate(open_):
            s, below, equal = state[f], counts[f"b{i}"], counts[f"e{i}"]
            k = f.rank(n) - s["below"]
            if k <= below:
                s["hi"] = pivots[i]
            elif k <= below + equal:
                s["value"] = pivots[i]
            else:
                s["lo"], s["below"] = pivots[i], s["below"] + below + equal
    kind = df.schema[value].dataType.simpleString()
    return df.sparkSession.createDataFrame([(f.num, f.den, f.rank(n), s["value"], passes) for f, s in state.items()], f"num int, den int, alpha long, value {kind}, passes int")


def full_memory_quantile(df: DataFrame, value: str, fractions: list[Fraction]) -> DataFrame:
    """num, den, alpha, value: every distinct value held, with running counts."""
    counted = df.where(F.col(value).isNotNull()).groupBy(F.col(value).alias("v")).agg(F.count(F.lit(1)).alias("cnt"))
    summed = prefix_weights(counted, ["v"], {"cnt": "cum"})
    n = summed.agg(F.max("cum")).first()[0] or 0
    wanted = df.sparkSession.createDataFrame([(f.num, f.den, f.rank(n)) for f in fractions] if n else [], "num int, den int, alpha long")
    return summed.crossJoin(F.broadcast(wanted)).where("alpha > cum - cnt and alpha <= cum").select("num", "den", "alpha", F.col("v").alias("value"))


def narrowing_select(df: DataFrame, value: str, fraction: Fraction, memory_rows: int, key: str, seed: int = 1) -> DataFrame:
    """num, den, alpha, value, passes: each pass samples the open interval within the memory and narrows it, then the rest is held and sorted."""
    rows = df.where(F.col(value).isNotNull()).select(F.col(value).alias("v"), F.col(key).alias("k"))
    n = rows.count()
    kind = df.schema[value].dataType.simpleString()
    schema = f"num int, den int, alpha long, value {kind}, passes int"
    if not n:
        return df.sparkSession.createDataFrame([], schema)
    alpha, low, high, passes = fraction.rank(n), None, None, 1
    for _ in range(MOST_ROUNDS):
        part = rows
        if low is not None:
            part = part.where(F.col("v") >= F.lit(low))
        if high is not None:
            part = part.where(F.col("v") <= F.lit(high))
        below = rows.where(F.col("v") < F.lit(low)).count() if low is not None else 0
        size, least, most = part.agg(F.count(F.lit(1)), F.min("v"), F.max("v")).first()
        passes += 1
        if size <= memory_rows or least == most:
            ordered = [least] if least == most else sorted(r["v"] for r in part.select("v").collect())
            found = least if least == most else ordered[alpha - below - 1]
            return df.sparkSession.createDataFrame([(fraction.num, fraction.den, alpha, found, passes)], schema)
        drawn = sorted(r["v"] for r in part.orderBy(F.xxhash64("k", F.lit(seed + passes)), "v").limit(memory_rows).select("v").collect())
        place = (alpha - below) * len(drawn) / size
        slack = 3 * (len(drawn) ** 0.5) + 1
        new_low, new_high = drawn[max(0, int(place - slack))], drawn[min(len(drawn) - 1, int(place + slack))]
        passes += 1
        upto = part.agg(F.count(F.when(F.col("v") < F.lit(new_low), 1)).alias("lt"), F.count(F.when(F.col("v") <= F.lit(new_high), 1)).alias("le")).first()
        if alpha <= below + upto["lt"]:
            high = new_low
        elif alpha > below + upto["le"]:
            low = new_high
        elif (new_low, new_high) == (low, high):
            low = high = sorted(drawn)[min(len(drawn) - 1, max(0, int(place)))]
            middle = part.agg(F.count(F.when(F.col("v") < F.lit(low), 1)).alias("lt"), F.count(F.when(F.col("v") <= F.lit(low), 1)).alias("le")).first()
            if alpha <= below + middle["lt"]:
                low, high = new_low, part.where(F.col("v") < F.lit(low)).agg(F.max("v")).first()[0]
            elif alpha > below + middle["le"]:
                low, high = part.where(F.col("v") > F.lit(low)).agg(F.min("v")).first()[0], new_high
        else:
            low, high = new_low, new_high
    raise RuntimeError(f"the interval still holds more than {memory_rows} rows after {MOST_ROUNDS} rounds")


def native_quantiles(df: DataFrame, value: str, fractions: list[Fraction], kind: str = "disc", accuracy: int = 10000) -> DataFrame:
    """num, den, value from the engine's own functions: disc (exact), approx, or kll (a sketch of doubles)."""
    shares = [f.num / f.den for f in fractions]
    v = F.col(value)
    if kind == "disc":
        cells = [F.expr(f"percentile_disc({s!r}D) within group (order by `{value}`)") for s in shares]
    elif kind == "approx":
        cells = [F.percentile_approx(v, s, accuracy) for s in shares]
    elif kind == "kll":
        sketch = df.agg(F.expr(f"kll_sketch_agg_double(cast(`{value}` as double))").alias("sketch"))
        cells = [F.expr(f"kll_sketch_get_quantile_double(sketch, {s!r}D)") for s in shares]
        df = sketch
    else:
        raise ValueError(f"unknown kind {kind}")
    named = [c.alias(f"q{i}") for i, c in enumerate(cells)]
    found = df.select(*named) if kind == "kll" else df.agg(*named)
    entries = F.array(*[F.struct(F.lit(f.num).alias("num"), F.lit(f.den).alias("den"), F.col(f"q{i}").alias("value")) for i, f in enumerate(fractions)])
    return found.select(F.explode(entries).alias("e")).select("e.*")
