"""Exact top-k search by inner product with vector-approximation files.

Every block of vectors is quantised to the cells of a grid whose marks are fixed per dimension and block; the
cells, a byte a component, are written as the approximation file.  A block of queries, broadcast and of bounded
size, scans the file: the cells give an upper and a lower bound of every score, and what is under the k-th best
lower bound is dropped in the task, without a shuffle and without the exact vectors.  Exact vectors are then
read in the order of their bounds: a first stretch of each query, and after that only those whose bound is
not under the k-th exact score found, so the k-th result is certain.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rankfence.llm.common import materialise, release

#: Queries that are broadcast at a time, about; a block of the file is an Arrow batch.
QUERY_BLOCK = 1 << 12
#: Cells per dimension: as many as a byte tells apart, since wide cells leave most of a table open.
CELLS = 256
#: Vectors read first for each query, in multiples of k.
FIRST_READ = 4
#: Candidates that a task holds before it drops those that are no longer open.
HELD = 1 << 20


def integer_vectors(table: DataFrame, scale: int = 256) -> DataFrame:
    """vec_id, vector (array of long): floor(scale * x) with x as double.

    Vectors that are null, hold null or a non-finite component, or have no id take no part.  A component that
    does not fit 64 bits is an error.
    """
    doubled = F.transform("embedding", lambda x: x.cast("double"))
    usable = F.col("embedding").isNotNull() & F.col("vec_id").isNotNull() & F.forall(doubled, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    too_large = F.raise_error(F.lit("a component does not fit 64 bits")).cast("long")
    whole = lambda x: F.when(F.abs(x) < F.lit(float(1 << 63) / scale), F.floor(x * F.lit(float(scale)))).otherwise(too_large)
    return table.where(F.coalesce(usable, F.lit(False))).select("vec_id", F.transform(doubled, whole).alias("vector"))


class Cells:
    """The cells of a block of vectors of one length, with the marks that bound each cell."""

    def __init__(self, low: np.ndarray, high: np.ndarray, numbers: np.ndarray) -> None:
        self.low, self.high, self.numbers = low, high, numbers

    @classmethod
    def of(cls, vectors: np.ndarray) -> Cells:
        vectors = vectors.astype(np.float64)
        low, high = vectors.min(axis=0), vectors.max(axis=0)
        marks = cls._marks(low, high)
        width = np.where(high > low, high - low, 1.0)
        guess = ((vectors - low) / width * CELLS).astype(np.int64).clip(0, CELLS - 1)
        # Rounding may put a component one cell off; the bounds must hold exactly.
        columns = np.arange(vectors.shape[1])
        guess -= (vectors < marks[guess, columns]) & (guess > 0)
        guess += (vectors > marks[guess + 1, columns]) & (guess < CELLS - 1)
        return cls(low, high, guess.astype(np.uint8))

    @staticmethod
    def _marks(low: np.ndarray, high: np.ndarray) -> np.ndarray:
        marks = low + (high - low) * (np.arange(CELLS + 1) / CELLS)[:, None]
        marks[-1] = high
        return marks

    def bounds(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Upper and lower bounds of the inner products, queries by vectors; the slack covers all rounding."""
        columns, marks = np.arange(self.numbers.shape[1]), self._marks(self.low, self.high)
        below, above = marks[self.numbers, columns], marks[self.numbers.astype(np.int64) + 1, columns]
        plus, minus = np.maximum(queries, 0), np.minimum(queries, 0)
        slack = 1e-9 * (np.abs(queries) @ np.maximum(np.abs(below), np.abs(above)).T) + 1e-6
        return plus @ above.T + minus @ below.T + slack, plus @ below.T + minus @ above.T - slack


_FILE = "dim int, rows array<long>, ids array<long>, low array<double>, high array<double>, cells binary"


def _approximate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(row, vec_id, vector) -> one row of the approximation file for each batch and vector length."""
    names = [x.split()[0] for x in _FILE.split(", ")]
    for batch in batches:
        rows, ids = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        lists = batch.column(2)
        bounds, values = lists.offsets.to_numpy(), lists.values.to_numpy()
        sizes = np.diff(bounds)
        for dim in np.unique(sizes).tolist():
            own = np.flatnonzero(sizes == dim)
            block = Cells.of(values[bounds[own][:, None] + np.arange(dim)].reshape(len(own), dim))
            columns = [pa.array([dim], pa.int32()), *[pa.array([x], pa.list_(pa.int64())) for x in (rows[own], ids[own])], *[pa.array([x], pa.list_(pa.float64())) for x in (block.low, block.high)], pa.array([block.numbers.tobytes()], pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=names)


class _Open:
    """What a task still holds for the queries of a block: candidates that may be among the k best, by their bounds."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int) -> None:
        self.ids, self.vectors, self.k = ids, vectors.astype(np.float64), k
        self.best = np.full((len(ids), k), -np.inf)
        self.parts: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = []
        self.count = 0

    def scan(self, rows: np.ndarray, ids: np.ndarray, cells: Cells) -> None:
        for a in range(0, len(self.ids), 64):
            upper, lower = cells.bounds(self.vectors[a : a + 64])
            own = ids[None, :] == self.ids[a : a + 64, None]
            lower[own] = upper[own] = -np.inf
            top = np.partition(lower, max(0, lower.shape[1] - self.k), axis=1)[:, -self.k :]
            both = np.concatenate([self.best[a : a + 64], top], axis=1)
            self.best[a : a + 64] = np.partition(both, both.shape[1] - self.k, axis=1)[:, -self.k :]
            query, place = np.nonzero((upper >= self.best[a : a + 64].min(axis=1)[:, None]) & ~own)
            self.parts.append((query + a, rows[place], upper[query, place], lower[query, place]))
            self.count += len(query)
        if self.count > HELD:
            self.drop()

    def drop(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        query, rows, upper, lower = (np.concatenate(x) for x in zip(*self.parts, strict=True)) if self.parts else (np.zeros(0, dtype=np.int64),) * 4
        open_ = upper >= self.best.min(axis=1)[query]
        self.parts = [(query[open_], rows[open_], upper[open_], lower[open_])]
        self.count = int(open_.sum())
        return self.parts[0]


def _scan(shared, k: int):
    """Rows of the approximation file -> (query, row, upper, lower) of the candidates that a task cannot rule out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = {dim: (numbers, _Open(ids, vectors, k)) for dim, (numbers, ids, vectors) in shared.value.items()}
        for batch in batches:
            for r in range(batch.num_rows):
                dim = batch.column(0)[r].as_py()
                if dim in held:
                    rows, ids, low, high = (batch.column(c)[r].values.to_numpy() for c in (1, 2, 3, 4))
                    held[dim][1].scan(rows, ids, Cells(low, high, np.frombuffer(batch.column(5)[r].as_py(), dtype=np.uint8).reshape(len(rows), dim)))
        for numbers, open_ in held.values():
            query, rows, upper, lower = open_.drop()
            yield pa.RecordBatch.from_arrays([pa.array(numbers[query], pa.int64()), pa.array(rows, pa.int64()), pa.array(upper, pa.float64()), pa.array(lower, pa.float64())], names=["query", "row", "upper", "lower"])

    return run


def _block(rows: list) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The queries of a block by vector length: their numbers, ids and vectors."""
    out = {}
    for dim in {len(r["vector"]) for r in rows}:
        own = [r for r in rows if len(r["vector"]) == dim]
        out[dim] = (*(np.array([r[c] for r in own], dtype=np.int64) for c in ("query", "vec_id")), np.array([r["vector"] for r in own], dtype=np.int64).reshape(len(own), dim))
    return out


def _inner(x: str, y: str) -> Column:
    """The inner product of two arrays of long, in the JVM; one that might not fit 64 bits is an error."""
    size = F.aggregate(F.zip_with(x, y, lambda a, b: F.abs(a.cast("double") * b.cast("double"))), F.lit(0.0), lambda s, v: s + v)
    fits = F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0).cast("long"), lambda s, v: s + v)
    return F.when(size < F.lit(9.2e18), fits).otherwise(F.raise_error(F.lit("a score does not fit 64 bits")).cast("long"))


def top_k(queries: DataFrame, candidates: DataFrame, k: int = 5, query_block: int = QUERY_BLOCK) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k candidates with the highest inner product for each query.

    Both inputs are (vec_id, vector); a query's own id is no candidate for it, ties go to the smaller vec_id,
    and only vectors of the same length are compared.  Every row of `queries` is a query, every row of
    `candidates` a candidate, also where ids repeat.  The candidates are never repeated for blocks of queries:
    about query_block queries at a time are broadcast, and all blocks' candidates are looked up together.  No
    queries or no candidates: an empty result.  A score that does not fit 64 bits is an error.
    """
    spark = candidates.sparkSession
    number = F.monotonically_increasing_id()
    store = materialise(candidates.select(number.alias("row"), F.col("vec_id").cast("long"), "vector"), "vectors")
    asked = materialise(queries.select(number.alias("query"), F.col("vec_id").cast("long"), "vector"), "queries")
    file = materialise(store.mapInArrow(_approximate, _FILE), "approximation-file")
    blocks = max(1, -(-asked.count() // query_block))
    found = []
    for b in range(blocks):
        rows = asked.where(F.pmod(F.xxhash64("query"), F.lit(blocks).cast("long")) == b).collect()  # query_block rows, about
        shared = spark.sparkContext.broadcast(_block(rows))
        found.append(materialise(file.mapInArrow(_scan(shared, k), "query long, row long, upper double, lower double"), "bounds"))
        shared.unpersist()
    bounds = found[0]
    for part in found[1:]:
        bounds = bounds.unionByName(part)

    of_query = Window.partitionBy("query")
    certain = F.min(F.when(F.col("place") == k, F.col("lower"))).over(of_query)
    placed = bounds.withColumn("place", F.row_number().over(of_query.orderBy(F.col("lower").desc(), "row"))).withColumn("certain", certain)
    open_ = placed.where(F.col("certain").isNull() | (F.col("upper") >= F.col("certain")))
    ordered = open_.withColumn("turn", F.row_number().over(of_query.orderBy(F.col("upper").desc(), "row"))).select("query", "row", "upper", "turn")

    def scored(part: DataFrame) -> DataFrame:
        asking = asked.select("query", F.col("vec_id").alias("query_id"), F.col("vector").alias("wanted"))
        return part.select("query", "row").join(store, "row").join(asking, "query").select("query", "query_id", "vec_id", _inner("wanted", "vector").alias("score"))

    best = of_query.orderBy(F.col("score").desc(), "vec_id")
    first = materialise(scored(ordered.where(F.col("turn") <= FIRST_READ * k)), "first-read")
    reached = first.withColumn("place", F.row_number().over(best)).where(F.col("place") == k).select("query", F.col("score").alias("reached"))
    rest = ordered.where(F.col("turn") > FIRST_READ * k).join(reached, "query").where(F.col("upper") >= F.col("reached"))
    ranked = first.unionByName(scored(rest)).withColumn("rank", F.row_number().over(best))
    release(file)
    return ranked.where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
