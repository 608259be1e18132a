"""Stored samples of batches: new data is sampled and added, old data is never read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankfence.functions.ranks import Fraction
from rankfence.operators.fences import fences, merge_global, quantile_fences
from rankfence.operators.grouped import compact
from rankfence.operators.ir import SAMPLE_COLUMNS, Totals, prefix_weights, totals
from rankfence.session import materialise


class SampleStore:
    """A folder of Parquet tables: `batch_id=N` for the samples of each batch, `summary=N` for what was compacted.

    A summary names the batches that it holds, and the newest whole one counts, so a compaction that is broken
    off at any point leaves the store as it was.
    """

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path

    def _folder(self):
        target = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return target, target.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _numbers(self, kind: str) -> list[int]:
        """Numbers of the whole tables of one kind."""
        target, files = self._folder()
        if not files.exists(target):
            return []
        found = []
        for status in files.listStatus(target):
            name = status.getPath().getName()
            if name.startswith(f"{kind}=") and files.exists(self.spark._jvm.org.apache.hadoop.fs.Path(status.getPath(), "_SUCCESS")):
                found.append(int(name.split("=")[1]))
        return sorted(found)

    def append(self, samples: DataFrame, batch_id: int) -> None:
        """Write the samples of a batch; writing a batch again replaces it, so a replay does no harm."""
        samples.select(*SAMPLE_COLUMNS).write.mode("overwrite").parquet(f"{self.path}/batch_id={int(batch_id)}")

    def _summary(self) -> DataFrame | None:
        """v, w, batches, slack, vmin of the newest summary; the last three are alike in all rows."""
        numbers = self._numbers("summary")
        return self.spark.read.parquet(f"{self.path}/summary={numbers[-1]}") if numbers else None

    def _open_batches(self) -> tuple[list[int], list[int]]:
        """Batches that are in the newest summary, and whole batches that are not."""
        summary = self._summary()
        row = None if summary is None else summary.select("batches").first()
        done = list(row["batches"]) if row else []
        return done, [b for b in self._numbers("batch_id") if b not in done]

    def load(self) -> DataFrame:
        """The samples of the batches that are in no summary, with run numbers that are distinct over the batches."""
        _, batches = self._open_batches()
        if not batches:
            raise ValueError("no samples outside the summary")
        out = None
        for b in batches:
            part = self.spark.read.parquet(f"{self.path}/batch_id={b}").select(F.xxhash64(F.lit(b), "run").alias("run"), *SAMPLE_COLUMNS[1:])
            out = part if out is None else out.unionByName(part)
        return out

    def _merged(self) -> tuple[DataFrame, Totals]:
        """The merged list of everything stored, and its totals."""
        summary = self._summary()
        _, batches = self._open_batches()
        if summary is None:
            kept = materialise(self.load(), "stored")
            return merge_global(kept), totals(kept)
        row = summary.agg(F.sum("w"), F.max("slack"), F.min("vmin"), F.max("v")).first()
        total = Totals(int(row[0] or 0), 1, int(row[1] or 0), row[2], row[3])
        folded = summary.select("v", "w", F.lit(1).cast("long").alias("points"))
        if batches:
            kept = materialise(self.load(), "stored")
            new = totals(kept)
            ends = [x for x in (new.vmin, total.vmin) if x is not None], [x for x in (new.vmax, total.vmax) if x is not None]
            total = Totals(total.n + new.n, total.runs + new.runs, total.slack + new.slack, min(ends[0], default=None), max(ends[1], default=None))
            folded = folded.unionByName(kept.select("v", "w", F.lit(1).cast("long").alias("points")))
        folded = folded.groupBy("v").agg(F.sum("w").alias("w"), F.sum("points").alias("points"))
        return prefix_weights(folded, ["v"], {"w": "cum_w", "points": "cum_points"}).withColumn("cum_before", F.col("cum_w") - F.col("w")), total

    def compact(self, keep: int) -> None:
        """Cut everything stored to about `keep` points, and drop the batches that went into them.

        The slack grows by the largest new weight less one, some rows / keep each time.
        """
        done, batches = self._open_batches()
        if not batches:
            return
        merged, total = self._merged()
        small, cut = compact(merged, total, keep)
        kind = small.schema["v"].dataType
        fields = [T.StructField("batches", T.ArrayType(T.LongType())), T.StructField("slack", T.LongType()), T.StructField("vmin", kind)]
        row = self.spark.createDataFrame([([*done, *batches], cut.slack, cut.vmin)], T.StructType(fields))
        numbers = self._numbers("summary")
        small.select("v", "w").crossJoin(F.broadcast(row)).write.mode("overwrite").parquet(f"{self.path}/summary={(numbers[-1] if numbers else -1) + 1}")
        target, files = self._folder()
        for name in [*(f"batch_id={b}" for b in batches), *(f"summary={s}" for s in numbers)]:
            files.delete(self.spark._jvm.org.apache.hadoop.fs.Path(target, name), True)

    def fences(self, fractions: list[Fraction], tight: bool = False) -> DataFrame:
        """Fences of everything stored; the tight form needs all samples, so it is refused once a summary exists."""
        if self._summary() is None:
            return quantile_fences(self.load(), fractions, tight)
        if tight:
            raise ValueError("a compacted store has no tight fences")
        merged, total = self._merged()
        return fences(merged, total, fractions)
