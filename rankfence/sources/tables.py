"""Readers and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Formats that `load` and `save` know.
FORMATS = ("parquet", "csv", "json", "orc", "text")


def load(spark: SparkSession, directory: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table of a data directory, through Spark's reader, so any store that Spark reads will do."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    defaults = {"header": True, "inferSchema": True} if fmt == "csv" else {}
    return spark.read.format(fmt).options(**(defaults | options)).load(f"{directory}/{name}.{fmt}")


def save(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "overwrite", **options) -> None:
    """Write a table; `noop` runs the whole plan and writes nothing, for benchmarks."""
    if fmt not in (*FORMATS, "noop"):
        raise ValueError(f"unknown format {fmt}")
    defaults = {"header": True} if fmt == "csv" else {}
    writer = df.write.format(fmt).mode(mode).options(**(defaults | options))
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.save() if fmt == "noop" else writer.save(path)


def stream_of(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    """A Parquet folder as a stream of files."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)
