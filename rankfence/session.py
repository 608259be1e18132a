"""Session helpers: shipping this package to the executors, partition counts."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def ship_package(spark: SparkSession) -> None:
    """Send the package's source to the executors, once for each context, so that workers can import it anywhere."""
    context = spark.sparkContext
    if getattr(context, "_rankfence_shipped", False):
        return
    root = Path(__file__).resolve().parent
    archive = Path(tempfile.mkdtemp(prefix="rankfence-")) / "rankfence_package.zip"
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as target:
        for path in sorted(root.rglob("*.py")):
            target.write(path, f"rankfence/{path.relative_to(root)}")
    context.addPyFile(str(archive))
    context._rankfence_shipped = True


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; a temporary one is set only where the session has none (tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="rankfence-checkpoint-"))
    return context.getCheckpointDir()


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write a step as Parquet in the shared folder and read it back.

    The lineage is cut with files that every executor sees, so a lost executor costs a re-read; a Python
    sampling stage is not run twice.  The files go when the table is released, or when the session ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/rankfence/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(target)
    table = spark.read.schema(df.schema).parquet(path)
    table._materialised = path
    return table


def release(*tables: DataFrame) -> None:
    """Delete the files of materialised tables that nothing will read again: all that was made of them is written."""
    for path in {t._materialised for t in tables if getattr(t, "_materialised", None)}:
        spark = tables[0].sparkSession
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
