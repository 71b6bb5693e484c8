"""Session-level helpers that never change settings fixed at start."""

from __future__ import annotations

import os
import shutil
import tempfile
import uuid
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

ROOT = Path(__file__).resolve().parents[2]


def ship(spark: SparkSession) -> None:
    """Send this package to the workers, once a session, unless they find it by their own path."""
    context = spark.sparkContext
    found = [os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)]
    if getattr(context, "_edgeworks_shipped", False) or str(ROOT) in map(os.path.realpath, filter(None, found)):
        return
    folder = tempfile.mkdtemp(prefix="edgeworks-ship-")
    context.addPyFile(shutil.make_archive(f"{folder}/edgeworks", "zip", ROOT, "edgeworks"))
    context._edgeworks_shipped = True


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a folder of this machine only on a local master that names none (tests)."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext
    current = context._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return configured or current.get()
    if not configured and not context.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    folder = configured or tempfile.mkdtemp(prefix="edgeworks-")
    context.setCheckpointDir(folder)
    return folder


def fresh_dir(spark: SparkSession, name: str) -> str:
    """A path under the shared folder that nothing else uses."""
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def reliable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a checkpoint in the shared folder; survives lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def read_stored(spark: SparkSession, schema: StructType, *paths: str) -> DataFrame:
    """One scan over tables that ``write_stored`` wrote, however many there are."""
    return spark.read.schema(schema).parquet(*paths)


def write_stored(df: DataFrame, *by: str) -> str:
    """Write a table in the shared folder, in one directory for each value of ``by``; returns its path."""
    path = fresh_dir(df.sparkSession, "table")
    (df.write.partitionBy(*by) if by else df.write).parquet(path)
    return path


def stored(df: DataFrame, *by: str) -> DataFrame:
    """Cut the lineage with a Parquet table in the shared folder: columns are pruned and filters pushed when it is read."""
    return read_stored(df.sparkSession, df.schema, write_stored(df, *by))


def discard(spark: SparkSession, *paths: str) -> None:
    """Delete tables that ``write_stored`` wrote and nothing reads any more."""
    jvm = spark._jvm
    for path in paths:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def small_batches(spark: SparkSession, rows: int):
    """Python workers get batches of at most ``rows`` rows; for jobs that end inside and whose rows are long."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """One of the given Parquet tables, pruned to ``columns`` if any are named."""
    ship(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df
