"""Shared folders and written cut points."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_folders: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """This application's folder in the one that driver and executors share, the session's spark.checkpoint.dir.

    It is deleted when the application ends. Where the setting names none, a local run gets a
    temporary folder; a cluster is refused, as its executors could not read it.
    """
    app = spark.sparkContext.applicationId
    if app not in _folders:
        found = spark.conf.get("spark.checkpoint.dir", "")
        if not found:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
            found = tempfile.mkdtemp(prefix="novelscan-")
        _folders[app] = f"{found.rstrip('/')}/novelscan-{app}"
        path = spark._jvm.org.apache.hadoop.fs.Path(_folders[app])
        fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
        fs.mkdirs(path)
        fs.deleteOnExit(path)
    return _folders[app]


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: lineage ends there and survives lost executors."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def release(*cuts: DataFrame) -> None:
    """Deletes what ``cut`` has written, once nothing reads it any more. Other DataFrames are left alone."""
    for df in cuts:
        path = getattr(df, "_written_at", None)
        if path:
            spark = df.sparkSession
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def tidy(spark: SparkSession) -> None:
    """Lets the driver drop the plans and broadcasts of what has ended; Python's handles keep them otherwise, and the heap only grows."""
    gc.collect()
    spark._jvm.System.gc()


def local_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)
