"""Reading and writing series and profiles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .series import from_arrays

SERIES = "series_id string, pos long, value double"


def read_series(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = SERIES, **options) -> DataFrame:
    """Long-form points from Parquet, ORC, CSV or JSON, with a given schema: nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def read_array_series(spark: SparkSession, path: str, fmt: str = "parquet", order: str = "k") -> DataFrame:
    """Points from rows of arrays (series_id, order, values)."""
    return from_arrays(spark.read.format(fmt).load(path), order)


def write_profile(profile: DataFrame, path: str, *, chunk_len: int = 1 << 22, only: str | None = "exact", mode: str = "errorifexists") -> None:
    """Profile rows by series and chunk, so that readers prune; only rows of one status unless only is None."""
    rows = profile if only is None else profile.where(F.col("status") == only)
    rows = rows.withColumn("chunk", F.floor((F.col("pos") - 1) / chunk_len))
    rows.repartition("series_id", "chunk").sortWithinPartitions("pos").write.mode(mode).partitionBy("series_id", "chunk").parquet(path)


def chunk_statistics(profile: DataFrame, chunk_len: int = 1 << 22) -> DataFrame:
    """Positions and score range of each chunk of a profile."""
    c = F.floor((F.col("pos") - 1) / chunk_len)
    return profile.groupBy("series_id", c.alias("chunk")).agg(
        F.min("pos").alias("first"), F.max("pos").alias("last"), F.min("approx_score").alias("least"), F.max("approx_score").alias("most"), F.count(F.lit(1)).alias("n"))
