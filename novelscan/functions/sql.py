"""SQL surface: a table function for the scan, a column function for distances."""

from __future__ import annotations

from array import array

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from ..operators.scan import ScanOptions, scan_values
from .znorm import estimate_window


class LeftDiscordTable:
    """SELECT * FROM left_discord_scan(TABLE(t) PARTITION BY series_id ORDER BY (pos), m, split); t has series_id, pos, value."""

    @staticmethod
    def analyze(rows: AnalyzeArgument, m: AnalyzeArgument, split: AnalyzeArgument) -> AnalyzeResult:
        if not rows.isTable:
            raise ValueError("the first argument is a table with series_id, pos and value")
        fields = [("series_id", T.StringType()), ("pos", T.LongType()), ("approx_score", T.DoubleType()), ("status", T.StringType()), ("nn_pos", T.LongType())]
        return AnalyzeResult(T.StructType([T.StructField(n, t) for n, t in fields]))

    def __init__(self):
        self.values = array("d")  # eight bytes a point
        self.key = self.m = self.split = None

    def eval(self, row, m, split):
        self.key, self.m, self.split = row["series_id"], m, split
        self.values.append(float("nan") if row["value"] is None else row["value"])

    def terminate(self):
        if self.key is None:
            return
        got, _ = scan_values(np.frombuffer(self.values)[None], ScanOptions(m=self.m, split=self.split))
        for p, s, status, near in zip(got["pos"].tolist(), got["score"].tolist(), got["status"].tolist(), got["near"].tolist()):
            yield self.key, p + 1, s, status, near + 1 if near >= 0 else None


def znorm_distance_udf():
    """Column function of two arrays, whole Arrow batches at once; rows of one length together."""
    def f(a: pa.Array, b: pa.Array) -> pa.Array:
        size_a, size_b = (pc.fill_null(pc.list_value_length(x), -1).to_numpy(zero_copy_only=False) for x in (a, b))
        out = np.full(len(a), np.nan)
        for m in np.unique(size_a[(size_a == size_b) & (size_a > 0)]).tolist():
            at = np.flatnonzero((size_a == m) & (size_b == m))
            x, y = (np.asarray(c.take(pa.array(at)).flatten().to_numpy(zero_copy_only=False), dtype=float).reshape(-1, m) for c in (a, b))
            with np.errstate(invalid="ignore", divide="ignore"):
                x, y = ((v - v.mean(1, keepdims=True)) / v.std(1, keepdims=True) for v in (x, y))
                d = np.sqrt(((x - y) ** 2).sum(1))
            out[at] = np.where(np.isfinite(d), d, np.nan)
        return pa.array(out)

    f.__annotations__ = {"a": pa.Array, "b": pa.Array, "return": pa.Array}
    return F.arrow_udf(f, "double")


def estimate_window_udf():
    """Aggregate over a column of values in order."""
    def f(v: pd.Series) -> int:
        return estimate_window(v.to_numpy())[0]

    return F.pandas_udf(f, "long")


def znorm_distance_sql(a: Column, b: Column) -> Column:
    """The same distance in built-in functions, null where a window is flat."""
    def stats(x):
        mean = F.aggregate(x, F.lit(0.0), lambda s, v: s + v) / F.size(x)
        return mean

    def normal(x):
        mu = stats(x)
        sd = F.sqrt(F.aggregate(x, F.lit(0.0), lambda s, v: s + (v - mu) * (v - mu)) / F.size(x))
        return F.transform(x, lambda v: (v - mu) / F.nullif(sd, F.lit(0.0)))

    return F.sqrt(F.aggregate(F.zip_with(normal(a), normal(b), lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v))


def register(spark: SparkSession) -> None:
    spark.udtf.register("left_discord_scan", F.udtf(LeftDiscordTable))
    spark.udf.register("znorm_distance", znorm_distance_udf())
    spark.udf.register("estimate_window", estimate_window_udf())
