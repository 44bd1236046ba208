"""Reference batches: rescaled and reduced sets of legal patterns."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.znorm import Windows
from .discords import dense_values, one_series


def rescale_patterns(reference: DataFrame, factors: list[float]) -> DataFrame:
    """The patterns and copies stretched by each factor, by linear interpolation."""
    sized = reference.withColumn("_n", F.count(F.lit(1)).over(Window.partitionBy("pattern_id")))
    ids = reference.agg(F.max("pattern_id")).first()[0] or 0
    out = reference.select("pattern_id", "pos", "value")
    for k, f in enumerate(factors, 1):
        sizes = sized.select("pattern_id", "_n").distinct().withColumn("_m", F.greatest(F.round(F.col("_n") * F.lit(f)).cast("long"), F.lit(2)))
        grid = sizes.select("pattern_id", "_n", "_m", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_m"))).alias("pos")).withColumn(
            "_x", 1 + (F.col("pos") - 1) * (F.col("_n") - 1) / (F.col("_m") - 1))
        lo = F.least(F.floor("_x"), F.col("_n") - 1)
        at = grid.withColumn("_lo", lo)
        a, b = reference.select("pattern_id", F.col("pos").alias("_lo"), F.col("value").alias("_a")), reference.select("pattern_id", (F.col("pos") - 1).alias("_lo"), F.col("value").alias("_b"))
        value = F.col("_a") + (F.col("_b") - F.col("_a")) * (F.col("_x") - F.col("_lo"))
        out = out.unionByName(at.join(a, ["pattern_id", "_lo"]).join(b, ["pattern_id", "_lo"]).select((F.col("pattern_id") + k * (ids + 1)).alias("pattern_id"), "pos", value.alias("value")))
    return out


def check_cycles(reference: DataFrame, period: int, least: int = 2) -> DataFrame:
    """Patterns with fewer than ``least`` whole cycles."""
    return reference.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") < least * period)


def reduce_reference(df: DataFrame, m: int, size: int, stop: int | None = None) -> DataFrame:
    """At most ``size`` windows that cover the training part: each next one is the farthest from those chosen."""
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))
    df = df.where(F.col("pos") < stop) if stop else df

    def run(table: pa.Table) -> pa.Table:
        values = dense_values(table, ["value"])
        w, rows = Windows(values, m), []
        cover = np.where(w.usable, np.inf, -np.inf)
        at = int(np.flatnonzero(w.usable)[0]) if w.usable.any() else -1
        while at >= 0 and len(rows) < size:
            rows.append((at + 1, float(cover[at])))
            cover = np.minimum(cover, np.where(w.usable, w.distances(w.query(at), 0, w.n), -np.inf))
            at = int(cover.argmax())
            if cover[at] <= 1e-9:
                break
        left = float(max(cover.max(initial=0.0), 0.0))
        pattern = np.repeat(np.arange(len(rows)), m)
        points = np.concatenate([values[0, p - 1 : p - 1 + m] for p, _ in rows]) if rows else np.zeros(0)
        n = len(points)
        return pa.table({
            "series_id": pa.array([table.column("series_id")[0].as_py()] * n, pa.string()), "pattern_id": pa.array(pattern, pa.int64()),
            "pos": np.tile(np.arange(1, m + 1), len(rows)).astype(np.int64), "value": points,
            "from_pos": pa.array(np.repeat([p for p, _ in rows], m).astype(np.int64)), "radius_left": np.full(n, left)})

    return df.groupBy("series_id").applyInArrow(run, "series_id string, pattern_id long, pos long, value double, from_pos long, radius_left double")
