"""Choice of plan by length: short series by key, each long one by chunks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import chunked, discords


def records(df: DataFrame, m: int, split: int = 1, *, most_points: int = discords.LONG_POINTS, block_lags: int = 24, lag: int | None = None,
            chunk_len: int = chunked.CHUNK) -> DataFrame:
    """Running left-discord records of every series: (series_id, pos, score, nn_pos).

    Lengths are counted first. Series up to most_points run together, one task each; longer ones
    one after the other, each spread over the cluster. Their number is bounded by the data's size
    over most_points. No rows but records are made for the long ones.
    """
    df = discords.one_series(df)
    long = [r.series_id for r in df.groupBy("series_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most_points).collect()]
    short = df.where(~F.col("series_id").isin(long)) if long else df
    found = discords.discord_records(discords.left_discords(short, m, split, block_lags=block_lags, lag=lag, long_points=None)).select(
        "series_id", "pos", F.col("approx_score").alias("score"), "nn_pos")
    for name in long:
        found = found.unionByName(chunked.chunked_records(df.where(F.col("series_id") == name), m, split, lags=block_lags, lag=lag, chunk_len=chunk_len, series_id=name))
    return found
