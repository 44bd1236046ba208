"""Accuracy and cost measures, thresholds, simple rules, matches and window lengths."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.znorm import Windows, estimate_window, pow2_at_least
from ..storage import cut
from .discords import dense_values, left_discords, one_series

RUN_LOG = (
    "method string, stand_in boolean, workload string, n long, seconds double, hz double, kernel_calls long, points_searched long, pruned long, "
    "outcome string, linger_seconds double, train_seconds double, test_seconds double")

# ---- accuracy ---------------------------------------------------------------------------------


def location_hits(predicted: DataFrame, labels: DataFrame, *, slack_floor: int = 100, anchor: str = "interval") -> DataFrame:
    """One row per labelled series: whether the predicted position is within the slack of the label.

    The slack is the label's length, slack_floor at least. anchor: interval, begin or centre.
    """
    size = F.greatest(F.col("anomaly_end") - F.col("anomaly_begin") + 1, F.lit(slack_floor))
    lo, hi = {"interval": (F.col("anomaly_begin"), F.col("anomaly_end")), "begin": (F.col("anomaly_begin"),) * 2}.get(
        anchor, ((F.col("anomaly_begin") + F.col("anomaly_end")) / 2,) * 2)
    return labels.join(predicted.select("series_id", "pos"), "series_id", "left").select(
        "series_id", "pos", F.coalesce(F.col("pos").between(lo - size, hi + size), F.lit(False)).alias("hit"))


def location_accuracy(predicted: DataFrame, labels: DataFrame, **options) -> DataFrame:
    return location_hits(predicted, labels, **options).agg(
        F.count(F.lit(1)).alias("n_series"), F.sum(F.col("hit").cast("long")).alias("n_hit"), F.avg(F.col("hit").cast("double")).alias("accuracy"))


def learn_threshold(scores: DataFrame) -> DataFrame:
    """(threshold, accuracy): of midpoints between neighbouring scores the one that classifies best, the least of equals.

    scores has score and positive. Counts run over distinct scores, aggregated first, in ranges of
    scores: sums of whole ranges come from one row a range, and windows stay inside a range.
    """
    by = scores.groupBy("score").agg(F.sum(F.col("positive").cast("long")).alias("p"), F.sum((~F.col("positive")).cast("long")).alias("n"))
    ranged = cut(by.repartitionByRange("score").withColumn("part", F.spark_partition_id()), "scores")
    parts = ranged.groupBy("part").agg(F.sum("p").alias("p"), F.sum("n").alias("n"), F.min("score").alias("least")).orderBy("part").collect()  # one row a range
    total, rows, n = sum(r.p + r.n for r in parts), [], 0
    above = sum(r.p for r in parts)
    for k, r in enumerate(parts):
        rows.append((r.part, n, above, parts[k + 1].least if k + 1 < len(parts) else None))
        n, above = n + r.n, above - r.p
    offsets = scores.sparkSession.createDataFrame(rows, "_part int, before_n long, from_p long, following double")
    up = Window.partitionBy("part").orderBy("score")
    run = ranged.join(F.broadcast(offsets), F.col("part") == F.col("_part")).select(
        ((F.col("score") + F.coalesce(F.lead("score").over(up), F.col("following"))) / 2).alias("threshold"),
        (F.col("before_n") + F.sum("n").over(up) + F.col("from_p") - F.sum("p").over(up)).alias("right"))
    return run.where("threshold IS NOT NULL").select("threshold", (F.col("right") / F.lit(max(total, 1))).alias("accuracy")).groupBy().agg(
        F.max(F.struct("accuracy", -F.col("threshold"))).alias("b")).select((-F.col("b.col2")).alias("threshold"), F.col("b.accuracy").alias("accuracy"))


def flag(profile: DataFrame, threshold: float, column: str = "approx_score") -> DataFrame:
    return profile.withColumn("flagged", F.coalesce(F.col(column) > threshold, F.lit(False)))


def confusion_matrix(found: DataFrame, threshold: float) -> DataFrame:
    """found: score, positive, placed. A positive counts as found with the right place and a score over the threshold."""
    over, yes = F.col("score") > threshold, F.col("positive")
    n = lambda c: F.sum(c.cast("long"))
    return found.agg(
        n(yes & over & F.col("placed")).alias("tp"), n(yes & ~(over & F.col("placed"))).alias("fn"), n(~yes & over).alias("fp"), n(~yes & ~over).alias("tn"))


def agreement(scan: DataFrame, exact: DataFrame, digits: int = 4) -> DataFrame:
    """Rows of either side that the other lacks: zero where a scan's records equal the exact ones."""
    a, b = (x.select("series_id", "pos", F.round("score", digits).alias("score")) for x in (scan, exact))
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("n_differences"))


def bounds_hold(profile: DataFrame, exact: DataFrame, digits: int = 6) -> DataFrame:
    """(series_id, pos, exact, holds): whether the stated bound is at least the exact score and at most the best so far."""
    both = profile.join(exact.select("series_id", "pos", F.col("score").alias("exact")), ["series_id", "pos"])
    over = F.round(F.col("exact") - F.col("upper_bound"), digits) > 0
    above = (F.col("status") != "exact") & (F.round(F.col("upper_bound") - F.col("bsf_after"), digits) > 0)
    published = (F.col("status") != "pruned") & (F.round(F.col("exact") - F.col("approx_score"), digits) > 0)
    return both.select("series_id", "pos", "exact", (~(over | above | published)).alias("holds"))


def bound_violations(profile: DataFrame, exact: DataFrame, digits: int = 6) -> DataFrame:
    """Positions whose exact score exceeds the stated upper bound, or whose bound exceeds the best so far."""
    return bounds_hold(profile, exact, digits).agg(F.count_if(~F.col("holds")).alias("n_violations"))


# ---- cost -------------------------------------------------------------------------------------


def status_counts(profile: DataFrame) -> DataFrame:
    """Rates of skipped and first-piece positions, and search work, per series."""
    searched = F.col("status").isin("exact", "abandoned")
    return profile.groupBy("series_id").agg(
        F.count(F.lit(1)).alias("tested"), F.avg((F.col("status") == "pruned").cast("double")).alias("pruning_rate"),
        F.avg(F.when(searched, (F.col("rounds") == 1).cast("double"))).alias("first_piece_rate"),
        F.sum("kernel_calls").alias("kernel_calls"), F.sum("points_searched").alias("points_searched"))


def within(spark: SparkSession, limit: float | None, run: Callable[[], list]) -> tuple[list, str]:
    """What run returns, and the outcome: ok, over time (its Spark jobs are cancelled then), or out of memory."""
    sc, group = spark.sparkContext, f"limited-{uuid.uuid4().hex}"
    late, over = threading.Event(), threading.Event()

    def stop():
        late.set()
        sc.cancelJobGroup(group)
        while not over.wait(0.5):  # a plan of several jobs may be between two of them
            sc.cancelJobGroup(group)

    timer = threading.Timer(limit, stop) if limit is not None else None
    sc.setJobGroup(group, "a run with a time limit", interruptOnCancel=True)
    try:
        if timer:
            timer.start()
        return run(), "over time" if late.is_set() else "ok"
    except MemoryError:
        return [], "out of memory"
    except Exception as e:
        if late.is_set():
            return [], "over time"
        if "OutOfMemory" in str(e) or "MemoryError" in str(e):
            return [], "out of memory"
        raise
    finally:
        over.set()
        if timer:
            timer.cancel()
        for name in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel"):
            sc.setLocalProperty(name, None)


def timed(method: str, workload: str, n: int, run: Callable[[], DataFrame], *, stand_in: bool = False, linger: float = 0.0, limit: float | None = None,
          train: Callable[[], DataFrame] | None = None) -> tuple:
    """One row of a run log; running out of memory or time is an outcome, not an error, and a run over its limit is stopped.

    What a method runs while its plan is made counts, too. train is a run of the training alone; it gives train_seconds, and
    what is left is test_seconds.
    """
    spark = SparkSession.active()
    at = time.perf_counter()
    df, outcome = within(spark, limit, run)
    made = time.perf_counter() - at
    if outcome != "ok":
        return method, stand_in, workload, n, made, n / made, None, None, None, outcome, linger, 0.0, made
    limit = None if limit is None else max(limit - made, 1.0)
    trained = 0.0
    if train is not None:
        at = time.perf_counter()
        within(spark, limit, lambda: train().write.format("noop").mode("overwrite").save())
        trained = time.perf_counter() - at
    has = set(df.columns)
    cost = [F.sum("kernel_calls"), F.sum("points_searched"), F.count_if(F.col("status") == "pruned")] if "kernel_calls" in has else [F.lit(None)] * 3
    at = time.perf_counter()
    rows, outcome = within(spark, limit, lambda: list(df.agg(F.count(F.lit(1)), *cost).first()))
    seconds = made + time.perf_counter() - at
    calls, points, pruned = (rows[1:] + [None] * 3)[:3] if rows else (None,) * 3
    return method, stand_in, workload, n, seconds, n / seconds, calls, points, pruned, outcome, linger, min(trained, seconds), max(seconds - trained, 0.0)


def real_time_factor(log: DataFrame, sampling_hz: float) -> DataFrame:
    """How many times faster than the sampling a method runs, per run."""
    return log.select("method", "workload", "n", "hz", F.lit(sampling_hz).alias("sampling_hz"), (F.col("hz") / F.lit(sampling_hz)).alias("real_time_factor"))


def speed_up(log: DataFrame, method: str) -> DataFrame:
    """Seconds of every other method over those of the named one, per workload and length."""
    own = log.where(F.col("method") == method).select(F.col("workload").alias("_w"), F.col("n").alias("_n"), F.col("seconds").alias("_s"))
    other = log.where(F.col("method") != method)
    return other.join(own, (F.col("workload") == F.col("_w")) & (F.col("n") == F.col("_n"))).select(
        "workload", "n", "method", "stand_in", (F.col("seconds") / F.col("_s")).alias("speed_up"))


def cost_ratio(log: DataFrame, above: str, below: str) -> DataFrame:
    """Seconds of one method over another's at each length."""
    return log.groupBy("workload", "n").agg(
        (F.max(F.when(F.col("method") == above, F.col("seconds"))) / F.max(F.when(F.col("method") == below, F.col("seconds")))).alias("ratio"))


def tune_lookahead(df: DataFrame, m: int, split: int, candidates: list[int] | None = None, workload: str = "tuning") -> DataFrame:
    """A run log of the scan at several look-aheads, with the pruning rate; of the runs that ended well the fastest is marked.

    Without candidates: none, and 1 to 64 times the window's power of two. A long series goes by chunks.
    A run that did not end well has its outcome and the seconds until then, and neither work nor rate.
    """
    p = pow2_at_least(m)
    n = df.count()
    rows = []
    for ahead in candidates or [0, p, 2 * p, 4 * p, 8 * p, 16 * p, 64 * p]:
        r = timed(f"lookahead_{ahead}", workload, n, lambda ahead=ahead: left_discords(df, m, split, lookahead=ahead))
        done = r[9] == "ok"
        rows.append((ahead, n, r[4], r[6], r[7], (r[8] or 0) / max(n - split + 2 - m, 1) if done else None, r[9]))
    best = min((r for r in rows if r[6] == "ok"), key=lambda r: r[2], default=(None,))[0]
    return df.sparkSession.createDataFrame(
        [(*r[:6], best is not None and r[0] == best, r[6]) for r in rows],
        "lookahead long, n long, seconds double, kernel_calls long, points_searched long, pruning_rate double, fastest boolean, outcome string")


def scaling_fit(log: DataFrame) -> DataFrame:
    """Exponent of time in length, per method."""
    return log.groupBy("method").agg(F.regr_slope(F.log("seconds"), F.log("n")).alias("exponent"), F.count(F.lit(1)).alias("runs"))


# ---- rules, matches, windows ------------------------------------------------------------------


def flat_runs(df: DataFrame, least: int = 2) -> DataFrame:
    """Runs of equal values: (series_id, first, last, length), by gaps and islands."""
    w = Window.partitionBy("series_id").orderBy("pos")
    marked = df.withColumn("_new", (~F.col("value").eqNullSafe(F.lag("value").over(w)) | (F.row_number().over(w) == 1)).cast("int"))
    island = marked.withColumn("_g", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return island.groupBy("series_id", "_g").agg(F.min("pos").alias("first"), F.max("pos").alias("last"), F.count(F.lit(1)).alias("length")).where(F.col("length") >= least).drop("_g")


def noise_drops(df: DataFrame, size: int, ratio: float) -> DataFrame:
    """Positions where the deviation of the next points is under ratio times that of the points before."""
    w = Window.partitionBy("series_id").orderBy("pos")
    before, after = F.stddev_pop("value").over(w.rowsBetween(-size, -1)), F.stddev_pop("value").over(w.rowsBetween(0, size - 1))
    out = df.select("series_id", "pos", before.alias("before"), after.alias("after"), F.count("value").over(w.rowsBetween(-size, size - 1)).alias("_n"))
    return out.where((F.col("_n") == 2 * size) & (F.col("after") < ratio * F.col("before"))).drop("_n")


def new_extremes(df: DataFrame) -> DataFrame:
    """The trivial rule: a value above all before it."""
    w = Window.partitionBy("series_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    return df.withColumn("_m", F.max("value").over(w)).where(F.col("value") > F.col("_m")).drop("_m")


def find_similar(df: DataFrame, m: int, query_pos: int, *, radius: float | None = None, top: int | None = None) -> DataFrame:
    """Other occurrences of a window: (series_id, pos, distance), nearest first and without overlaps."""
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))

    def run(table: pa.Table) -> pa.Table:
        w = Windows(dense_values(table, ["value"]), m)
        d = w.distances(w.query(query_pos - 1), 0, w.n) if query_pos <= w.n else np.zeros(0)
        d[max(0, query_pos - m) : query_pos + m - 1] = np.inf
        picked = []
        while len(d) and (top is None or len(picked) < top):
            j = int(d.argmin())
            if not np.isfinite(d[j]) or (radius is not None and d[j] > radius):
                break
            picked.append((j + 1, float(d[j])))
            d[max(0, j - m + 1) : j + m] = np.inf
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()] * len(picked), pa.string()), "pos": pa.array([p for p, _ in picked], pa.int64()), "distance": pa.array([x for _, x in picked], pa.float64())})

    return df.groupBy("series_id").applyInArrow(run, "series_id string, pos long, distance double")


def summarize_matches(df: DataFrame, matches: DataFrame, m: int) -> DataFrame:
    """Mean shape of the matches: (series_id, offset, value, n)."""
    at = matches.select("series_id", F.col("pos").alias("_at"), F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("offset"))
    return at.join(df, (at["series_id"] == df["series_id"]) & (F.col("_at") + F.col("offset") == df["pos"])).groupBy(at["series_id"], "offset").agg(F.avg("value").alias("value"), F.count(F.lit(1)).alias("n"))


def window_lengths(df: DataFrame, lo: int = 10, hi: int = 1000, default: int = 1000, demean: bool = False) -> DataFrame:
    """Estimated window length of each series, from the highest inner peak of its autocorrelation."""
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))

    def run(table: pa.Table) -> pa.Table:
        m, r = estimate_window(dense_values(table, ["value"])[0], lo, hi, default, demean)
        return pa.table({"series_id": [table.column("series_id")[0].as_py()], "window": [m], "coefficient": pa.array([r], from_pandas=True)})

    return df.groupBy("series_id").applyInArrow(run, "series_id string, window long, coefficient double")


def window_from_period(period: int) -> int:
    return max(3, int(round(0.9 * period)))


def rank_ensemble(profiles: list[DataFrame], column: str = "score") -> DataFrame:
    """Mean percent rank over methods (ours; the idea is only named in the literature)."""
    ranked = None
    for k, p in enumerate(profiles):
        w = Window.partitionBy("series_id").orderBy(column)
        r = p.select("series_id", "pos", F.percent_rank().over(w).alias("r"), F.lit(k).alias("k"))
        ranked = r if ranked is None else ranked.unionByName(r)
    return ranked.groupBy("series_id", "pos").agg(F.avg("r").alias("score"), F.count(F.lit(1)).alias("methods"))
