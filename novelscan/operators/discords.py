"""Left discords of long-form series: DataFrame(series_id, pos, value...) in, profiles out.

Positions are dense from 1 within a series. Each series is one state machine, so many series run in
parallel by key; a very long one is spread over the cluster by ``operators.chunked``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.diagonals import profile as diagonal_profile
from ..functions.znorm import Windows
from ..storage import cut
from . import blocked, chunked
from .scan import ScanOptions, scan_values

PROFILE = (
    "series_id string, pos long, approx_score double, status string, upper_bound double, nn_pos long, bsf_after double, rounds int, "
    "kernel_calls long, points_searched long")
EXACT_PROFILE = "series_id string, pos long, score double, nn_pos long"
#: Largest series that the grouped plan takes in one task.
MAX_GROUP_POINTS = 1 << 24
#: Series longer than this are scanned by chunks where the options allow it.
LONG_POINTS = 1 << 22


def dense_values(table: pa.Table, columns: list[str]) -> np.ndarray:
    """A series' points in order, one row per dimension; the positions must be 1..n."""
    pos = table.column("pos").to_numpy()
    order = np.argsort(pos, kind="stable")
    if len(pos) and not np.array_equal(pos[order], np.arange(1, len(pos) + 1)):
        raise ValueError("positions of a series must be 1, 2, ... without gaps or repeats")
    if len(pos) > MAX_GROUP_POINTS:
        raise ValueError("the series is too long for one task: use the chunked plan")
    return np.array([table.column(c).to_numpy(zero_copy_only=False).astype(np.float64)[order] for c in columns])


def one_series(df: DataFrame) -> DataFrame:
    return df if "series_id" in df.columns else df.withColumn("series_id", F.lit("all"))


def _nulls(a: np.ndarray, bad: np.ndarray) -> pa.Array:
    return pa.array(a, mask=bad)


def with_window(df: DataFrame, m: int | DataFrame) -> DataFrame:
    """df with the window length as column _m: one for all, or each series' own (series_id, window)."""
    if isinstance(m, DataFrame):
        return df.join(F.broadcast(m.select("series_id", F.col("window").cast("int").alias("_m"))), "series_id")
    return df.withColumn("_m", F.lit(m).cast("int"))


def own_window(table: pa.Table) -> int:
    return table.column("_m")[0].as_py()


def left_discords(df: DataFrame, m: int | DataFrame, split: int | DataFrame | None = None, *, value_cols: list[str] | None = None,
                  reference: DataFrame | None = None, concat: bool = False, long_points: int | None = LONG_POINTS, **options) -> DataFrame:
    """The scan over every series; one row per tested position.

    Lengths are counted first. Series of more than long_points points and without a reference go through the chunked plan one after the other, each spread over the cluster; all
    others run by key, one task a series. The records are the same; what stands between them is
    bounds in both. long_points=None leaves out the count and takes every series by key; long_points=0 takes every series by chunks.
    Without doubling or abandoning every position is searched through its whole history, whatever the best score so far, so
    there series of every length take the exact profile by pairs of blocks (with windows of up to ``blocked.PRODUCTS`` points).

    m is a window length, or one row per series (series_id, window); series without a row drop out.
    split is a position, one row per series (series_id, split_pos), or None for the whole series.
    reference (pattern_id, pos, value) makes the neighbours come from a batch of legal patterns;
    windows stay inside a pattern unless concat is set. It is sent to every task, and its size is
    checked for that.
    """
    columns = value_cols or ["value"]
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), *[F.col(c).cast("double").alias(c) for c in columns])
    if isinstance(split, DataFrame):
        df = df.join(F.broadcast(split.select("series_id", F.col("split_pos").cast("long").alias("split_pos"))), "series_id", "left")
    else:
        df = df.withColumn("split_pos", F.lit(split).cast("long"))
    df = with_window(df, m)
    ref = None if reference is None else reference_values(reference, concat)
    checked = ScanOptions(m=3 if isinstance(m, DataFrame) else m, **options)  # before any task starts
    plain = reference is None and checked.k == 1 and checked.side == "left" and checked.flat_policy == "skip" and checked.ablation in ("full", "no_forward")
    if plain and long_points is not None:
        sizes = df.groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.max("split_pos").alias("s"), F.max("_m").alias("m")).where(F.col("n") > long_points).collect()
        if sizes:
            inner = {k: v for k, v in options.items() if k not in ("separation", "lag", "block_lags")}
            rest = df.where(~F.col("series_id").isin([r.series_id for r in sizes]))
            out = left_discords(rest.drop("split_pos", "_m"), m, split, value_cols=columns, long_points=None, **options)
            for r in sizes:
                one = df.where(F.col("series_id") == r.series_id).select("pos", *columns)
                out = out.unionByName(chunked.chunked_profile(
                    one, r.m, r.s, chunk_len=max(r.m, min(chunked.CHUNK, r.n // 4)), separation=options.get("separation"), lag=options.get("lag"),
                    lags=options.get("block_lags", 24), series_id=r.series_id, value_cols=columns, **inner))
            return out

    searched_whole = (
        reference is None and len(columns) == 1 and checked.k == 1 and checked.side == "left" and checked.flat_policy == "skip" and checked.grows
        and checked.ablation in ("no_doubling", "no_abandon") and not (checked.first_offsets or checked.block_lags or checked.known))
    if searched_whole and long_points is not None:
        whole = F.col("series_id").isNotNull() & (F.col("_m") <= blocked.PRODUCTS)
        sizes = df.where(whole).groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.max("_m").alias("m"))
        most = sizes.agg(F.max("n")).first()[0]
        if most:
            rest = left_discords(df.where(~whole).drop("split_pos", "_m"), m, split, value_cols=columns, long_points=None, **options)
            found = _whole_searches(
                df.where(whole).withColumnRenamed(columns[0], "value"), sizes, split if isinstance(split, int) else None, _block_size(most, long_points), options)
            return rest.unionByName(found)

    def run(table: pa.Table) -> pa.Table:
        name, at, m = table.column("series_id")[0].as_py(), table.column("split_pos")[0].as_py(), own_window(table)
        windows = None if ref is None else Windows(ref, m, options.get("flat_policy", "skip"))
        got, scan = scan_values(dense_values(table, columns), ScanOptions(m=m, split=at, **options), windows)
        n, none = len(got["pos"]), got["status"] == "none"
        calls, points = np.zeros(n, np.int64), np.zeros(n, np.int64)
        if n:
            calls[-1], points[-1] = scan.kernel_calls, scan.points
        return pa.table({
            "series_id": pa.array([name] * n, pa.string()), "pos": got["pos"] + 1, "approx_score": _nulls(got["score"], none | np.isnan(got["score"])),
            "status": pa.array(got["status"], pa.string()), "upper_bound": _nulls(got["bound"], none | ~np.isfinite(got["bound"])),
            "nn_pos": _nulls(got["near"] + 1, got["near"] < 0), "bsf_after": got["bsf"], "rounds": got["rounds"], "kernel_calls": calls, "points_searched": points})

    return df.groupBy("series_id").applyInArrow(run, PROFILE)


def _whole_searches(df: DataFrame, sizes: DataFrame, split: int | None, size: int, options: dict, block: int = 1 << 16) -> DataFrame:
    """PROFILE rows of the scan that searches the whole history of each position: exact scores and their running best.

    df holds (series_id, pos, value, split_pos, _m) of series of sizes (series_id, n, m). The running best goes by blocks of positions.
    Search work is told in a series' last row, for positions that have a neighbour.
    """
    separation, lag = options.get("separation"), options.get("lag")
    found = blocked.blocked_profile(df.drop("split_pos"), split=split, separation=separation, lag=lag, size=size).select(F.col("series_id").alias("_s"), F.col("pos").alias("_p"), "score", "nn_pos")
    ends = sizes.select(F.col("series_id").alias("_e"), (F.col("n") - F.col("m") + 1).alias("last"))
    tested = df.join(F.broadcast(ends), F.col("series_id") == F.col("_e")).where(F.col("pos").between(F.coalesce("split_pos", F.lit(1)), F.col("last")))
    first = F.lit(0) if lag is None else F.greatest(F.col("pos") - 1 - lag, F.lit(0))
    rows = cut(
        tested.join(found, (F.col("series_id") == F.col("_s")) & (F.col("pos") == F.col("_p")), "left").select(
            "series_id", "pos", "last", "score", "nn_pos", F.floor(F.col("pos") / block).alias("_b"),
            F.when(F.col("score").isNotNull(), F.col("pos") - (F.col("_m") if separation is None else F.lit(separation)) - first).alias("_points")), "searched")
    tops = rows.groupBy("series_id", "_b").agg(F.max("score").alias("_top"))
    before = F.max("_top").over(Window.partitionBy("series_id").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1))  # one row a block
    tops = tops.select(F.col("series_id").alias("_s"), F.col("_b").alias("_c"), before.alias("_before"))
    work = rows.groupBy(F.col("series_id").alias("_w")).agg(F.count("score").alias("_calls"), F.sum("_points").alias("_all"))
    inside = F.max("score").over(Window.partitionBy("series_id", "_b").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    at_end = lambda c: F.when(F.col("pos") == F.col("last"), F.coalesce(c, F.lit(0))).otherwise(F.lit(0)).cast("long")
    out = rows.withColumn("_in", inside).join(F.broadcast(tops), (F.col("series_id") == F.col("_s")) & (F.col("_b") == F.col("_c"))).join(F.broadcast(work), F.col("series_id") == F.col("_w"))
    met = F.col("score").isNotNull()
    return out.select(
        "series_id", "pos", F.col("score").alias("approx_score"), F.when(met, "exact").otherwise("none").alias("status"), F.col("score").alias("upper_bound"), "nn_pos",
        F.coalesce(F.greatest("_in", "_before"), F.lit(0.0)).alias("bsf_after"), F.when(met, 1).otherwise(0).cast("int").alias("rounds"),
        at_end("_calls").alias("kernel_calls"), at_end("_all").alias("points_searched"))


def reference_values(reference: DataFrame, concat: bool, most: int = 1 << 22) -> np.ndarray:
    """The batch as one vector; a NaN between patterns keeps windows inside them."""
    n = reference.count()
    if n > most:
        raise ValueError(f"a reference of {n} points is too large to send to every task: reduce it, or treat it as history")
    rows = reference.select("pattern_id", "pos", F.col("value").cast("double").alias("value")).toPandas().sort_values(["pattern_id", "pos"])
    parts: list[np.ndarray] = []
    for _, part in rows.groupby("pattern_id", sort=True):
        parts += [part["value"].to_numpy(), np.array([] if concat else [np.nan])]
    return np.concatenate(parts) if parts else np.zeros(0)


def exact_profile(df: DataFrame, m: int | DataFrame, *, side: str = "left", split: int | None = None, value_cols: list[str] | None = None,
                  long_points: int | None = blocked.BLOCK, **options) -> DataFrame:
    """Brute-force baseline: every window against all admissible ones.

    Lengths are counted first. Series of more than long_points points go by pairs of blocks, each
    spread over the cluster, where they have one dimension, windows of up to ``blocked.PRODUCTS``
    points and no other flat policy or fraction; all others by diagonals, one task a series. The
    profiles are the same; long_points=0 takes the first way at every length.
    """
    columns = value_cols or ["value"]
    df = with_window(one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), *[F.col(c).cast("double").alias(c) for c in columns]), m)
    plain = len(columns) == 1 and options.get("fraction", 1.0) == 1.0 and options.get("flat_policy", "skip") == "skip"
    if plain and long_points is not None:
        sizes = _block_sizes(df, long_points)
        if sizes:
            long, size = _is_long(sizes), _block_size(max(r.n for r in sizes), long_points)
            out = blocked.blocked_profile(df.where(long).withColumnRenamed(columns[0], "value"), side=side, split=split, separation=options.get("separation"), lag=options.get("lag"), size=size)
            return out.unionByName(_by_diagonals(df.where(~long), columns, side, split, options))
    return _by_diagonals(df, columns, side, split, options)


def _block_sizes(df: DataFrame, long_points: int) -> list:
    """(series_id, n, m) of the series that go by pairs of blocks."""
    sizes = df.where("series_id IS NOT NULL").groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), F.max("_m").alias("m"))
    return sizes.where((F.col("n") > long_points) & (F.col("m") <= blocked.PRODUCTS)).collect()


def _is_long(sizes: list):
    return F.coalesce(F.col("series_id").isin([r.series_id for r in sizes]), F.lit(False))


def _block_size(longest: int, long_points: int) -> int:
    return max(min(blocked.BLOCK, long_points or blocked.BLOCK), -(-longest // blocked.MOST_BLOCKS), blocked.PRODUCTS)


def _by_diagonals(df: DataFrame, columns: list[str], side: str, split: int | None, options: dict) -> DataFrame:
    def run(table: pa.Table) -> pa.Table:
        best, near = diagonal_profile(dense_values(table, columns), own_window(table), side=side, split=split, **options)
        at = np.flatnonzero(near >= 0) if len(near) else near
        at = at[at >= (split or 1) - 1]
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()] * len(at), pa.string()), "pos": at + 1, "score": best[at], "nn_pos": near[at] + 1})

    return df.groupBy("series_id").applyInArrow(run, EXACT_PROFILE)


def batch_profile(df: DataFrame, m: int, *, split: int = 1, block: int = 1024) -> DataFrame:
    """The exact left profile by matrix products, many windows against all earlier ones at once; one task a series."""
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))

    def run(table: pa.Table) -> pa.Table:
        w = Windows(dense_values(table, ["value"]), m)
        at = np.flatnonzero(w.usable)
        at = at[at >= max(split - 1, m)]
        best, near = np.full(len(at), np.inf), np.full(len(at), -1, dtype=np.int64)
        for lo in range(0, len(at), block):
            some = at[lo : lo + block]
            best[lo : lo + block], near[lo : lo + block] = w.batch_nearest(w.vectors(some), 0, int(some[-1]) - m + 1, some - m + 1)
        met = np.flatnonzero(near >= 0)
        for lo in range(0, len(met), block):
            some = met[lo : lo + block]
            best[some] = w.sharpen_pairs(w.vectors(at[some]), near[some])
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()] * len(met), pa.string()), "pos": at[met] + 1, "score": best[met], "nn_pos": near[met] + 1})

    return df.groupBy("series_id").applyInArrow(run, EXACT_PROFILE)


def profile_sql(df: DataFrame, m: int, *, side: str = "left", split: int = 1, separation: int | None = None, lag: int | None = None, chunk: int = 512) -> DataFrame:
    """The exact profile in DataFrame functions alone, for short series: a range join of windows.

    The range predicate is split into an equi-join on chunk pairs and a residual, so the plan is a
    hash join rather than a nested loop.
    """
    sep = m if separation is None else separation
    w = normal_windows(df, m).withColumn("chunk", F.floor((F.col("pos") - 1) / chunk))
    span = w.groupBy("series_id").agg(F.max("chunk").alias("last"))
    q = w.where(F.col("pos") >= split).join(F.broadcast(span), "series_id")
    chunks = F.sequence(F.lit(0).cast("long"), F.col("chunk") if side == "left" else F.col("last"))
    q = q.select("series_id", F.col("pos").alias("q"), F.col("z").alias("zq"), F.explode(chunks).alias("chunk"))
    gap = F.col("q") - F.col("pos")
    ok = (gap >= sep) & (gap <= lag if lag else F.lit(True)) if side == "left" else F.abs(gap) >= sep
    dist = F.sqrt(F.aggregate(F.zip_with("zq", "z", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x))
    pairs = q.join(w, ["series_id", "chunk"]).where(ok).select("series_id", "q", "pos", dist.alias("d"))
    return pairs.groupBy("series_id", F.col("q").alias("pos")).agg(F.min("d").alias("score"), F.min_by("pos", F.struct("d", "pos")).alias("nn_pos"))


def windows_of(df: DataFrame, m: int, column: str = "value") -> DataFrame:
    """Windows as arrays, with mean and deviation; short tails are dropped."""
    w = Window.partitionBy("series_id").orderBy("pos").rowsBetween(0, m - 1)
    c = F.col(column)
    out = one_series(df).select("series_id", "pos", F.collect_list(c).over(w).alias("values"), F.avg(c).over(w).alias("mean"), F.stddev_pop(c).over(w).alias("sd"))
    return out.where(F.size("values") == m)


def normal_windows(df: DataFrame, m: int, column: str = "value") -> DataFrame:
    """z-normalised windows; flat ones are left out."""
    return windows_of(df, m, column).where("sd > 1e-10").select("series_id", "pos", F.transform("values", lambda v: (v - F.col("mean")) / F.col("sd")).alias("z"))


def rolling_moments(df: DataFrame, m: int) -> DataFrame:
    return windows_of(df, m).select("series_id", "pos", "mean", "sd")


def distance_profile_sql(df: DataFrame, m: int, query_pos: int) -> DataFrame:
    """Distances of one window to all others that do not overlap it: one broadcast row against the windows."""
    w = normal_windows(df, m)
    q = w.where(F.col("pos") == query_pos).select("series_id", F.col("z").alias("zq"))
    dist = F.sqrt(F.aggregate(F.zip_with("zq", "z", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x))
    return w.join(F.broadcast(q), "series_id").where(F.abs(F.col("pos") - query_pos) >= m).select("series_id", "pos", dist.alias("distance"))


def distance_profile(df: DataFrame, m: int, query_pos: int) -> DataFrame:
    """The same by the kernel."""
    df = one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))

    def run(table: pa.Table) -> pa.Table:
        w = Windows(dense_values(table, ["value"]), m)
        d = w.distances(w.query(query_pos - 1), 0, w.n) if query_pos <= w.n and w.usable[query_pos - 1] else np.full(w.n, np.inf)
        at = np.flatnonzero(np.isfinite(d) & (np.abs(np.arange(w.n) - query_pos + 1) >= m))
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()] * len(at), pa.string()), "pos": at + 1, "distance": d[at]})

    return df.groupBy("series_id").applyInArrow(run, "series_id string, pos long, distance double")


# ---- reading a profile ------------------------------------------------------------------------


def discord_records(profile: DataFrame, column: str = "approx_score") -> DataFrame:
    """The discord of every prefix: positions whose score exceeds all before."""
    exact = profile.where("status = 'exact'") if "status" in profile.columns else profile
    w = Window.partitionBy("series_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    return exact.withColumn("_best", F.max(column).over(w)).where(F.col("_best").isNull() | (F.col(column) > F.col("_best"))).drop("_best")


def prefix_discords(profile: DataFrame, lengths: list[int], m: int, column: str = "approx_score") -> DataFrame:
    """The discord of the series as it was at each of some lengths: (series_id, length, pos, score), from one scan's records."""
    found = cut(discord_records(profile, column).select("series_id", "pos", F.col(column).alias("score")), "records")
    steps = profile.sparkSession.createDataFrame([(n,) for n in lengths], "length long")
    met = found.join(F.broadcast(steps), F.col("pos") <= F.col("length") - (m - 1))
    return met.groupBy("series_id", "length").agg(F.max_by(F.struct("pos", "score"), "pos").alias("b")).select("series_id", "length", "b.pos", "b.score")


def top_discord(profile: DataFrame, column: str = "approx_score") -> DataFrame:
    """The largest score of each series, the earliest of equals: an aggregate, not a sort."""
    exact = profile.where("status = 'exact'") if "status" in profile.columns else profile
    best = F.max_by(F.struct("pos", column, "nn_pos"), F.struct(F.round(column, 9), -F.col("pos")))
    return exact.where(F.col(column).isNotNull()).groupBy("series_id").agg(best.alias("b")).select("series_id", F.col("b.pos").alias("pos"), F.col(f"b.{column}").alias("score"), F.col("b.nn_pos").alias("nn_pos"))


def left_discord(df: DataFrame, m: int | DataFrame, split: int | None = None, **options) -> DataFrame:
    """The largest score of each series' left profile: ``top_discord`` of ``left_discords``, which tries likely lags for whole blocks of positions first.

    The discord is the same; only what the scan says of other positions depends on that.
    """
    return top_discord(left_discords(df, m, split, **{"block_lags": 24, **options}))


def full_discord(df: DataFrame, m: int | DataFrame, split: int | None = None, **options) -> DataFrame:
    """The largest score of each series' full profile: ``top_discord`` of ``exact_profile(side="full")``, by the two-sided scan.

    A window drops out once any neighbour on either side is nearer than the best score so far, so the
    discord is exact and few windows are searched through the whole series.
    """
    return top_discord(left_discords(df, m, split, side="both", long_points=None, **{"block_lags": 24, **options}))


def top_discords(profile: DataFrame, k: int, m: int, *, overlap: str = "exclude", column: str = "approx_score") -> DataFrame:
    """k largest scores per series, as they are or greedily without overlaps.

    Without overlaps the profile is written once; each pick is one aggregate and one anti-join on
    what is written, so the scan runs once and nothing of a series is gathered; k rounds.
    """
    exact = (profile.where("status = 'exact'") if "status" in profile.columns else profile).where(F.col(column).isNotNull()).select("series_id", "pos", F.col(column).alias("score"), "nn_pos")
    if overlap == "raw":
        w = Window.partitionBy("series_id").orderBy(F.round("score", 9).desc(), "pos")
        return exact.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("series_id", "rank", "pos", "score", "nn_pos")
    rest = cut(exact, "scores")
    picks = None
    for r in range(1, k + 1):
        best = cut(top_discord(rest, "score").withColumn("rank", F.lit(r)), "pick")
        picks = best if picks is None else picks.unionByName(best)
        taken = best.select(F.col("series_id").alias("_s"), F.col("pos").alias("_p"))
        rest = rest.join(F.broadcast(taken), (F.col("series_id") == F.col("_s")) & (F.abs(F.col("pos") - F.col("_p")) < m), "left_anti")
    return picks.select("series_id", "rank", "pos", "score", "nn_pos")


def interpretable(profile: DataFrame, k: int = 1) -> DataFrame:
    """Only what may be read as an anomaly score: the k largest exact values; all else is masked."""
    w = Window.partitionBy("series_id", F.col("status") == "exact").orderBy(F.col("approx_score").desc_nulls_last(), "pos")
    keep = (F.col("status") == "exact") & (F.row_number().over(w) <= k)
    return profile.withColumn("readable_score", F.when(keep, F.col("approx_score")))
