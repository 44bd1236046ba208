"""Left-discord records of one very long series, in parallel.

The sequential scan's only dependence is its best score so far. Any neighbour's distance bounds the
true score from above, and any exact score at an earlier position is a sound threshold. So:

1. The series becomes rows of chunks, one array each, written once in order (``chunk_series``).
2. The first tested chunk gives exact scores: by the scan itself where its history is short, by
   refining a few seeds where it is long (``seed_best``).
3. Every chunk is scanned on its own, with the chunk before it as history and these scores as a
   fixed threshold (``scan_chunks``). All but a few windows drop out here; the others are left with
   an upper bound.
4. Those are searched in earlier chunks, in rings of doubling distance, one pass over all of them a
   ring, by matrix products (``refine_ring``). After a ring, what has reached the start of history is
   exact, and windows under the best exact score before them drop out (``prefix_best``).

The number of passes is the number of doublings from a chunk to the whole history, whatever the
number of windows left. Windows left stay distributed; the driver holds the records found so far.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.diagonals import lag_profile, sharpen
from ..functions.znorm import Windows, likely_lags, pow2_at_least
from ..storage import cut, fresh_path, release
from .scan import ABANDONED, EXACT, NONE, ScanOptions, scan_values

RECORDS = "series_id string, pos long, score double, nn_pos long"
LEFT = "pos long, bound double, nn_pos long, back long, vec array<double>"
PROFILE = "pos long, approx_score double, status string, upper_bound double, nn_pos long, bsf_after double, rounds int, kernel_calls long, points_searched long"
#: Points of a chunk.
CHUNK = 1 << 18
#: Histories up to so many points are scanned by one task to start with.
HEAD_POINTS = 1 << 22
#: Windows of one task in a ring.
RING_QUERIES = 8192


@dataclass
class Plan:
    """What a run needs and what it did."""

    m: int
    split: int
    chunk_len: int
    sep: int
    lag: int | None
    guarantee: str
    options: dict
    max_queries: int = RING_QUERIES
    dims: int = 1
    n: int = 0
    rings: int = 0
    live: list[int] = field(default_factory=list)

    @property
    def last_chunk(self) -> int:
        return (self.n - 1) // self.chunk_len


def array(column: pa.Array, k: int) -> np.ndarray:
    return column[k].values.to_numpy(zero_copy_only=False)


def points(column: pa.Array, k: int, dims: int) -> np.ndarray:
    """Points of a row, one row a dimension; they are stored point by point."""
    return array(column, k).reshape(-1, dims).T


def chunk_series(df: DataFrame, chunk_len: int, m: int, columns: list[str]) -> DataFrame:
    """(chunk, first, before, own): points of each chunk with m - 1 after them, and the chunk before it.

    first is the position of own's first point. Several dimensions stand point by point. One shuffle
    of the points; the overlaps are then made of whole arrays.
    """
    if chunk_len < m:
        raise ValueError("a chunk holds a window at least")
    dims = len(columns)
    rows = df.select(F.floor((F.col("pos") - 1) / chunk_len).cast("long").alias("chunk"), F.col("pos").cast("long").alias("pos"), *[F.col(c).cast("double").alias(f"v{k}") for k, c in enumerate(columns)])

    def gather(table: pa.Table) -> pa.Table:
        pos = table.column("pos").to_numpy()
        order = np.argsort(pos, kind="stable")
        c = table.column("chunk")[0].as_py()
        if not np.array_equal(pos[order], np.arange(len(pos)) + c * chunk_len + 1):
            raise ValueError("positions of a series must be 1, 2, ... without gaps or repeats")
        values = np.stack([table.column(f"v{k}").to_numpy(zero_copy_only=False).astype(float)[order] for k in range(dims)], axis=1).ravel()
        return pa.table({"chunk": pa.array([c]), "n": pa.array([len(pos)]), "values": pa.array([values], pa.list_(pa.float64()))})

    base = cut(rows.groupBy("chunk").applyInArrow(gather, "chunk long, n long, values array<double>"), "chunks")
    whole = base.agg(F.count(F.lit(1)).alias("c"), F.max("chunk").alias("last"), F.count_if(F.col("n") < chunk_len).alias("short")).first()
    if whole.c and (whole.short > 1 or whole.last != whole.c - 1):
        raise ValueError("positions of a series must be 1, 2, ... without gaps or repeats")
    parts = base.select(F.explode(F.array(
        F.struct("chunk", F.lit(0).alias("part"), "values"),
        F.struct((F.col("chunk") - 1).alias("chunk"), F.lit(1).alias("part"), F.slice("values", 1, (m - 1) * dims).alias("values")),
        F.struct((F.col("chunk") + 1).alias("chunk"), F.lit(-1).alias("part"), F.col("values")))).alias("p")).select("p.*")
    part = lambda k: F.coalesce(F.max(F.when(F.col("part") == k, F.col("values"))), F.array().cast("array<double>"))
    joined = parts.groupBy("chunk").agg(part(-1).alias("before"), part(0).alias("o"), part(1).alias("after")).where(F.size("o") > 0)
    return joined.select(
        "chunk", (F.col("chunk") * chunk_len + 1).alias("first"), "before", F.concat("o", "after").alias("own"))


def local_upper_bounds(chunks: DataFrame, m: int, split: int, chunk_len: int, sep: int, lags: int = 24, reach: int | None = None, dims: int = 1, combine: str = "sum") -> DataFrame:
    """(pos, bound, nn_pos): per tested position of each chunk the nearest neighbour at so many likely lags, or at all lags up to reach."""

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                before = points(batch.column(1), k, dims)
                w = Windows(np.concatenate([before, points(batch.column(2), k, dims)], axis=1), m, combine=combine)
                n0 = before.shape[1]
                at0 = batch.column(0)[k].as_py() - n0
                lo, hi = max(n0, split - at0), min(w.n, n0 + chunk_len)
                if hi <= lo:
                    continue
                tried = np.arange(sep, min(reach, hi) + 1) if reach else likely_lags(w.x[0], sep, hi, lags)
                best, near = lag_profile(w, tried, first=lo, last=hi)
                at = np.arange(lo, hi)[w.usable[lo:hi]]
                best = sharpen(w, best[:hi], near[:hi])
                yield pa.RecordBatch.from_arrays(
                    [pa.array(at + at0), pa.array(best[at], mask=~np.isfinite(best[at])), pa.array(near[at] + at0, mask=near[at] < 0)], names=["pos", "bound", "nn_pos"])

    return chunks.select("first", "before", "own").mapInArrow(run, "pos long, bound double, nn_pos long")


def _profile_rows(got: dict[str, np.ndarray], scan, at0: int, own: np.ndarray) -> list[pa.RecordBatch]:
    none, calls = got["status"] == NONE, np.zeros(len(got["pos"]), np.int64)
    points = calls.copy()
    if len(calls):
        calls[0], points[0] = scan.kernel_calls, scan.points
    table = pa.table({
        "pos": got["pos"] + at0, "approx_score": pa.array(got["score"], mask=none | np.isnan(got["score"])), "status": pa.array(got["status"], pa.string()),
        "upper_bound": pa.array(got["bound"], mask=none | ~np.isfinite(got["bound"])), "nn_pos": pa.array(got["near"] + at0, mask=got["near"] < 0),
        "bsf_after": got["bsf"], "rounds": got["rounds"], "kernel_calls": calls, "points_searched": points})
    return table.filter(pa.array(own)).to_batches()


def scan_chunks(chunks: DataFrame, plan: Plan, known: list[tuple[int, float, int]], *, profile: bool = False) -> DataFrame:
    """Windows that their chunk and the one before it cannot rule out (LEFT), or with profile the rows of all positions."""
    m, split, size, sep = plan.m, plan.split, plan.chunk_len, plan.sep
    steps = [(p, d) for p, d, _ in known]

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                first, before = batch.column(0)[k].as_py(), points(batch.column(1), k, plan.dims)
                values = np.concatenate([before, points(batch.column(2), k, plan.dims)], axis=1)
                at0 = first - before.shape[1]
                start, whole = max(first, split), at0 == 1 or (plan.lag is not None and plan.lag <= before.shape[1])
                best = max((d for p, d in steps if p < start), default=0.0)
                inner = tuple((p - at0, d) for p, d in steps if p >= start)
                options = ScanOptions(m=m, split=start - at0 + 1, separation=sep, lag=plan.lag, grows=False, known=((-1, best), *inner), **plan.options)
                got, scan = scan_values(values, options)
                pos, own = got["pos"] + at0, got["pos"] + at0 < first + size
                if profile:
                    yield from _profile_rows(got, scan, at0, own)
                    continue
                usable = scan.windows.usable[got["pos"]]
                left = np.flatnonzero(own & ((got["status"] == EXACT) | ((got["status"] == NONE) & usable & (not whole))))
                bound = np.where(got["status"][left] == EXACT, got["score"][left], np.inf)
                vec = scan.windows.vectors(got["pos"][left])
                yield pa.RecordBatch.from_arrays(
                    [pa.array(pos[left]), pa.array(bound), pa.array(got["near"][left] + at0, mask=got["near"][left] < 0), pa.array(np.full(len(left), at0, np.int64)), _vectors(vec)],
                    names=["pos", "bound", "nn_pos", "back", "vec"])

    # A few chunks a task, however the files were cut.
    rows = chunks.select("first", "before", "own").repartition(max(1, min(plan.last_chunk + 1, 4 * chunks.sparkSession.sparkContext.defaultParallelism)))
    return rows.mapInArrow(run, PROFILE if profile else LEFT)


def _vectors(vec: np.ndarray) -> pa.Array:
    """dimensions x windows x m as one list a window."""
    rows = np.ascontiguousarray(vec.transpose(1, 0, 2)).reshape(vec.shape[1], vec.shape[0] * vec.shape[2])
    return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * rows.shape[1], pa.int32()), pa.array(rows.ravel()))


def refine_ring(chunks: DataFrame, live: DataFrame, plan: Plan, reach: int) -> DataFrame:
    """live with every window searched reach points further back: one join of windows with chunks, one minimum a window."""
    m, size, lag, combine = plan.m, plan.chunk_len, plan.lag, plan.options.get("combine", "sum")
    floor = F.greatest(F.col("pos") - lag, F.lit(1)) if lag else F.lit(1).cast("long")
    lo = F.greatest(F.col("back") - reach, floor)
    hi = F.least(F.col("back") - 1, F.col("pos") - plan.sep)
    aimed = live.withColumn("lo", lo).withColumn("hi", hi)
    chunk_of = lambda c: F.floor((F.col(c) - 1) / size).cast("long")
    spread = aimed.where("hi >= lo").withColumn("target", F.explode(F.sequence(chunk_of("lo"), chunk_of("hi"))))
    most = spread.groupBy("target").count().agg(F.max("count")).first()[0] or 0
    if not most:
        return aimed.select("pos", "bound", "nn_pos", F.col("lo").alias("back"), "vec")
    salts = -(-most // plan.max_queries)
    salt = F.pmod(F.xxhash64("pos"), F.lit(salts)).cast("int")
    asked = spread.select("target", salt.alias("salt"), "pos", "lo", "hi", "vec")
    wanted = chunks.select(F.col("chunk").alias("target"), "first", "own").join(F.broadcast(asked.select("target").distinct()), "target", "left_semi")
    wanted = wanted.select("target", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), "first", "own")

    def search(queries: pa.Table, found: pa.Table) -> pa.Table:
        if not queries.num_rows or not found.num_rows:
            return pa.table({"pos": pa.array([], pa.int64()), "d": pa.array([], pa.float64()), "nn": pa.array([], pa.int64())})
        first, own = found.column("first")[0].as_py(), found.column("own").combine_chunks()
        w = Windows(points(own, 0, plan.dims), m, combine=combine)
        q = queries.combine_chunks()
        pos, lows, highs = (q.column(c).to_numpy() for c in ("pos", "lo", "hi"))
        vec = q.column("vec").combine_chunks()
        vec = np.ascontiguousarray(np.stack([array(vec, k) for k in range(len(pos))]).reshape(len(pos), plan.dims, m).transpose(1, 0, 2))
        last = min(w.n, size)
        d, j = w.batch_nearest(vec, 0, last, np.minimum(highs - first + 1, last), np.maximum(lows - first, 0))
        met = np.flatnonzero(j >= 0)
        exact = w.sharpen_pairs(vec[:, met], j[met]) if len(met) else d[met]
        return pa.table({"pos": pos[met], "d": exact, "nn": j[met] + first})

    pairs = asked.groupBy("target", "salt").cogroup(wanted.groupBy("target", "salt")).applyInArrow(search, "pos long, d double, nn long")
    nearest = pairs.groupBy(F.col("pos").alias("p")).agg(F.min(F.struct("d", "nn")).alias("b"))
    closer = F.coalesce(F.col("b.d") < F.col("bound"), F.lit(False))
    return aimed.join(nearest, F.col("pos") == F.col("p"), "left").select(
        "pos", F.when(closer, F.col("b.d")).otherwise(F.col("bound")).alias("bound"), F.when(closer, F.col("b.nn")).otherwise(F.col("nn_pos")).alias("nn_pos"),
        F.col("lo").alias("back"), "vec")


def prefix_best(exact: DataFrame, known: list[tuple[int, float, int]], chunk_len: int) -> list[tuple[int, float, int]]:
    """Running records among known and newly exact windows: a maximum a chunk, and inside chunks only what exceeds all chunks before."""
    chunk = F.floor((F.col("pos") - 1) / chunk_len)
    tops = exact.groupBy(chunk.alias("c")).agg(F.max("bound").alias("b")).collect()  # one row a chunk that has any
    best, floors = 0.0, {}
    for r in sorted(tops, key=lambda r: r.c):
        floors[r.c], best = best, max(best, r.b)
    rising = [c for c, low in floors.items() if next(r.b for r in tops if r.c == c) > low]
    if not rising:
        return known
    low = exact.sparkSession.createDataFrame([(c, floors[c]) for c in rising], "c long, low double")
    earlier = F.max("bound").over(Window.partitionBy("c").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1))
    above = exact.withColumn("c", chunk).join(F.broadcast(low), "c").where("bound > low")
    found = above.withColumn("_m", earlier).where("_m IS NULL OR bound > _m").select("pos", "bound", "nn_pos").collect()  # records only
    return _records([*known, *[(r.pos, r.bound, r.nn_pos) for r in found]])


def _records(found: list[tuple[int, float, int]]) -> list[tuple[int, float, int]]:
    out: list[tuple[int, float, int]] = []
    for p, d, j in sorted(found):
        if not out or (p > out[-1][0] and d > out[-1][1]):
            out.append((p, d, j))
    return out


def still_possible(live: DataFrame, known: list[tuple[int, float, int]], guarantee: str) -> DataFrame:
    """Windows whose bound is not under the best exact score before them (prefix), or anywhere (global)."""
    if not known:
        return live
    if guarantee == "global":
        return live.where(F.col("bound") >= max(d for _, d, _ in known))
    at, best = np.array([p for p, _, _ in known]), np.array([0.0] + [d for _, d, _ in known])

    def run(batches):
        for batch in batches:
            pos, bound = batch.column(0).to_numpy(), batch.column(1).to_numpy(zero_copy_only=False)
            yield batch.filter(pa.array(bound >= best[np.searchsorted(at, pos)]))

    return live.mapInArrow(run, LEFT)


def scan_head(chunks: DataFrame, plan: Plan) -> DataFrame:
    """The sequential scan from the split to the end of the first tested chunk, by one task: PROFILE rows."""
    c0 = (plan.split - 1) // plan.chunk_len
    options = ScanOptions(m=plan.m, split=plan.split, separation=plan.sep, lag=plan.lag, **plan.options)

    def head(batches):
        rows = sorted(((batch.column(0)[k].as_py(), points(batch.column(1), k, plan.dims).copy()) for batch in batches for k in range(batch.num_rows)), key=lambda r: r[0])
        if rows:
            values = np.concatenate([r[:, : plan.chunk_len] for _, r in rows[:-1]] + [rows[-1][1]], axis=1)
            got, scan = scan_values(values, options)
            yield from _profile_rows(got, scan, 1, got["pos"] < (c0 + 1) * plan.chunk_len)

    return chunks.where(F.col("chunk") <= c0).select("chunk", "own").coalesce(1).mapInArrow(head, PROFILE)


def seed_best(chunks: DataFrame, plan: Plan) -> tuple[list[tuple[int, float, int]], int, DataFrame | None]:
    """Exact scores to start with, the first chunk still to be scanned, and the rows of positions before it."""
    c0 = (plan.split - 1) // plan.chunk_len
    if (c0 + 1) * plan.chunk_len <= HEAD_POINTS or c0 == 0:
        head = cut(scan_head(chunks, plan), "head")
        exact = head.where(F.col("status") == EXACT).select("pos", F.col("approx_score").alias("bound"), "nn_pos")
        return prefix_best(exact, [], plan.chunk_len), c0 + 1, head
    first = chunks.where(F.col("chunk") == c0)
    bounds = cut(local_upper_bounds(first, plan.m, plan.split, plan.chunk_len, plan.sep, dims=plan.dims, combine=plan.options.get("combine", "sum")), "bounds")
    picked = bounds.orderBy("pos").limit(16).unionAll(bounds.orderBy(F.col("bound").desc_nulls_first(), "pos").limit(64)).distinct()
    at = {r.pos for r in picked.collect()}
    return refine_until_done(chunks, scan_seeds(first, plan, sorted(at)), plan, [], everything=True), c0, None


def scan_seeds(chunks: DataFrame, plan: Plan, at: list[int]) -> DataFrame:
    """The windows at some positions, not searched anywhere yet."""

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                first = batch.column(0)[k].as_py()
                w = Windows(points(batch.column(1), k, plan.dims), plan.m, combine=plan.options.get("combine", "sum"))
                own = np.array([p for p in at if 0 <= p - first < min(w.n, plan.chunk_len) and w.usable[p - first]], dtype=np.int64)
                n = len(own)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(own), pa.array(np.full(n, np.inf)), pa.array([None] * n, pa.int64()), pa.array(own - plan.sep + 1), _vectors(w.vectors(own - first))],
                    names=["pos", "bound", "nn_pos", "back", "vec"])

    return chunks.select("first", "own").mapInArrow(run, LEFT)


def refine_until_done(chunks: DataFrame, live: DataFrame, plan: Plan, known: list[tuple[int, float, int]], *, everything: bool = False,
                      kept: list[DataFrame] | None = None) -> list[tuple[int, float, int]]:
    """Rings until every window left is exact; with everything none is dropped before.

    kept receives what is known of the windows after each ring: (pos, bound, nn_pos, whole).
    """
    floor = F.greatest(F.col("pos") - plan.lag, F.lit(1)) if plan.lag else F.lit(1)
    live, reach = cut(live, "live"), plan.chunk_len
    while True:
        if kept is not None:
            kept.append(live.select("pos", "bound", "nn_pos", (F.col("back") <= floor).alias("whole")))
        done = live.where((F.col("back") <= floor) & F.col("nn_pos").isNotNull())
        known = prefix_best(done, known, plan.chunk_len)
        rest = live.where(F.col("back") > floor)
        rest = rest if everything else still_possible(rest, known, plan.guarantee)
        rest = cut(rest, "left")
        n = rest.count()
        if not n:
            return known
        plan.rings += 1
        plan.live.append(n)
        before, live = live, cut(refine_ring(chunks, rest, plan, reach), "ring")
        release(rest, *([] if kept is not None else [before]))
        reach *= 2


def _prepared(df: DataFrame, plan: Plan, columns: list[str]) -> DataFrame:
    spark: SparkSession = df.sparkSession
    path = fresh_path(spark, "series")
    chunk_series(df, plan.chunk_len, plan.m, columns).repartitionByRange("chunk").sortWithinPartitions("chunk").write.parquet(path)
    chunks = spark.read.parquet(path)
    last = chunks.agg(F.max("chunk").alias("c"), F.max_by(F.size("own"), "chunk").alias("k")).first()
    plan.n = 0 if last.c is None else last.c * plan.chunk_len + last.k // plan.dims
    return chunks


def _plan(m: int, split: int | None, chunk_len: int, separation: int | None, lag: int | None, guarantee: str, lags: int, options: dict) -> Plan:
    if guarantee not in ("prefix", "global"):
        raise ValueError("guarantee is prefix or global")
    return Plan(m, split or 1, chunk_len, m if separation is None else separation, lag, guarantee, {"block_lags": lags, **options})


def chunked_records(df: DataFrame, m: int, split: int = 1, *, chunk_len: int = CHUNK, separation: int | None = None, lag: int | None = None,
                    lags: int = 24, guarantee: str = "prefix", max_queries: int = RING_QUERIES, series_id: str = "all", told: dict | None = None, **options) -> DataFrame:
    """Running records (series_id, pos, score, nn_pos) of one series with positions 1..n.

    guarantee "prefix": the discord of every prefix; "global": only the discord of the whole series,
    for which exact scores anywhere rule windows out. max_queries windows go to one task of a ring. told receives the number of rings and of the
    windows left in each.
    """
    plan = _plan(m, split, chunk_len, separation, lag, guarantee, lags, options)
    plan.max_queries = max_queries
    chunks = _prepared(df, plan, ["value"])
    known, start, _ = seed_best(chunks, plan) if plan.n >= m else ([], 0, None)
    seeds = plan.rings
    if plan.n >= m:
        known = refine_until_done(chunks, scan_chunks(chunks.where(F.col("chunk") >= start), plan, known), plan, known)
    if told is not None:
        told.update(n=plan.n, chunks=plan.last_chunk + 1, rings=plan.rings, seed_rings=seeds, left=plan.live)
    if guarantee == "global" and known:
        known = [max(known, key=lambda r: (r[1], -r[0]))]
    return df.sparkSession.createDataFrame([(series_id, p, d, j) for p, d, j in known], RECORDS)


def chunked_profile(df: DataFrame, m: int, split: int | None = None, *, chunk_len: int = CHUNK, separation: int | None = None, lag: int | None = None,
                    lags: int = 24, series_id: str = "all", value_cols: list[str] | None = None, **options) -> DataFrame:
    """A row for every tested position, as the sequential scan gives them; value_cols names several dimensions.

    Records, and what else has been searched through its whole history, are exact. Other positions
    carry a bound: what their chunk's own scan, with the records as thresholds, or a ring has found.
    """
    plan = _plan(m, split, chunk_len, separation, lag, "prefix", lags, options)
    columns = value_cols or ["value"]
    plan.dims = len(columns)
    chunks = _prepared(df.select("pos", *columns), plan, columns)
    if plan.n < m:
        return df.sparkSession.createDataFrame([], "series_id string, " + PROFILE)
    known, start, head = seed_best(chunks, plan)
    kept: list[DataFrame] = []
    known = refine_until_done(chunks, scan_chunks(chunks.where(F.col("chunk") >= start), plan, known), plan, known, kept=kept)
    rows = scan_chunks(chunks.where(F.col("chunk") >= start), plan, known, profile=True)
    rows = rows if head is None else rows.unionByName(head)
    spark = df.sparkSession
    told = spark.createDataFrame([(p, d, j, True) for p, d, j in known], "pos long, bound double, nn_pos long, whole boolean")
    for k in kept:
        told = told.unionByName(k.where("nn_pos IS NOT NULL"))
    # Bounds only fall from ring to ring, so the least is the last.
    found = told.groupBy(F.col("pos").alias("_p")).agg(F.min(F.struct("bound", "nn_pos")).alias("_b"), F.max("whole").alias("_whole"))
    named = rows.join(found, F.col("pos") == F.col("_p"), "left")
    refined, whole = F.col("_b").isNotNull(), F.coalesce("_whole", F.lit(False))
    best = F.col("_b.bound")
    return named.select(
        F.lit(series_id).alias("series_id"), "pos", F.when(refined, best).otherwise(F.col("approx_score")).alias("approx_score"),
        F.when(whole, F.lit(EXACT)).when(refined, F.lit(ABANDONED)).otherwise(F.col("status")).alias("status"),
        F.when(refined, best).otherwise(F.col("upper_bound")).alias("upper_bound"), F.when(refined, F.col("_b.nn_pos")).otherwise(F.col("nn_pos")).alias("nn_pos"),
        F.when(whole, F.greatest("bsf_after", best)).otherwise(F.col("bsf_after")).alias("bsf_after"), "rounds", "kernel_calls", "points_searched")
