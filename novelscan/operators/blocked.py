"""Exact profiles of long series by pairs of blocks: every window against all admissible ones, spread over the cluster.

A series becomes blocks of points. Each pair of a block with itself or an earlier one is a row of its own: its windows'
correlations are matrix products of unit windows, tile by tile, and the nearest pairs' distances are then
taken without cancellation. A minimum over the pairs of blocks gives the profile.

Inside a pair of blocks the windows searched are grouped around centres. By the triangle inequality a window's
distance to a centre, and those of a group's windows to it, bound all distances between them from below; a group whose bound
exceeds what a window has found already cannot hold its nearest and is not multiplied. Where a trial shows that bounds rule
out little, all pairs are multiplied. Either way the profile is exact.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.znorm import Windows
from ..storage import cut

#: Points of a block at least; a series has at most MOST_BLOCKS of them.
BLOCK, MOST_BLOCKS = 1 << 15, 48
#: Windows of a tile: those searched for, and those searched.
TILE_Q, TILE_C = 512, 2048
#: Window length up to which products beat running sums along diagonals (measured: 3.1 ns a pair against 12.5 at 64).
PRODUCTS = 256
#: Centres of a block, windows that they are fitted on, and rounds of that.
CENTRES, FITTED, FIT_ROUNDS = 128, 4096, 3
#: Windows whose bounds are held at once; windows of the trial, and the share of products up to which bounds pay.
PART, TRIAL, WORTH = 1 << 14, 1024, 0.5
#: Rounding that a bound may carry.
SLACK = 1e-6


class _Side:
    """The nearest window found so far of each usable window of a block."""

    def __init__(self, w: Windows, first: int, last: int):
        at = np.flatnonzero(w.usable)
        self.w, self.first, self.at = w, first, at[at < last]
        self.pos = self.at + first
        self.best, self.near = np.full(len(self.at), -np.inf), np.full(len(self.at), -1, dtype=np.int64)

    def take(self, lo: int, hi: int) -> np.ndarray:
        return self.w.vectors(self.at[lo:hi])[0]

    def rows(self, other: "_Side", split: int, block: int = 4096) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        met = np.flatnonzero((self.near >= 0) & (self.pos >= split))
        dist = np.empty(len(met))
        for lo in range(0, len(met), block):
            k = met[lo : lo + block]
            a, b = self.w.vectors(self.at[k])[0], other.w.vectors(other.at[self.near[k]])[0]
            dist[lo : lo + block] = np.sqrt(self.w.m) * np.sqrt(((a - b) ** 2).sum(axis=1))
        return self.pos[met], dist, other.pos[self.near[met]]


def nearest_of_pair(late: _Side, early: _Side, sep: int, lag: int | None, *, left: bool, right: bool, split: int = 1) -> None:
    """Nearest earlier windows (left) of the late block, and later ones (right) of the early block."""
    for u in range(0, len(early.at), TILE_C):
        v = min(len(early.at), u + TILE_C)
        there, columns = early.pos[u:v], np.ascontiguousarray(early.take(u, v).T)
        for a in range(0, len(late.at), TILE_Q):
            b = min(len(late.at), a + TILE_Q)
            here = late.pos[a:b]
            if here[-1] - there[0] < sep or (lag is not None and here[0] - there[-1] > lag) or (not right and here[-1] < split):
                continue
            r = late.take(a, b) @ columns
            if here[0] - there[-1] < sep:
                r[here[:, None] - there[None, :] < sep] = -np.inf
            if lag is not None and here[-1] - there[0] > lag:
                r[here[:, None] - there[None, :] > lag] = -np.inf
            if left:
                k = r.argmax(axis=1)
                got = r[np.arange(b - a), k]
                better = got > late.best[a:b]
                late.best[a:b][better], late.near[a:b][better] = got[better], k[better] + u
            if right:
                got = r.max(axis=0)
                better = np.flatnonzero(got > early.best[u:v])
                early.best[u:v][better], early.near[u:v][better] = got[better], r[:, better].argmax(axis=0) + a


class _Groups:
    """A side's windows in tiles of those near one centre: their places, the centre, the least and largest distance to it."""

    def __init__(self, side: _Side):
        n = len(side.at)
        rng = np.random.default_rng(n)
        sample = side.w.vectors(side.at[np.sort(rng.choice(n, min(n, FITTED), replace=False))])[0]
        centres = sample[rng.choice(len(sample), min(len(sample), CENTRES), replace=False)]
        for _ in range(FIT_ROUNDS):
            own = _nearest_centre(sample, centres)[0]
            count = np.bincount(own, minlength=len(centres))
            sums = np.zeros_like(centres)
            np.add.at(sums, own, sample)
            centres = np.where(count[:, None] > 0, sums / np.maximum(count, 1)[:, None], centres)
        own, apart = np.empty(n, np.int64), np.empty(n)
        for lo in range(0, n, PART):
            hi = min(n, lo + PART)
            own[lo:hi], apart[lo:hi] = _nearest_centre(side.take(lo, hi), centres)
        order = np.lexsort((apart, own))
        starts = np.flatnonzero(np.diff(own[order], prepend=-1))
        cuts = np.unique(np.concatenate([np.arange(a, b, TILE_Q) for a, b in zip(starts, [*starts[1:], n])]))
        self.tiles = np.split(order, cuts[1:])
        self.centres = centres[own[order[cuts]]]
        self.least = apart[order[cuts]]
        self.most = apart[order[np.append(cuts[1:], n) - 1]]

    def bounds(self, vectors: np.ndarray) -> np.ndarray:
        """vectors x tiles: what all distances to a tile's windows are at least."""
        d = _distances(vectors, self.centres)
        return np.maximum(d - self.most, self.least - d)


def _distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum((a * a).sum(axis=1)[:, None] + (b * b).sum(axis=1)[None, :] - 2.0 * (a @ b.T), 0.0))


def _nearest_centre(vectors: np.ndarray, centres: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    own = ((centres * centres).sum(axis=1)[None, :] - 2.0 * (vectors @ centres.T)).argmin(axis=1)
    return own, np.sqrt(((vectors - centres[own]) ** 2).sum(axis=1))


def nearest_by_groups(asked: _Side, groups: _Groups, found: _Side, sep: int, lag: int | None, rows: np.ndarray, *, later: bool = False) -> float:
    """Nearest windows of found, earlier ones or later ones, of some rows of asked; the share of all products that it took."""
    done = 0
    for part in np.split(rows, range(PART, len(rows), PART)):
        bound = groups.bounds(asked.w.vectors(asked.at[part])[0])
        home = bound.argmin(axis=1)
        for first in (True, False):
            for t, tile in enumerate(groups.tiles):
                if first:
                    some = np.flatnonzero(home == t)
                else:
                    reached = np.sqrt(np.maximum(2.0 - 2.0 * np.maximum(asked.best[part], -1.0), 0.0))
                    some = np.flatnonzero((home != t) & ((bound[:, t] <= reached + SLACK) | (asked.near[part] < 0)))
                if not len(some):
                    continue
                there, columns = found.pos[tile], np.ascontiguousarray(found.w.vectors(found.at[tile])[0].T)
                low, high = there.min(), there.max()
                for lo in range(0, len(some), TILE_C):
                    k = part[some[lo : lo + TILE_C]]
                    here = asked.pos[k]
                    r = asked.w.vectors(asked.at[k])[0] @ columns
                    done += r.size
                    least, most = (low - here.max(), high - here.min()) if later else (here.min() - high, here.max() - low)
                    if least < sep or (lag is not None and most > lag):
                        gap = there[None, :] - here[:, None] if later else here[:, None] - there[None, :]
                        r[gap < sep if lag is None else (gap < sep) | (gap > lag)] = -np.inf
                    c = r.argmax(axis=1)
                    got = r[np.arange(len(k)), c]
                    better = got > asked.best[k]
                    asked.best[k[better]], asked.near[k[better]] = got[better], tile[c[better]]
    return done / max(1, len(rows) * len(found.at))


def nearest_of_blocks(late: _Side, early: _Side, sep: int, lag: int | None, *, left: bool, right: bool, split: int = 1) -> None:
    """``nearest_of_pair`` by groups where their bounds pay."""
    for wanted, asked, found in ((left, late, early), (right, early, late)):
        # A right profile holds positions from the split on, as a left one does.
        rows = np.flatnonzero(asked.pos >= split)
        if not wanted or not len(rows) or not len(found.at):
            continue
        groups = _Groups(found)
        trial = rows[:: max(1, len(rows) // TRIAL)]
        if nearest_by_groups(asked, groups, found, sep, lag, trial, later=asked is early) > WORTH:
            nearest_of_pair(late, early, sep, lag, left=left, right=right, split=split)
            return
        nearest_by_groups(asked, groups, found, sep, lag, np.setdiff1d(rows, trial), later=asked is early)


def blocked_profile(df: DataFrame, *, side: str = "left", split: int | None = None, separation: int | None = None, lag: int | None = None, size: int = BLOCK) -> DataFrame:
    """(series_id, pos, score, nn_pos) of series (series_id, pos, value, _m) without null ids; flat windows take no part."""

    def gather(table: pa.Table) -> pa.Table:
        pos, c = table.column("pos").to_numpy(), table.column("chunk")[0].as_py()
        order = np.argsort(pos, kind="stable")
        if not np.array_equal(pos[order], np.arange(len(pos)) + c * size + 1):
            raise ValueError("positions of a series must be 1, 2, ... without gaps or repeats")
        values = table.column("value").to_numpy(zero_copy_only=False).astype(float)[order]
        return pa.table({"series_id": table.column("series_id").slice(0, 1), "chunk": pa.array([c]), "m": pa.array([table.column("_m")[0].as_py()], pa.int32()), "n": pa.array([len(pos)]), "values": pa.array([values], pa.list_(pa.float64()))})

    points = df.withColumn("chunk", F.floor((F.col("pos") - 1) / size).cast("long"))
    base = cut(points.groupBy("series_id", "chunk").applyInArrow(gather, "series_id string, chunk long, m int, n long, values array<double>"), "blocks")
    whole = base.groupBy("series_id").agg(F.count(F.lit(1)).alias("c"), F.max("chunk").alias("last"), F.count_if(F.col("n") < size).alias("short"))
    if whole.where("short > 1 OR last <> c - 1").limit(1).count():
        raise ValueError("positions of a series must be 1, 2, ... without gaps or repeats")
    # A block's last windows reach into the next one.
    after = base.select(F.col("series_id").alias("_s"), (F.col("chunk") - 1).alias("_c"), F.slice("values", F.lit(1), F.col("m") - 1).alias("after"))
    blocks = base.join(after, (F.col("series_id") == F.col("_s")) & (F.col("chunk") == F.col("_c")), "left").select(
        "series_id", "chunk", "m", F.concat("values", F.coalesce("after", F.array().cast("array<double>"))).alias("own"))
    blocks = cut(blocks, "blocks")
    late = blocks.select("series_id", F.col("chunk").alias("late"), "m", F.col("own").alias("x"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunk"))).alias("early"))
    early = blocks.select(F.col("series_id").alias("_s"), F.col("chunk").alias("_c"), F.col("own").alias("y"))
    pairs = late.join(early, (F.col("series_id") == F.col("_s")) & (F.col("early") == F.col("_c"))).select("series_id", "late", "early", "m", "x", "y")
    count = whole.agg(F.sum(F.col("c") * (F.col("c") + 1) / 2)).first()[0]
    left, right, first = side != "right", side != "left", split or 1

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                name, i, j, m = (batch.column(c)[k].as_py() for c in range(4))
                values = lambda c: batch.column(c)[k].values.to_numpy(zero_copy_only=False)
                sep = max(1, m if separation is None else separation)
                if (lag is not None and (i - j - 1) * size >= lag) or (not right and (i + 1) * size < first):
                    continue
                a = _Side(Windows(values(4), m), i * size + 1, size)
                b = _Side(Windows(values(5), m), j * size + 1, size)
                nearest_of_blocks(a, b, sep, lag, left=left, right=right, split=first)
                for own, other in ((a, b), (b, a))[: 2 if right else 1]:
                    pos, dist, near = own.rows(other, first)
                    yield pa.RecordBatch.from_arrays([pa.array([name] * len(pos), pa.string()), pa.array(pos), pa.array(dist), pa.array(near)], names=["series_id", "pos", "d", "nn"])

    # About a pair a task: all take about as long.
    found = pairs.repartition(int(max(1, min(count or 1, 4096)))).mapInArrow(run, "series_id string, pos long, d double, nn long")
    return found.groupBy("series_id", "pos").agg(F.min(F.struct("d", "nn")).alias("b")).select("series_id", "pos", F.col("b.d").alias("score"), F.col("b.nn").alias("nn_pos"))
