"""Baseline scores per position. Where the literature's baseline is a deep network, a linear stand-in
takes its place and every row says so; its figures are never those of the network."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.znorm import Windows
from .discords import dense_values, one_series, own_window, with_window

SCORES = "series_id string, pos long, score double, method string, stand_in boolean"
#: Windows whose history is searched at once; distances this near to the best score are compared one by one.
PIECE, NEAR = 512, 1e-9


def _normal(values: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray, Windows]:
    w = Windows(values, m)
    view = np.lib.stride_tricks.sliding_window_view(w.x[0], m) if w.n else np.zeros((0, m))
    return view, np.where(w.usable, w.scale[0] * np.sqrt(m), 0.0), w


def _rows(view, scale, w, lo, hi):
    return (view[lo:hi] - w.mean[0, lo:hi, None]) * scale[lo:hi, None]


def _blocks(n: int, lo: int = 0, size: int = 4096):
    return ((a, min(n, a + size)) for a in range(lo, n, size))


class _Training:
    """All usable windows of the training part, normalised, in blocks."""

    def __init__(self, view, scale, w, m, split):
        self.view, self.scale, self.w, self.m = view, scale, w, m
        self.at = np.flatnonzero(w.usable[: max(0, min(split - 1 - m + 1, w.n))])

    def __len__(self):
        return len(self.at)

    def take(self, k: np.ndarray) -> np.ndarray:
        at = self.at[k]
        return (self.view[at] - self.w.mean[0, at, None]) * self.scale[at, None]

    def __iter__(self):
        return (self.take(np.arange(a, b)) for a, b in _blocks(len(self)))


def _kmeans(rows: _Training, k: int, rounds: int = 15) -> tuple[np.ndarray, np.ndarray]:
    c = rows.take(np.linspace(0, len(rows) - 1, min(k, len(rows))).astype(int))
    for _ in range(rounds):
        total, count = np.zeros_like(c), np.zeros(len(c))
        for z in rows:
            near = ((z**2).sum(1)[:, None] - 2 * z @ c.T + (c**2).sum(1)[None]).argmin(1)
            np.add.at(total, near, z)
            count += np.bincount(near, minlength=len(c))
        c[count > 0] = total[count > 0] / count[count > 0, None]
    return c, count / max(1, len(rows))


def normal_pattern_score(values, m, split, k=12):
    """Distance to a weighted subset of the training windows: each centroid counts by the share it stands for."""
    view, scale, w = _normal(values, m)
    c, weight = _kmeans(_Training(view, scale, w, m, split), k)
    out = np.full(w.n, np.nan)
    for a, b in _blocks(w.n, split - 1):
        z = _rows(view, scale, w, a, b)
        d = np.sqrt(np.maximum((z**2).sum(1)[:, None] - 2 * z @ c.T + (c**2).sum(1)[None], 0))
        out[a:b] = (d * weight).sum(1)
    return out


def amnesic_step(z: np.ndarray, c: np.ndarray, weight: np.ndarray, fade: float = 0.999, rate: float = 0.05) -> float:
    """Score of one normalised window; its nearest centroid moves towards it, and all weights fade. Changes c and weight."""
    d = np.sqrt(((c - z) ** 2).sum(1))
    score = float((d * weight).sum() / max(weight.sum(), 1e-12))
    j = int(d.argmin())
    weight *= fade
    weight[j] += 1 - fade
    c[j] += rate * (z - c[j])
    return score


def amnesic_cluster_score(values, m, split, k=12):
    """Online clusters with forgetting."""
    view, scale, w = _normal(values, m)
    c, weight = _kmeans(_Training(view, scale, w, m, split), k)
    out = np.full(w.n, np.nan)
    for i in range(split - 1, w.n):
        out[i] = amnesic_step(_rows(view, scale, w, i, i + 1)[0], c, weight)
    return out


def train_clusters(df: DataFrame, m: int, split: int, k: int = 12) -> DataFrame:
    """(series_id, cluster, share, centre): centroids of the training windows and the share of windows each stands for."""
    df = one_series(df).where(F.col("pos") < split).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value"))

    def run(table: pa.Table) -> pa.Table:
        view, scale, w = _normal(dense_values(table, ["value"]), m)
        c, share = _kmeans(_Training(view, scale, w, m, split), k)
        return pa.table({
            "series_id": pa.array([table.column("series_id")[0].as_py()] * len(c), pa.string()), "cluster": pa.array(range(len(c)), pa.int32()), "share": share,
            "centre": pa.array(list(c), pa.list_(pa.float64()))})

    return df.groupBy("series_id").applyInArrow(run, "series_id string, cluster int, share double, centre array<double>")


def forecast_residual_score(values, m, split, order=32, ridge=1.0):
    """Autoregressive ridge forecast; mean absolute error over each window (stand-in for a recurrent forecaster)."""
    x = np.nan_to_num(values[0])
    order = min(order, max(1, split // 4))
    lagged = np.lib.stride_tricks.sliding_window_view(x, order)[:-1]
    train = lagged[: max(1, split - order - 1)]
    mu, sd = train.mean(), train.std() + 1e-12
    a, y = (train - mu) / sd, (x[order : order + len(train)] - mu) / sd
    coef = np.linalg.solve(a.T @ a + ridge * np.eye(order), a.T @ y)
    err = np.zeros(len(x))
    err[order:] = np.abs((x[order:] - mu) / sd - ((lagged - mu) / sd) @ coef)
    run = np.concatenate([[0.0], np.cumsum(err)])
    return (run[m:] - run[:-m]) / m


def _pca(rows: _Training, r: int, then=lambda z: z) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Mean, leading components and variances of then(rows), from sums over the blocks."""
    n, m = len(rows), rows.m
    mu, cov = np.zeros(m), np.zeros((m, m))
    for z in rows:
        mu += then(z).sum(0) / n
    for z in rows:
        d = then(z) - mu
        cov += d.T @ d
    var, v = np.linalg.eigh(cov / max(1, n - 1))
    size = min(n, m)
    return mu, v.T[::-1][: min(r, size)], np.maximum(var[::-1][:size], 0)


def pca_reconstruction_score(values, m, split, r=6):
    """Reconstruction error of a linear autoencoder, which principal components solve (stand-in)."""
    view, scale, w = _normal(values, m)
    mu, v, _ = _pca(_Training(view, scale, w, m, split), r)
    out = np.full(w.n, np.nan)
    for a, b in _blocks(w.n, split - 1):
        z = _rows(view, scale, w, a, b) - mu
        out[a:b] = np.sqrt(np.maximum((z**2).sum(1) - ((z @ v.T) ** 2).sum(1), 0))
    return out


def ppca_likelihood_score(values, m, split, r=6):
    """Negative log-likelihood under probabilistic principal components (stand-in for a variational autoencoder)."""
    view, scale, w = _normal(values, m)
    mu, v, var = _pca(_Training(view, scale, w, m, split), r)
    r = len(v)
    noise = max(float(var[r:].mean()) if len(var) > r else 0.0, 1e-3)
    lead = np.maximum(var[:r], noise)
    out = np.full(w.n, np.nan)
    const = 0.5 * (np.log(lead).sum() + (m - r) * np.log(noise) + m * np.log(2 * np.pi))
    for a, b in _blocks(w.n, split - 1):
        z = _rows(view, scale, w, a, b) - mu
        t = z @ v.T
        out[a:b] = 0.5 * ((t**2 / lead).sum(1) + np.maximum((z**2).sum(1) - (t**2).sum(1), 0) / noise) + const
    return out


def two_stage_score(values, m, split, r=6, alpha=0.5):
    """Errors of a first reconstruction and of a second one of its result, weighted (stand-in for two adversarial decoders)."""
    view, scale, w = _normal(values, m)
    rows = _Training(view, scale, w, m, split)
    mu, v, _ = _pca(rows, r)
    mu2, v2, _ = _pca(rows, max(1, r // 2), lambda z: (z - mu) @ v.T @ v + mu)
    out = np.full(w.n, np.nan)
    for a, b in _blocks(w.n, split - 1):
        z = _rows(view, scale, w, a, b)
        one = (z - mu) @ v.T @ v + mu
        two = (one - mu2) @ v2.T @ v2 + mu2
        out[a:b] = alpha * np.sqrt(((z - one) ** 2).sum(1)) + (1 - alpha) * np.sqrt(((z - two) ** 2).sum(1))
    return out


def symbol_order_score(values, m, split, letters=4, word=8):
    """Discord search by symbolic words, rarest first, with early abandoning: exact where not abandoned.

    Only the largest value per series is meant to be read.
    """
    view, scale, w = _normal(values, m)
    edges = {3: [-0.43, 0.43], 4: [-0.67, 0.0, 0.67], 5: [-0.84, -0.25, 0.25, 0.84]}[letters]
    parts = np.array_split(np.arange(m), word)
    code = np.zeros(w.n, dtype=np.int64)
    for a, b in _blocks(w.n):
        z = _rows(view, scale, w, a, b)
        for p in parts:
            code[a:b] = code[a:b] * letters + np.digitize(z[:, p].mean(1), edges)
    _, back, count = np.unique(code, return_inverse=True, return_counts=True)
    # Places of each word in order, one after the other; of a position's own word the last ones that end before it.
    places = np.argsort(back, kind="stable")
    first = np.cumsum(count) - count
    out, best = np.full(w.n, np.nan), 0.0
    tested = np.arange(split - 1, w.n)
    tested = tested[w.usable[tested]]
    order = tested[np.lexsort((tested, count[back[tested]]))]
    stop = np.searchsorted(back[places] * (w.n + 1) + places, back[order] * (w.n + 1) + np.maximum(order - m, -1), side="right")
    start = np.maximum(first[back[order]], stop - 16)
    for a, b in _blocks(len(order)):
        least = _least_of_word(w, order[a:b], places, start[a:b], stop[a:b], best)
        while len(left := np.flatnonzero(least >= best - NEAR)):
            # The best score only grows: what is under it now stays out, and of a piece searched at once few are in vain.
            piece = left[:PIECE]
            at = order[a + piece]
            scores = _nearest_before(w, at)
            for i, own, score, lo, hi in zip(at.tolist(), least[piece], scores, start[a + piece], stop[a + piece]):
                if np.isfinite(own):
                    q = w.query(i)
                    own = min(w.exactly(q, int(j)) for j in places[lo:hi] if w.usable[j])
                if own >= best and np.isfinite(score):
                    out[i] = score
                    best = max(best, score)
            least[piece] = -np.inf
    return out


def _least_of_word(w: Windows, at: np.ndarray, places: np.ndarray, start: np.ndarray, stop: np.ndarray, best: float) -> np.ndarray:
    """Least distance of windows to those at places[start:stop], the last first; some distance under best where there is one."""
    least, rest = np.full(len(at), np.inf), np.arange(len(at))
    own = w.vectors(at)[0]
    for t in range(1, 17):
        rest = rest[(stop[rest] - t >= start[rest]) & (least[rest] >= best - NEAR)]
        if not len(rest):
            break
        j = places[stop[rest] - t]
        d = np.sqrt(w.m) * np.sqrt(((own[rest] - w.vectors(j)[0]) ** 2).sum(axis=1))
        least[rest] = np.minimum(least[rest], np.where(w.usable[j], d, np.inf))
    return least


def _nearest_before(w: Windows, at: np.ndarray) -> np.ndarray:
    """Distance of each window to its nearest earlier one without overlap, infinity where there is none; all by matrix products."""
    out = np.full(len(at), np.inf)
    order = np.argsort(at, kind="stable")
    for part in np.array_split(order, 4):  # a late window's history is not searched for early ones
        if not len(part) or at[part[-1]] < w.m:
            continue
        vec = w.vectors(at[part])
        _, near = w.batch_nearest(vec, 0, int(at[part[-1]]) - w.m + 1, at[part] - w.m + 1)
        met = np.flatnonzero(near >= 0)
        out[part[met]] = w.sharpen_pairs(vec[:, met], near[met])
    return out


METHODS = {
    "normal_pattern": (normal_pattern_score, False), "amnesic_clusters": (amnesic_cluster_score, False), "forecast_residual": (forecast_residual_score, True),
    "pca_reconstruction": (pca_reconstruction_score, True), "ppca_likelihood": (ppca_likelihood_score, True), "two_stage_reconstruction": (two_stage_score, True),
    "symbol_order": (symbol_order_score, False)}


def baseline_scores(df: DataFrame, method: str, m: int | DataFrame, split: int) -> DataFrame:
    """Scores of tested positions of every series, one task a series. m may be one row per series (series_id, window)."""
    f, stand_in = METHODS[method]
    df = with_window(one_series(df).select("series_id", F.col("pos").cast("long").alias("pos"), F.col("value").cast("double").alias("value")), m)

    def run(table: pa.Table) -> pa.Table:
        m = own_window(table)
        values = dense_values(table, ["value"])
        s = f(values, m, split) if values.shape[1] >= max(m, split) + m else np.zeros(0)
        at = np.flatnonzero(np.isfinite(s))
        at = at[at >= split - 1]
        return pa.table({"series_id": pa.array([table.column("series_id")[0].as_py()] * len(at), pa.string()), "pos": at + 1, "score": s[at], "method": pa.array([method] * len(at), pa.string()), "stand_in": [stand_in] * len(at)})

    return df.groupBy("series_id").applyInArrow(run, SCORES)
