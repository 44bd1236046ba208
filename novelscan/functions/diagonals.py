"""Matrix profiles by diagonals: all pairs at one lag at once.

Products of a series with itself at a lag, summed over windows by running sums, give the
correlations of all window pairs at that lag. The least distance per window over a set of lags is
the profile: towards the past (left), the future (right) or both (full). Work is done in blocks that
stay in cache; any subset of lags gives an upper bound.
"""

from __future__ import annotations

import numpy as np

from .znorm import Windows

BLOCK = 4096
SCATTER = 2654435761


def lag_profile(w: Windows, lags: np.ndarray, *, left: bool = True, right: bool = False, first: int = 0, last: int | None = None, floor: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Least distance and neighbour of windows first..last-1 over the lags; (inf, -1) where none is usable.

    Only window pairs that both start at floor or later take part.
    """
    n, last = w.n, w.n if last is None else last
    best, near = np.full(n, np.inf), np.full(n, -1, dtype=np.int64)
    for lag in np.asarray(lags, dtype=np.int64).tolist():
        for lo in range(max(lag + floor, first if not right else floor), n if right else last, BLOCK):
            hi = min(n if right else last, lo + BLOCK)
            dist = lag_distances(w, lag, lo, hi)
            if left:
                better = dist <= best[lo:hi]
                better &= np.isfinite(dist)
                best[lo:hi][better] = dist[better]
                near[lo:hi][better] = (np.arange(lo - lag, hi - lag))[better]
            if right:
                better = dist < best[lo - lag : hi - lag]
                best[lo - lag : hi - lag][better] = dist[better]
                near[lo - lag : hi - lag][better] = (np.arange(lo, hi))[better]
    return best, near


def lag_distances(w: Windows, lag: int, lo: int, hi: int) -> np.ndarray:
    """Distances of windows lo..hi-1 to those ``lag`` before them."""
    m, dist = w.m, np.zeros(hi - lo)
    for d in range(w.dims):
        run = np.cumsum(w.x[d, lo : hi + m - 1] * w.x[d, lo - lag : hi - lag + m - 1])
        dots = run[m - 1 :].copy()
        dots[1:] -= run[: hi - lo - 1]
        dots -= m * w.mean[d, lo:hi] * w.mean[d, lo - lag : hi - lag]
        dots *= w.scale[d, lo:hi]
        dots *= w.scale[d, lo - lag : hi - lag]
        np.subtract(1.0, dots, out=dots)
        np.maximum(dots, 0.0, out=dots)
        dots *= 2.0 * m
        if w.any_flat:
            f, g = w.flat[d, lo:hi], w.flat[d, lo - lag : hi - lag]
            dots = np.where(f & g, 0.0, np.where(f | g, float(m), dots))
        dist = w.both(dist, np.sqrt(dots, out=dots))
    return dist if w._all_usable else np.where(w.usable[lo:hi] & w.usable[lo - lag : hi - lag], dist, np.inf)


def sharpen(w: Windows, best: np.ndarray, near: np.ndarray, block: int = 2048) -> np.ndarray:
    """The same distances recomputed pair by pair, without cancellation."""
    out, at = best.copy(), np.flatnonzero(near >= 0)
    view = [np.lib.stride_tricks.sliding_window_view(r, w.m) for r in w.x]
    for lo in range(0, len(at), block):
        i = at[lo : lo + block]
        j = near[i]
        total = 0.0
        for d in range(w.dims):
            a = (view[d][i] - w.mean[d, i][:, None]) * w.scale[d, i][:, None]
            b = (view[d][j] - w.mean[d, j][:, None]) * w.scale[d, j][:, None]
            dist = np.sqrt(w.m) * np.sqrt(((a - b) ** 2).sum(axis=1))
            f, g = w.flat[d, i], w.flat[d, j]
            total = w.both(total, np.where(f & g, 0.0, np.where(f | g, np.sqrt(w.m), dist)))
        out[i] = total
    return out


def profile(values: np.ndarray, m: int, *, side: str = "left", separation: int | None = None, split: int | None = None,
            lag: int | None = None, flat_policy: str = "skip", combine: str = "sum", fraction: float = 1.0, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Exact left, right or full profile, or an upper bound from a fraction of the diagonals.

    Diagonals come in an order scattered by a multiplicative hash of the lag and the seed, which any
    engine can repeat.
    """
    w = Windows(values, m, flat_policy, combine)
    sep = m if separation is None else separation
    lags = np.arange(max(sep, 1), min(w.n, (lag or w.n) + 1))
    if fraction < 1.0:
        lags = lags[np.argsort((lags * SCATTER + seed) % (1 << 32), kind="stable")][: int(np.ceil(fraction * len(lags)))]
    best, near = lag_profile(w, lags, left=side != "right", right=side != "left", first=max(0, (split or 1) - 1) if side == "left" else 0)
    return sharpen(w, best, near), near
