"""Distances between z-normalised windows: one query against a stretch of a series, in numpy.

Windows are compared after removing their mean and dividing by their population standard deviation,
so distances lie in [0, 2*sqrt(m)]. A flat window (no deviation) has no z-normalised form: by the
policy ``skip`` it takes no part, by ``convention`` two flat windows are at distance 0 and a flat
and another one at sqrt(m), by ``raise`` it is an error. Windows with a NaN take no part.
"""

from __future__ import annotations

import numpy as np

FLAT_POLICIES = ("skip", "convention", "raise")
COMBINE = {"sum": np.add, "max": np.maximum}
_DIRECT = 512  # window length up to which direct products beat transforms, whatever the stretch (measured)
_BLOCK = 1 << 17


def pow2_at_least(m: int) -> int:
    return 1 << max(0, int(m - 1).bit_length())


def rolling_moments(x: np.ndarray, m: int, block: int = 1 << 15) -> tuple[np.ndarray, np.ndarray]:
    """Mean and population deviation of every window; sums start anew in each block, around its mean."""
    n = len(x) - m + 1
    if n <= 0:
        return np.zeros(0), np.zeros(0)
    mean, sd = np.empty(n), np.empty(n)
    for lo in range(0, n, block):
        hi = min(n, lo + block)
        part = x[lo : hi + m - 1]
        shift = part.mean()
        part = part - shift
        s = np.concatenate([[0.0], np.cumsum(part)])
        q = np.concatenate([[0.0], np.cumsum(part * part)])
        mu = (s[m:] - s[:-m]) / m
        mean[lo:hi] = mu + shift
        sd[lo:hi] = np.sqrt(np.maximum((q[m:] - q[:-m]) / m - mu * mu, 0.0))
    return mean, sd


def flat_windows(x: np.ndarray, m: int, sd: np.ndarray) -> np.ndarray:
    """Windows whose values are all equal, or equal to rounding."""
    same = np.concatenate([[0], np.cumsum(np.diff(x) == 0)])
    exact = same[m - 1 :] - same[: len(x) - m + 1] == m - 1 if m > 1 else np.ones(len(x), bool)
    return exact | (sd <= 1e-10 * max(1.0, float(np.abs(x).max(initial=0.0))))


def transform_products(x: np.ndarray, query: np.ndarray, size: int) -> np.ndarray:
    """Products of a query with every window of x, by transforms of so many points; a power of two is fastest."""
    m, n = len(query), len(x) - len(query) + 1
    out, step = np.empty(n), size - m + 1
    spectrum = np.fft.rfft(query[::-1], size)
    for at in range(0, n, step):
        got = np.fft.irfft(np.fft.rfft(x[at : at + size], size) * spectrum, size)[m - 1 : m - 1 + step]
        out[at : at + step] = got[: min(step, n - at)]
    return out


class Windows:
    """All windows of one or more aligned series: rows of ``values`` are dimensions.

    Distances are summed over dimensions; with ``combine="max"`` (ours) the largest counts.
    """

    def __init__(self, values: np.ndarray, m: int, flat_policy: str = "skip", combine: str = "sum"):
        if m < 3:
            raise ValueError("a window has three points at least")
        if flat_policy not in FLAT_POLICIES:
            raise ValueError(f"flat_policy is one of {FLAT_POLICIES}")
        if combine not in COMBINE:
            raise ValueError(f"combine is one of {tuple(COMBINE)}")
        self.both = COMBINE[combine]
        raw = np.atleast_2d(np.asarray(values, dtype=np.float64))
        self.m, self.policy, self.dims = m, flat_policy, raw.shape[0]
        self.n = max(0, raw.shape[1] - m + 1)
        bad = ~np.isfinite(raw).all(axis=0)
        x = np.where(np.isfinite(raw), raw, 0.0)
        centre = np.array([[r[~bad].mean() if (~bad).any() else 0.0] for r in x])
        self.x = np.ascontiguousarray(np.where(bad, 0.0, x - centre))
        moments = [rolling_moments(r, m) for r in self.x]
        self.mean, self.sd = np.array([a for a, _ in moments]), np.array([b for _, b in moments])
        count = np.concatenate([[0], np.cumsum(bad)])
        whole = count[m:] - count[:-m] == 0 if self.n else np.zeros(0, bool)
        self.flat = np.array([flat_windows(r, m, s) for r, s in zip(self.x, self.sd)]) if self.n else np.zeros((self.dims, 0), bool)
        if flat_policy == "raise" and (self.flat & whole).any():
            raise ValueError("the series has flat windows")
        self.usable = whole & (~self.flat.any(axis=0) if flat_policy != "convention" else True)
        self._all_usable = bool(self.usable.all())
        with np.errstate(divide="ignore"):
            self.scale = np.where(self.flat, 0.0, 1.0 / (np.sqrt(m) * np.where(self.flat, 1.0, self.sd)))
        self.any_flat = bool(self.flat.any())

    def _dots(self, d: int, query: np.ndarray, lo: int, hi: int) -> np.ndarray:
        """Products of the query with windows lo..hi-1 of one dimension."""
        part, m = self.x[d, lo : hi + self.m - 1], self.m
        if m <= _DIRECT or hi - lo < m:
            return np.correlate(part, query, "valid")
        size = max(min(_BLOCK, pow2_at_least(len(part))), pow2_at_least(2 * m))
        return transform_products(part, query, size)

    def query(self, i: int) -> list[tuple[np.ndarray, bool]]:
        """Window i per dimension, centred and at unit length; and whether it is flat."""
        return [((self.x[d, i : i + self.m] - self.mean[d, i]) * self.scale[d, i], bool(self.flat[d, i])) for d in range(self.dims)]

    def distances(self, query: list[tuple[np.ndarray, bool]], lo: int, hi: int) -> np.ndarray:
        """Distances of a query to windows lo..hi-1; infinity where a window takes no part."""
        total = None
        for d, (q, flat) in enumerate(query):
            sq = self._dots(d, q, lo, hi)
            sq *= self.scale[d, lo:hi]
            np.subtract(1.0, sq, out=sq)
            np.maximum(sq, 0.0, out=sq)
            sq *= 2.0 * self.m
            if self.any_flat:
                f = self.flat[d, lo:hi]
                sq = np.where(f, 0.0 if flat else float(self.m), float(self.m) if flat else sq)
            np.sqrt(sq, out=sq)
            total = sq if total is None else self.both(total, sq)
        return total if self._all_usable else np.where(self.usable[lo:hi], total, np.inf)

    def exactly(self, query: list[tuple[np.ndarray, bool]], j: int) -> float:
        """One distance without cancellation."""
        total = 0.0
        for (q, flat), (w, other) in zip(query, self.query(j)):
            one = 0.0 if flat and other else np.sqrt(self.m) if flat or other else np.sqrt(self.m) * float(np.linalg.norm(q - w))
            total = float(self.both(total, one))
        return total

    def nearest(self, query: list[tuple[np.ndarray, bool]], lo: int, hi: int) -> tuple[float, int]:
        """Least distance among windows lo..hi-1 and the earliest window that has it; (inf, -1) if there is none."""
        if hi <= lo:
            return np.inf, -1
        d = self.distances(query, lo, hi)
        k = int(d.argmin())
        if not np.isfinite(d[k]):
            return np.inf, -1
        close = np.flatnonzero(d <= d[k] + max(1e-6, 1e-6 * d[k]))
        if len(close) == 1:
            return self.exactly(query, lo + k), lo + k
        sharp = [self.exactly(query, lo + int(c)) for c in close[:64]]
        best = min(sharp)
        return best, lo + int(close[next(i for i, s in enumerate(sharp) if s <= best + 1e-9)])


    def vectors(self, at: np.ndarray) -> np.ndarray:
        """Windows at the given places, centred and at unit length: dimensions x places x m."""
        out = np.empty((self.dims, len(at), self.m))
        for d in range(self.dims):
            view = np.lib.stride_tricks.sliding_window_view(self.x[d], self.m)
            out[d] = (view[at] - self.mean[d, at, None]) * self.scale[d, at, None]
        return out

    def batch_nearest(self, queries: np.ndarray, lo: int, hi: int, top: np.ndarray | None = None, floor: np.ndarray | None = None,
                      block: int = 4096) -> tuple[np.ndarray, np.ndarray]:
        """Nearest of windows lo..hi-1 to each of many queries, by matrix products; (inf, -1) where there is none.

        queries are those of ``vectors``, of windows that are not flat. top and floor limit the windows
        of a query: floor <= window < top. Distances carry the rounding of a difference of
        correlations; ``sharpen_pairs`` gives them without it.
        """
        n = queries.shape[1]
        best, near = np.full(n, np.inf), np.full(n, -1, dtype=np.int64)
        for a in range(lo, hi, block):
            b = min(hi, a + block)
            total = None
            for d in range(self.dims):
                view = np.lib.stride_tricks.sliding_window_view(self.x[d], self.m)[a:b]
                r = queries[d] @ np.ascontiguousarray(view).T
                r *= self.scale[d, a:b]
                if self.dims > 1:
                    np.subtract(1.0, r, out=r)
                    np.maximum(r, 0.0, out=r)
                    np.sqrt(r, out=r)
                    total = r if total is None else self.both(total, r)
                else:
                    total = -r
                if self.any_flat and self.policy == "convention":
                    total[:, self.flat[d, a:b]] = np.sqrt(0.5) if self.dims > 1 else -0.5  # a flat window is at sqrt(m)
            place = np.arange(a, b)
            if not self._all_usable:
                total[:, ~self.usable[a:b]] = np.inf
            if top is not None and b > top.min():
                total[place[None, :] >= top[:, None]] = np.inf
            if floor is not None and a < floor.max():
                total[place[None, :] < floor[:, None]] = np.inf
            k = total.argmin(axis=1)
            found = total[np.arange(n), k]
            dist = np.sqrt(2.0 * self.m) * found if self.dims > 1 else np.sqrt(2.0 * self.m * np.maximum(1.0 + found, 0.0))
            better = dist < best
            best[better], near[better] = dist[better], k[better] + a
        return best, near

    def sharpen_pairs(self, queries: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Distances of queries to one window each, without cancellation."""
        own = self.vectors(at)
        dist = np.sqrt(self.m) * np.sqrt(((queries - own) ** 2).sum(axis=2))
        if self.any_flat:
            dist = np.where(self.flat[:, at], np.sqrt(float(self.m)), dist)
        return self.both.reduce(dist, axis=0)


def znorm_distance(a: np.ndarray, b: np.ndarray) -> float:
    """Distance of two windows; NaN where either is flat or not finite."""
    a, b = np.asarray(a, float), np.asarray(b, float)
    if len(a) != len(b) or not (np.isfinite(a).all() and np.isfinite(b).all()) or a.std() == 0 or b.std() == 0:
        return float("nan")
    return float(np.linalg.norm((a - a.mean()) / a.std() - (b - b.mean()) / b.std()))


def autocorrelation(x: np.ndarray, hi: int) -> np.ndarray:
    """Autocorrelation at lags 0..hi, by transforms; the mean is left in."""
    n = len(x)
    f = np.fft.rfft(x, pow2_at_least(2 * n))
    return np.fft.irfft(f * np.conj(f))[: min(hi, n - 1) + 1]


def estimate_window(x: np.ndarray, lo: int = 10, hi: int = 1000, default: int = 1000, demean: bool = False) -> tuple[int, float]:
    """Lag of the highest inner peak of the autocorrelation in [lo, hi], with its coefficient; default where there is none."""
    x = np.asarray(x, float)
    if demean and len(x):
        x = x - x.mean()
    if len(x) < lo + 2 or not (x @ x):
        return default, float("nan")
    r = autocorrelation(x, hi) / float(x @ x)
    r = r[lo:]
    inner = np.flatnonzero((r[1:-1] > r[:-2]) & (r[1:-1] > r[2:])) + 1
    if not len(inner):
        return default, float("nan")
    best = inner[int(np.argmax(r[inner]))]
    return int(lo + best), float(r[best])


def likely_lags(x: np.ndarray, lo: int, hi: int, count: int) -> np.ndarray:
    """Lags in [lo, hi] at which a stretch most resembles itself: peaks of its autocorrelation, best first."""
    if count <= 0 or hi < lo or len(x) <= lo:
        return np.zeros(0, dtype=np.int64)
    x = np.nan_to_num(x - np.nanmean(x))
    hi = min(hi, len(x) - 1)
    n = len(x)
    r = autocorrelation(x, hi) / (1 - np.arange(hi + 1) / (n + 1.0))  # as many products at every lag
    inner = np.flatnonzero((r[1:-1] >= r[:-2]) & (r[1:-1] > r[2:])) + 1
    inner = inner[(inner >= lo) & (inner <= hi)]
    best = inner[np.argsort(-r[inner], kind="stable")][: max(1, 3 * count // 4)]
    spread = np.unique(np.geomspace(max(lo, 1), max(hi, lo, 1), count).astype(np.int64))  # for series without a rhythm
    return np.concatenate([best, spread[~np.isin(spread, best)]])[:count]
