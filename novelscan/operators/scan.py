"""Left-discord scan of one series: exact for every running record, cheap elsewhere.

Positions are taken in order. A position is settled by the first of these that applies:

* an earlier position has been seen closer than the best score so far: it is skipped (``pruned``);
* going back in pieces of doubling reach, a neighbour closer than the best score so far turns up:
  its distance bounds the score (``abandoned``);
* the start of the history is reached: the least distance is the score (``exact``).

A settled position then looks ahead, over a bounded stretch, for windows closer to it than the best
score; those can hold no record. Records, and so the discord of every prefix, are those of the exact
left profile. The object is fed in parts and settles a position as soon as its look-ahead has
arrived; batch and streaming runs are the same computation.

Positions are counted from 1 outside of this module and from 0 in it.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..functions.diagonals import lag_distances
from ..functions.znorm import Windows, likely_lags, pow2_at_least

EXACT, ABANDONED, PRUNED, NONE = "exact", "abandoned", "pruned", "none"
ABLATIONS = ("full", "no_forward", "no_doubling", "no_abandon")


@dataclass
class ScanOptions:
    m: int
    split: int | None = None
    lookahead: int | str | None = None  # samples; None: 4p; "all": to the end of what is known
    lag: int | None = None  # only so many points back count as history
    k: int = 1
    overlap: str = "exclude"  # or "raw"
    side: str = "left"  # or "both"
    separation: int | None = None
    piece_factor: int = 4
    flat_policy: str = "skip"
    combine: str = "sum"  # of dimensions, or "max"
    ablation: str = "full"
    first_offsets: tuple[int, ...] = ()
    block_lags: int = 0  # so many likely lags are tried for whole blocks of positions first
    block: int = 8192
    prune: str = "triangle"  # with a reference: "triangle", "as_published" or "none"
    known: tuple[tuple[int, float], ...] = ()  # exact scores found elsewhere: (position from 0, score), in order
    grows: bool = True  # whether scores found here raise the best score; not where the history is only a part

    def __post_init__(self):
        if self.m < 3:
            raise ValueError("a window has three points at least")
        if self.ablation not in ABLATIONS or self.overlap not in ("exclude", "raw") or self.side not in ("left", "both"):
            raise ValueError("unknown option value")
        self.sep = self.m if self.separation is None else self.separation
        self.piece = pow2_at_least(self.m) * self.piece_factor
        self.ahead = 4 * pow2_at_least(self.m) if self.lookahead is None else (1 << 62) if self.lookahead == "all" else int(self.lookahead)
        if self.ablation in ("no_forward", "no_doubling", "no_abandon"):
            self.ahead = 0


@dataclass
class Threshold:
    """The score below which a position can be passed over: of the top k, overlapping or not."""

    k: int
    m: int
    overlap: str
    scores: list[tuple[float, int]] = field(default_factory=list)
    value: float = 0.0

    def add(self, score: float, pos: int) -> None:
        if self.k == 1:
            self.value = max(self.value, score)
            return
        self.scores.append((-score, pos))
        self.scores.sort()
        if self.overlap == "raw":
            self.scores = self.scores[: self.k]
            self.value = -self.scores[-1][0] if len(self.scores) == self.k else 0.0
            return
        # A pick hides at most two of any set without overlaps: with 2k - 1 of them, k remain.
        picked: list[tuple[float, int]] = []
        for s, p in self.scores:
            if all(abs(p - q) >= self.m for _, q in picked):
                picked.append((s, p))
                if len(picked) == 2 * self.k - 1:
                    self.value = -s
                    self.scores = [x for x in self.scores if x[0] <= s]
                    return


class LeftDiscordScan:
    def __init__(self, options: ScanOptions, reference: Windows | None = None):
        self.o, self.reference = options, reference
        self.values = np.zeros((0, 0))
        self.windows: Windows | None = None
        self.next = max(0, (options.split or 1) - 1)
        self.bsf = Threshold(options.k, options.m, options.overlap)
        self.record, self.last = 0.0, np.nan
        self.origin = 0  # points before values[0]; they are history that ``older`` can fetch
        self.older = None
        self._known = list(options.known)
        self.kernel_calls = self.points = 0
        self._bits = np.zeros(0, bool)
        self._bound = np.zeros(0)
        self._near = np.zeros(0, dtype=np.int64)

    # -- feeding -------------------------------------------------------------------------------

    def feed(self, values: np.ndarray, last: bool = False) -> dict[str, np.ndarray]:
        """Adds points (one row per dimension) and returns the positions that they settle."""
        values = np.atleast_2d(np.asarray(values, dtype=np.float64))
        self.values = values if not self.values.size else np.concatenate([self.values, values], axis=1)
        w = self.windows = Windows(self.values, self.o.m, self.o.flat_policy, self.o.combine)
        if w.n > len(self._bits):
            more = w.n - len(self._bits)
            self._bits = np.concatenate([self._bits, np.zeros(more, bool)])
            self._bound = np.concatenate([self._bound, np.full(more, np.inf)])
            self._near = np.concatenate([self._near, np.full(more, -1)])
        # Position i is settled when its window and the look-ahead after it are there.
        stop = w.n if last else min(w.n, self.values.shape[1] - self.o.m + 1 - min(self.o.ahead, 1 << 40))
        return self._run(max(stop, self.next))

    def _run(self, stop: int) -> dict[str, np.ndarray]:
        lo = self.next
        size = max(0, stop - lo)
        out = {"score": np.full(size, np.nan), "status": np.full(size, NONE, dtype=object), "bound": np.full(size, np.nan), "near": np.full(size, -1, dtype=np.int64), "bsf": np.empty(size), "rounds": np.zeros(size, dtype=np.int32)}
        usable, bits = self.windows.usable, self._bits
        i, settled, tried = lo, None, lo
        while i < stop:
            k = i - lo
            while self._known and self._known[0][0] < i:
                self.bsf.value = max(self.bsf.value, self._known.pop(0)[1])
            if self.o.block_lags and i >= tried:
                size_now = min(self.o.block, max(64, 2 * (i - lo))) if self.bsf.value > 0 else 16
                tried = min(stop, i + size_now)
                settled = self._try_lags(i, tried) if self.reference is None else None
            if settled is not None and settled[2][i - settled[3]]:
                best, near, far, base = settled
                end = tried if far[i - base :].all() else i + int(far[i - base :].argmin())
                out["score"][k : end - lo] = out["bound"][k : end - lo] = best[i - base : end - base]
                out["status"][k : end - lo] = ABANDONED
                out["near"][k : end - lo] = near[i - base : end - base]
                out["bsf"][k : end - lo] = self.bsf.value
                out["rounds"][k : end - lo] = 1
                self.last = float(best[end - 1 - base])
                i = end
                continue
            if bits[i]:
                free = bits[i:stop].argmin()  # the run of skipped positions
                end = stop if bits[i + free] else i + int(free)
                out["score"][k : end - lo] = self.last
                out["status"][k : end - lo] = PRUNED
                out["bound"][k : end - lo] = self._bound[i:end]
                out["near"][k : end - lo] = self._near[i:end]
                out["bsf"][k : end - lo] = self.bsf.value
                i = end
                continue
            if usable[i]:
                q = self.windows.query(i)
                score, near, status, rounds = self._backward(i, q) if self.reference is None else self._against_reference(q)
                if near >= 0:
                    if status == EXACT and score > self.bsf.value and self.o.grows:
                        self.bsf.add(score, i)
                        self.record = max(self.record, score)
                    out["score"][k], out["status"][k], out["bound"][k], out["near"][k], out["rounds"][k] = score, status, score, near, rounds
                    self.last = score
                    self._forward(i, q, score)
            out["bsf"][k] = self.bsf.value
            i += 1
        self.next = max(self.next, stop)
        out["pos"] = np.arange(lo, lo + size)
        return out

    def _try_lags(self, lo: int, hi: int) -> tuple | None:
        """Neighbours of positions lo..hi-1 at likely lags: (distance, neighbour, whether under the best score, lo).

        A neighbour under the best score so far disqualifies a position, whichever it is.
        """
        o, w, limit = self.o, self.windows, self.bsf.value
        if limit <= 0:
            return None
        past = self.values[0, max(0, lo - 8 * o.piece) : lo + o.m]
        best, near = np.full(hi - lo, np.inf), np.full(hi - lo, -1, dtype=np.int64)
        for lag in likely_lags(past, o.sep, min(lo, 4 * o.piece, o.lag or lo), o.block_lags).tolist():
            d = lag_distances(w, lag, lo, hi)
            better = d < best
            best[better], near[better] = d[better], (np.arange(lo, hi) - lag + self.origin)[better]
            self.kernel_calls += 1
            self.points += hi - lo
            if (best < limit).mean() > 0.995:
                break
        self._try_pieces(lo, hi, best, near, limit)
        return best, near, best < limit - 1e-6, lo

    def _try_pieces(self, lo: int, hi: int, best: np.ndarray, near: np.ndarray, limit: float, few: int = 4, most: int = 1 << 15) -> None:
        """Searches pieces of doubling reach for many positions at once, as long as many are left."""
        o, w = self.o, self.windows
        if w.any_flat and o.flat_policy == "convention":
            return
        step = max(512, o.piece)
        for a in range(lo, hi, step):
            b = min(hi, a + step)
            left = np.flatnonzero((best[a - lo : b - lo] >= limit - 1e-6) & w.usable[a:b] & ~self._bits[a:b]) + a
            reach, top = o.piece, b - o.sep
            while len(left) >= few and top > 0 and reach <= most:
                bottom = max(0, a - reach)
                if top > bottom:
                    floor = None if o.lag is None else left - o.lag
                    got, at = w.batch_nearest(w.vectors(left), bottom, top, left - o.sep + 1, floor)
                    self.kernel_calls += len(left)
                    self.points += len(left) * (top - bottom)
                    better = got < best[left - lo]
                    best[left[better] - lo], near[left[better] - lo] = got[better], at[better] + self.origin
                    left = left[got >= limit - 1e-6]
                top, reach = bottom, reach * 2

    # -- the two directions --------------------------------------------------------------------

    def _nearest(self, w: Windows, q, lo: int, hi: int) -> tuple[float, int]:
        """Least distance among windows lo..hi-1 and where it is, counted from the series' start."""
        self.kernel_calls += 1
        self.points += hi - lo
        if w is self.reference:
            return w.nearest(q, lo, hi)
        found = (np.inf, -1)
        if lo < 0:  # windows that begin before what is kept here
            last = min(hi, 0)
            part = np.concatenate([self.older(lo + self.origin, min(last + self.o.m - 1, 0) + self.origin), self.values[0, : max(0, last + self.o.m - 1)]])
            d, j = Windows(part, self.o.m, self.o.flat_policy).nearest(q, 0, last - lo)
            found, lo = (d, j + lo + self.origin if j >= 0 else -1), 0
        if hi > lo:
            d, j = w.nearest(q, lo, hi)
            if j >= 0 and not found[0] <= d:
                found = d, j + self.origin
        return found

    def _backward(self, i: int, q) -> tuple[float, int, str, int]:
        o, w = self.o, self.windows
        floor, top = max(-self.origin, i - o.lag) if o.lag is not None else -self.origin, i - o.sep + 1
        if top <= floor:
            best, near, rounds = np.inf, -1, 0
            if o.side == "left":
                return best, near, NONE, 0
        else:
            best, near, rounds = np.inf, -1, 0
            for off in o.first_offsets:  # likely places first; the answer stays the same
                if floor <= i - off < top:
                    best, near = min((best, near), self._nearest(w, q, i - off, i - off + 1))
                    if best < self.bsf.value and o.ablation != "no_abandon":
                        return best, near, ABANDONED, 1
            reach, hi = o.piece, top
            if o.ablation in ("no_doubling", "no_abandon"):
                reach = i + self.origin + 1
            while hi > floor:
                lo = max(floor, i - reach)
                if lo < hi:
                    got = self._nearest(w, q, lo, hi)
                    if got[0] <= best:
                        best, near = got
                    rounds += 1
                    hi = lo
                    if best < self.bsf.value and hi > floor:
                        return best, near, ABANDONED, rounds
                reach *= 2
        if o.side == "both" and (best >= self.bsf.value):
            lo, reach = i + o.sep, o.piece
            while lo < w.n:
                hi = min(w.n, i + reach + 1)
                if hi > lo:
                    got = self._nearest(w, q, lo, hi)
                    if got[0] < best:
                        best, near = got
                    rounds += 1
                    lo = hi
                    if best < self.bsf.value and lo < w.n:
                        return best, near, ABANDONED, rounds
                reach *= 2
        elif o.side == "both":
            return best, near, ABANDONED, rounds
        return best, near, EXACT if near >= 0 else NONE, rounds

    def _against_reference(self, q) -> tuple[float, int, str, int]:
        r, best, near, rounds, hi, reach = self.reference, np.inf, -1, 0, self.reference.n, self.o.piece
        while hi > 0:
            lo = max(0, self.reference.n - reach)
            got = self._nearest(r, q, lo, hi)
            if got[0] <= best:
                best, near = got
            rounds, hi, reach = rounds + 1, lo, reach * 2
            if best < self.bsf.value and hi > 0:
                return best, near, ABANDONED, rounds
        return best, near, EXACT if near >= 0 else NONE, rounds

    def _forward(self, i: int, q, score: float) -> None:
        o, limit = self.o, self.bsf.value
        if self.reference is not None:
            if o.prune == "none":
                return
            if o.prune == "triangle":  # a window near this one is nearly as near to the reference
                limit -= score
        lo, hi = i + o.m, min(self.windows.n, i + min(o.ahead, self.windows.n) + 1)
        if o.lag is not None:
            hi = min(hi, i + o.lag + 1)
        if hi <= lo or limit <= 0:
            return
        self.kernel_calls += 1
        self.points += hi - lo
        d = self.windows.distances(q, lo, hi)
        close = d < limit
        if close.any():
            self._bits[lo:hi] |= close
            d = d + score if self.reference is not None else d
            better = close & (d < self._bound[lo:hi])
            self._bound[lo:hi][better] = d[better]
            if self.reference is None:
                self._near[lo:hi][better] = i + self.origin


def scan_values(values: np.ndarray, options: ScanOptions, reference: Windows | None = None) -> tuple[dict[str, np.ndarray], LeftDiscordScan]:
    s = LeftDiscordScan(options, reference)
    return s.feed(values, last=True), s
