import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from novelscan.functions.diagonals import profile
from novelscan.functions.znorm import Windows, autocorrelation, estimate_window, likely_lags, pow2_at_least, rolling_moments, znorm_distance
from novelscan.operators.scan import ScanOptions, scan_values


def brute(x, m, sep, split=0, lag=None, both=False):
    """Left (or full) profile from all pairs."""
    view = np.lib.stride_tricks.sliding_window_view(x, m)
    sd = view.std(axis=1)
    ok = np.isfinite(sd) & (sd > 0)
    z = np.where(ok[:, None], (view - view.mean(axis=1)[:, None]) / np.where(ok, sd, 1)[:, None], 0)
    d = np.sqrt(((z[:, None] - z[None]) ** 2).sum(axis=2))
    gap = np.arange(len(z))[:, None] - np.arange(len(z))[None]
    use = ((gap >= sep) & (gap <= (lag or len(x)))) | (both & (gap <= -sep))
    use &= ok[:, None] & ok[None]
    out = np.where(use.any(axis=1), np.where(use, d, np.inf).min(axis=1), np.nan)
    out[:split] = np.nan
    return out


def records(pos, score):
    out, best = [], -1.0
    for p, s in zip(pos, score):
        if s == s and s > best + 1e-9:
            best = s
            out.append((int(p), round(float(s), 5)))
    return out


def exact_records(r):
    keep = r["status"] == "exact"
    return records(r["pos"][keep], r["score"][keep])


RNG = np.random.default_rng(0)
NOISE = RNG.normal(size=260)
WAVE = np.sin(np.arange(400) / 3.0) + 0.1 * RNG.normal(size=400)
WALK = np.cumsum(RNG.normal(size=300))


@pytest.mark.parametrize("m", [3, 7, 8, 9, 15, 16, 17])
@pytest.mark.parametrize("offset", [0.0, 1e6])
def test_kernel_against_pairs(m, offset):
    x = NOISE + offset
    w = Windows(x, m)
    d = w.distances(w.query(50), 0, w.n)
    want = [znorm_distance(x[50 : 50 + m], x[j : j + m]) for j in range(w.n)]
    assert np.allclose(d, want, atol=1e-4 if offset else 1e-6)


def test_kernel_by_transforms():
    x = np.cumsum(np.random.default_rng(1).normal(size=5000))
    w = Windows(x, 257)
    d = w.distances(w.query(1000), 0, w.n)
    assert np.allclose(d[::97], [znorm_distance(x[1000:1257], x[j : j + 257]) for j in range(0, w.n, 97)], atol=1e-5)


def test_moments_and_powers():
    mu, sd = rolling_moments(NOISE + 1e9, 16)
    assert np.allclose(sd, [NOISE[i : i + 16].std() for i in range(len(sd))], atol=1e-5) and np.allclose(mu - 1e9, [NOISE[i : i + 16].mean() for i in range(len(mu))], atol=1e-5)
    assert [pow2_at_least(k) for k in (1, 2, 3, 64, 65)] == [1, 2, 4, 64, 128]


@pytest.mark.parametrize("x", [NOISE, WAVE, WALK])
@pytest.mark.parametrize("options", [{}, {"lookahead": 0}, {"lookahead": "all"}, {"lookahead": 5}, {"block_lags": 6, "block": 32}, {"piece_factor": 1}, {"ablation": "no_doubling"}, {"ablation": "no_abandon"}, {"separation": 11}, {"first_offsets": (19, 40)}])
def test_records_equal_exact(x, options):
    m, split = 12, 61
    want = brute(x, m, options.get("separation", m), split - 1)
    got, _ = scan_values(x, ScanOptions(m=m, split=split, **options))
    assert exact_records(got) == records(np.arange(len(want)), want)
    keep = (got["status"] != "none")
    exact = want[got["pos"][keep]]
    assert (exact <= got["bound"][keep] + 1e-6).all()
    over = (got["status"] == "pruned") | (got["status"] == "abandoned")
    assert (got["bound"][over] <= got["bsf"][over] + 1e-6).all()


@pytest.mark.parametrize("lag", [12, 20, 90, 10**9])
def test_lag(lag):
    want = brute(WAVE, 12, 12, 60, lag)
    for extra in ({}, {"block_lags": 5, "block": 16}):
        got, _ = scan_values(WAVE, ScanOptions(m=12, split=61, lag=lag, **extra))
        assert exact_records(got) == records(np.arange(len(want)), want)


def test_two_sided():
    want = brute(WAVE, 12, 12, 60, both=True)
    got, _ = scan_values(WAVE, ScanOptions(m=12, split=61, side="both"))
    best = max(exact_records(got), key=lambda r: r[1])
    assert best[1] == round(float(np.nanmax(want)), 5)


@pytest.mark.parametrize("k", [2, 3, 5])
def test_top_k(k):
    want = brute(WALK, 12, 12, 60)
    got, _ = scan_values(WALK, ScanOptions(m=12, split=61, k=k, overlap="raw"))
    keep = got["status"] == "exact"
    assert np.allclose(np.sort(got["score"][keep])[::-1][:k], np.sort(want[np.isfinite(want)])[::-1][:k], atol=1e-6)
    got, _ = scan_values(WALK, ScanOptions(m=12, split=61, k=k))

    def greedy(pos, score):
        left, out = {int(p): s for p, s in zip(pos, score) if s == s}, []
        while left and len(out) < k:
            p = max(left, key=lambda q: (round(left[q], 7), -q))
            out.append((p, round(float(left[p]), 5)))
            left = {q: s for q, s in left.items() if abs(q - p) >= 12}
        return out

    keep = got["status"] == "exact"
    assert greedy(got["pos"][keep], got["score"][keep]) == greedy(np.arange(len(want)), want)


def test_multidimensional_sum():
    x = np.array([NOISE, RNG.permutation(NOISE)])
    got, _ = scan_values(x, ScanOptions(m=10, split=41))
    n = x.shape[1] - 9
    want = [min(sum(znorm_distance(r[i : i + 10], r[j : j + 10]) for r in x) for j in range(i - 9)) for i in range(40, n)]
    assert exact_records(got) == records(np.arange(40, n), want)


@pytest.mark.parametrize("prune", ["triangle", "none", "as_published"])
@pytest.mark.parametrize("concat", [False, True])
def test_reference(prune, concat):
    parts = [WAVE[:60], WAVE[70:130], NOISE[:30]]
    ref = np.concatenate([np.concatenate([p, [] if concat else [np.nan]]) for p in parts])
    got, _ = scan_values(WAVE, ScanOptions(m=12, split=150, prune=prune), Windows(ref, 12))
    pool = [p[j : j + 12] for p in ([np.concatenate(parts)] if concat else parts) for j in range(len(p) - 11)]
    want = [min(znorm_distance(WAVE[i : i + 12], r) for r in pool) for i in range(149, len(WAVE) - 11)]
    best = max(exact_records(got), key=lambda r: r[1])
    if prune != "as_published":
        assert best == max(records(np.arange(149, 149 + len(want)), want), key=lambda r: r[1])


def test_published_reference_pruning_can_miss_the_maximum():
    """Two alike novel shapes close together: the rule by distance to the series drops the second, larger one."""
    rng = np.random.default_rng(5)
    ref = np.sin(np.arange(200) / 3.0)
    found = 0
    for _ in range(40):
        shape = rng.normal(size=12)
        x = np.concatenate([np.sin(np.arange(30) / 3.0), shape, np.sin(np.arange(14) / 3.0), shape + 0.25 * rng.normal(size=12), np.sin(np.arange(30) / 3.0)])
        a, b = (max(exact_records(scan_values(x, ScanOptions(m=12, prune=p), Windows(ref, 12))[0]), key=lambda r: r[1])[1] for p in ("triangle", "as_published"))
        assert b <= a
        found += b < a
    assert found > 0


def test_profiles():
    for side, both in (("left", False), ("full", True)):
        got, near = profile(NOISE, 9, side=side)
        want = brute(NOISE, 9, 9, both=both)
        ok = np.isfinite(want)
        assert np.allclose(got[ok], want[ok], atol=1e-6)
        assert all(abs(znorm_distance(NOISE[i : i + 9], NOISE[j : j + 9]) - got[i]) < 1e-6 for i, j in enumerate(near) if j >= 0)
    right, _ = profile(NOISE, 9, side="right")
    mirrored, _ = profile(NOISE[::-1].copy(), 9, side="left")
    assert np.allclose(right[:-9], mirrored[::-1][:-9], atol=1e-6)


def test_edges():
    empty = scan_values(np.zeros(5), ScanOptions(m=8))[0]
    assert len(empty["pos"]) == 0
    one, _ = scan_values(NOISE[:16], ScanOptions(m=8))
    assert list(one["status"]) == ["none"] * 8 + ["exact"]
    flat, _ = scan_values(np.ones(50), ScanOptions(m=8))
    assert set(flat["status"]) == {"none"}
    same, _ = scan_values(np.ones(50), ScanOptions(m=8, flat_policy="convention"))
    assert np.nanmax(same["score"]) == 0
    mixed, _ = scan_values(np.concatenate([np.ones(20), NOISE[:20]]), ScanOptions(m=8, flat_policy="convention"))
    assert np.isclose(np.nanmax(mixed["score"]), np.sqrt(8))
    with pytest.raises(ValueError):
        scan_values(np.ones(50), ScanOptions(m=8, flat_policy="raise"))
    with pytest.raises(ValueError):
        ScanOptions(m=2)
    x = NOISE.copy()
    x[100] = np.nan
    got, _ = scan_values(x, ScanOptions(m=8, split=61))
    assert all(s == "none" for p, s in zip(got["pos"], got["status"]) if 93 <= p <= 100) and exact_records(got) == records(np.arange(253), brute(x, 8, 8, 60))
    twice = np.concatenate([WALK[:50], WALK[:50]])
    got, _ = scan_values(twice, ScanOptions(m=10, split=51))
    assert abs(got["score"][0]) < 1e-9 and got["near"][0] == 0
    assert len(scan_values(NOISE, ScanOptions(m=8, split=1000))[0]["pos"]) == 0


@settings(max_examples=25, deadline=None)
@given(st.floats(0.1, 50), st.floats(-1e3, 1e3), st.integers(0, 10**6))
def test_scale_and_shift_change_nothing(a, b, seed):
    x = np.cumsum(np.random.default_rng(seed).normal(size=150))
    one, two = (scan_values(y, ScanOptions(m=10, split=40))[0] for y in (x, a * x + b))
    a, b = exact_records(one), exact_records(two)
    assert [r[0] for r in a] == [r[0] for r in b] and np.allclose([r[1] for r in a], [r[1] for r in b], atol=1e-4)


def test_clean_tail_keeps_the_discord():
    x = np.sin(2 * np.pi * np.arange(2000) / 40) + 0.01 * RNG.normal(size=2000)
    x[900:920] += 1.0
    longer = np.concatenate([x, np.sin(2 * np.pi * np.arange(2000, 5000) / 40) + 0.01 * RNG.normal(size=3000)])
    best = [max(exact_records(scan_values(y, ScanOptions(m=40, split=400))[0]), key=lambda r: r[1]) for y in (x, longer)]
    assert best[0] == best[1] and 860 <= best[0][0] <= 920


def test_fed_in_parts_is_the_same():
    from novelscan.operators.scan import LeftDiscordScan

    for ahead in (0, 16, 64):
        whole, _ = scan_values(WAVE, ScanOptions(m=12, split=61, lookahead=ahead))
        scan, parts = LeftDiscordScan(ScanOptions(m=12, split=61, lookahead=ahead)), []
        for lo in range(0, len(WAVE), 37):
            parts.append(scan.feed(WAVE[lo : lo + 37]))
        parts.append(scan.feed(np.zeros((1, 0)), last=True))
        joined = {k: np.concatenate([p[k] for p in parts]) for k in ("pos", "status", "score", "near")}
        assert (joined["pos"] == whole["pos"]).all() and (joined["status"] == whole["status"]).all() and np.allclose(joined["score"], whole["score"], equal_nan=True, atol=1e-8)


def test_bounded_history_online():
    from novelscan.streaming.online import OnlineScan

    x = np.tile(WAVE, 6)
    want, _ = scan_values(x, ScanOptions(m=12, split=61, lag=100, lookahead=32))
    online, got = OnlineScan(ScanOptions(m=12, split=61, lag=100, lookahead=32)), []
    for lo in range(0, len(x), 91):
        got.append(online.push(np.arange(lo + 1, min(len(x), lo + 91) + 1), x[lo : lo + 91]))
    pos, score = np.concatenate([g["pos"] for g in got]), np.concatenate([g["score"] for g in got])
    assert (pos == want["pos"][: len(pos)]).all() and np.allclose(score, want["score"][: len(pos)], equal_nan=True, atol=1e-7)
    assert online.scan.values.shape[1] < 1000


def test_window_estimate():
    assert estimate_window(np.sin(2 * np.pi * np.arange(5000) / 64))[0] == 64
    assert estimate_window(np.arange(5.0)) [0] == 1000
    assert 64 in likely_lags(np.sin(2 * np.pi * np.arange(1000) / 64), 10, 200, 4)
    assert np.isclose(autocorrelation(NOISE, 5)[3], (NOISE[3:] * NOISE[:-3]).sum())
