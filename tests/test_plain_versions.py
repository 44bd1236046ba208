"""The scan's counters and the baselines against plain versions; what the run logs must show."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from novelscan.functions.znorm import Windows, pow2_at_least
from novelscan.operators import baselines, chunked, discords, measures
from novelscan.operators.scan import ScanOptions, scan_values

RNG = np.random.default_rng(21)
P = np.arange(900)
X = np.sin(2 * np.pi * P / 30) + 0.15 * RNG.normal(size=900)
X[600:615] = 0.9
M, SPLIT = 20, 301


@pytest.fixture(scope="module")
def series(spark):
    return spark.createDataFrame([(int(k + 1), float(v)) for k, v in enumerate(X)], "pos long, value double")


def normal_windows(x, m):
    v = np.lib.stride_tricks.sliding_window_view(x, m)
    return (v - v.mean(1, keepdims=True)) / v.std(1, keepdims=True)


def literal(x, m, split, factor=4):
    """Position by position, piece by piece."""
    z = normal_windows(x, m)
    n, piece, ahead = len(z), pow2_at_least(m) * factor, 4 * pow2_at_least(m)
    far = lambda i, js: [float(np.linalg.norm(z[i] - z[j])) for j in js]
    skip, best, rows, calls, points = set(), 0.0, [], 0, 0
    for i in range(split - 1, n):
        if i in skip:
            rows.append((i + 1, "pruned", 0))
            continue
        reach, hi, low, rounds, status = piece, i - m + 1, np.inf, 0, "exact"
        while hi > 0:
            lo = max(0, i - reach)
            if lo < hi:
                low = min(low, min(far(i, range(lo, hi))))
                calls, points, rounds, hi = calls + 1, points + hi - lo, rounds + 1, lo
                if low < best and hi > 0:
                    status = "abandoned"
                    break
            reach *= 2
        rows.append((i + 1, status, rounds))
        if status == "exact":
            best = max(best, low)
        after = range(i + m, min(n, i + ahead + 1))
        if len(after) and best > 0:
            calls, points = calls + 1, points + len(after)
            skip |= {j for j, d in zip(after, far(i, after)) if d < best}
    return rows, calls, points


def test_status_and_counts_equal_a_literal_scan(series):
    rows, calls, points = literal(X, M, SPLIT)
    profile = discords.left_discords(series, M, SPLIT)
    got = [(r.pos, r.status, r.rounds) for r in profile.orderBy("pos").collect()]
    assert got == rows
    told = measures.status_counts(profile).first()
    searched = [r for r in rows if r[1] != "pruned"]
    assert (told.tested, told.kernel_calls, told.points_searched) == (len(rows), calls, points)
    assert np.isclose(told.pruning_rate, 1 - len(searched) / len(rows)) and np.isclose(told.first_piece_rate, np.mean([r[2] == 1 for r in searched]))


def test_batched_blocks_keep_the_records():
    for x in (X, np.cumsum(RNG.normal(size=3000)), RNG.exponential(size=2500)):
        want, got = (scan_values(x, ScanOptions(m=M, split=SPLIT, block_lags=n))[0] for n in (0, 12))
        for out in (want, got):
            out["best"] = np.maximum.accumulate(np.where(out["status"] == "exact", out["score"], 0))
        rises = [[(int(p), round(float(b), 8)) for p, b, s in zip(o["pos"], o["best"], np.diff(o["best"], prepend=-1) > 0) if s] for o in (want, got)]
        assert rises[0] == rises[1]


def test_batch_nearest_equals_single_searches():
    two = np.stack([X, np.roll(X, 7) + 0.1 * RNG.normal(size=900)])
    holes = X.copy()
    holes[200:260] = 1.0
    holes[400] = np.nan
    for values, policy, combine in ((X, "skip", "sum"), (two, "skip", "sum"), (two, "skip", "max"), (holes, "skip", "sum"), (holes, "convention", "sum")):
        w = Windows(values, M, policy, combine)
        at = np.array([i for i in range(500, 560) if w.usable[i] and not w.flat[:, i].any()])
        d, j = w.batch_nearest(w.vectors(at), 0, w.n, at - M + 1, at - 350, block=100)
        for i, a, b in zip(at.tolist(), d, j):
            want, where = w.nearest(w.query(i), max(0, i - 350), i - M + 1)
            assert np.isclose(a, want, atol=1e-6) and np.isclose(w.exactly(w.query(i), int(b)), want, atol=1e-6)
        assert np.allclose(w.sharpen_pairs(w.vectors(at), j), [w.exactly(w.query(int(i)), int(b)) for i, b in zip(at, j)], atol=1e-9)


# ---- baselines --------------------------------------------------------------------------------


def scores(series, method):
    return {r.pos: r.score for r in baselines.baseline_scores(series, method, M, SPLIT).collect()}


def parts():
    z = normal_windows(X, M)
    return z, z[: SPLIT - 1 - M + 1], range(SPLIT - 1, len(z))


def compare(got, want):
    assert set(got) == {i + 1 for i in want} and np.allclose([got[i + 1] for i in want], list(want.values()), atol=1e-6)


def principal(train, r):
    mu = train.mean(0)
    _, s, v = np.linalg.svd(train - mu, full_matrices=False)
    return mu, v[:r], s**2 / (len(train) - 1)


def test_principal_components(series):
    z, train, tested = parts()
    mu, v, _ = principal(train, 6)
    compare(scores(series, "pca_reconstruction"), {i: float(np.linalg.norm((z[i] - mu) - (z[i] - mu) @ v.T @ v)) for i in tested})


def test_likelihood(series):
    z, train, tested = parts()
    mu, v, var = principal(train, 6)
    noise = max(float(np.concatenate([var[6:], np.zeros(M - len(var))]).mean()), 1e-3)
    cov = v.T @ np.diag(np.maximum(var[:6], noise) - noise) @ v + noise * np.eye(M)
    inv, logdet = np.linalg.inv(cov), np.linalg.slogdet(cov)[1]
    compare(scores(series, "ppca_likelihood"), {i: 0.5 * (logdet + M * np.log(2 * np.pi) + (z[i] - mu) @ inv @ (z[i] - mu)) for i in tested})


def test_two_stages(series):
    z, train, tested = parts()
    mu, v, _ = principal(train, 6)
    once = lambda a: (a - mu) @ v.T @ v + mu
    mu2, v2, _ = principal(once(train), 3)
    twice = lambda a: (once(a) - mu2) @ v2.T @ v2 + mu2
    compare(scores(series, "two_stage_reconstruction"), {i: 0.5 * np.linalg.norm(z[i] - once(z[i])) + 0.5 * np.linalg.norm(z[i] - twice(z[i])) for i in tested})


def test_forecaster(series):
    got, order = scores(series, "forecast_residual"), 32
    rows = [(X[k - order : k], X[k]) for k in range(order, order + SPLIT - order - 1)]
    a, y = np.array([r for r, _ in rows]), np.array([v for _, v in rows])
    mu, sd = a.mean(), a.std()
    a, y = (a - mu) / sd, (y - mu) / sd
    # Ridge regression as least squares with one more row a coefficient.
    coef = np.linalg.lstsq(np.vstack([a, np.eye(order)]), np.concatenate([y, np.zeros(order)]), rcond=None)[0]
    err = [0.0] * order + [abs((X[k] - mu) / sd - ((X[k - order : k] - mu) / sd) @ coef) for k in range(order, len(X))]
    compare(got, {i: float(np.mean(err[i : i + M])) for i in range(SPLIT - 1, len(X) - M + 1)})


def centroids(train, k=12):
    c = [train[i] for i in np.linspace(0, len(train) - 1, k).astype(int)]
    for _ in range(15):
        of = [int(np.argmin([np.linalg.norm(t - x) for x in c])) for t in train]
        c = [train[[j for j, o in enumerate(of) if o == g]].mean(0) if g in of else c[g] for g in range(k)]
    of = [int(np.argmin([np.linalg.norm(t - x) for x in c])) for t in train]
    return np.array(c), np.array([of.count(g) / len(train) for g in range(k)])


def test_normal_pattern(series):
    z, train, tested = parts()
    c, share = centroids(train)
    compare(scores(series, "normal_pattern"), {i: float(sum(s * np.linalg.norm(z[i] - x) for x, s in zip(c, share))) for i in tested})


def test_amnesic_clusters(series):
    z, train, tested = parts()
    c, share = centroids(train)
    want = {}
    for i in tested:
        d = np.array([np.linalg.norm(z[i] - x) for x in c])
        want[i] = float((d * share).sum() / share.sum())
        j = int(d.argmin())
        share = share * 0.999
        share[j] += 0.001
        c[j] = c[j] + 0.05 * (z[i] - c[j])
    compare(scores(series, "amnesic_clusters"), want)


def test_symbol_order_finds_the_left_discord(series):
    got = scores(series, "symbol_order")
    best = discords.top_discord(discords.exact_profile(series, M, split=SPLIT), "score").first()
    assert max(got, key=got.get) == best.pos and np.isclose(got[best.pos], best.score)


def test_rank_ensemble(series):
    some = [baselines.baseline_scores(series, k, M, SPLIT) for k in ("pca_reconstruction", "normal_pattern")]
    got = {r.pos: r.score for r in measures.rank_ensemble(some).collect()}
    tables = [{r.pos: r.score for r in s.collect()} for s in some]
    share = lambda t, p: sum(v < t[p] for v in t.values()) / (len(t) - 1)
    assert all(np.isclose(got[p], np.mean([share(t, p) for t in tables])) for p in list(got)[::37])


# ---- logs, limits, growth ---------------------------------------------------------------------


def test_a_run_over_its_limit_is_stopped(spark):
    def slow(batches):
        for b in batches:
            time.sleep(20)
            yield b

    at = time.perf_counter()
    row = measures.timed("slow", "none", 10, lambda: spark.range(10).mapInArrow(slow, "id long"), limit=2.0)
    assert row[9] == "over time" and time.perf_counter() - at < 15
    assert measures.timed("fast", "none", 10, lambda: spark.range(10), limit=20.0)[9] == "ok"


def test_ratios(spark):
    log = spark.createDataFrame(
        [("scan", False, "w", 100, 2.0, 50.0, 1, 1, 1, "ok", 0.0, 0.0, 2.0), ("other", True, "w", 100, 6.0, 16.7, 1, 1, 1, "ok", 0.0, 0.0, 6.0)], measures.RUN_LOG)
    assert measures.speed_up(log, "scan").first().speed_up == 3.0
    assert measures.cost_ratio(log, "other", "scan").first().ratio == 3.0
    assert {r.method: r.real_time_factor for r in measures.real_time_factor(log, 25.0).collect()}["scan"] == 2.0


def test_rings_grow_with_doublings_only(spark):
    walk = np.cumsum(np.random.default_rng(2).normal(size=12_000))
    df = spark.createDataFrame([(int(k + 1), float(v)) for k, v in enumerate(walk)], "pos long, value double")
    want = sorted((r.pos, round(r.approx_score, 6)) for r in discords.discord_records(discords.left_discords(df, 32, 501)).collect())
    for size in (500, 2000):
        told = {}
        got = sorted((r.pos, round(r.score, 6)) for r in chunked.chunked_records(df, 32, 501, chunk_len=size, told=told).collect())
        assert got == want and told["rings"] <= int(np.log2(12_000 / size)) + 1
    profile = discords.left_discords(df, 32, 501, long_points=4000)
    assert sorted((r.pos, round(r.approx_score, 6)) for r in discords.discord_records(profile).collect()) == want and profile.count() == 12_000 - 31 - 500
    for split in (501, 7000):
        exact = discords.exact_profile(df, 32, split=split)
        held = measures.bounds_hold(discords.left_discords(df, 32, split, long_points=4000), exact).agg(F.count(F.lit(1)).alias("n"), F.count_if("holds").alias("ok")).first()
        assert held.n == held.ok == 12_000 - 31 - split + 1


def test_a_long_history_before_the_split(spark, monkeypatch):
    monkeypatch.setattr(chunked, "HEAD_POINTS", 100)
    x = np.sin(np.arange(6000) / 9) + 0.2 * np.random.default_rng(3).normal(size=6000)
    df = spark.createDataFrame([(int(k + 1), float(v)) for k, v in enumerate(x)], "pos long, value double")
    for lag in (None, 900):
        want = sorted((r.pos, round(r.approx_score, 6)) for r in discords.discord_records(discords.left_discords(df, 24, 3001, lag=lag)).collect())
        got = sorted((r.pos, round(r.score, 6)) for r in chunked.chunked_records(df, 24, 3001, chunk_len=400, lag=lag).collect())
        assert got == want
    best = discords.top_discord(discords.left_discords(df, 24, 3001)).first()
    top = chunked.chunked_records(df, 24, 3001, chunk_len=400, guarantee="global").first()
    assert (top.pos, round(top.score, 6)) == (best.pos, round(best.score, 6))


def test_gaps_in_a_long_series_are_refused(spark):
    for rows in ([k for k in range(1, 400) if k != 77], [*range(1, 200), *range(301, 400)]):
        df = spark.createDataFrame([(k, float(k % 7)) for k in rows], "pos long, value double")
        with pytest.raises(Exception, match="without gaps"):
            chunked.chunked_records(df, 8, chunk_len=50).collect()


def test_look_ahead_tuning(series):
    rows = measures.tune_lookahead(series, M, SPLIT, [0, 64, 256]).collect()
    assert [r.lookahead for r in rows] == [0, 64, 256] and sum(r.fastest for r in rows) == 1
    assert rows[0].pruning_rate == 0 and rows[2].pruning_rate >= rows[1].pruning_rate


def test_a_failed_look_ahead_is_no_result(series, monkeypatch):
    """A run out of memory has its outcome, no rate, and is never the fastest, however soon it failed."""
    def scan(df, m, split, lookahead):
        if lookahead == 64:
            raise MemoryError
        return discords.left_discords(df, m, split, lookahead=lookahead)

    monkeypatch.setattr(measures, "left_discords", scan)
    rows = {r.lookahead: r for r in measures.tune_lookahead(series, M, SPLIT, [0, 64, 256]).collect()}
    assert [rows[k].outcome for k in (0, 64, 256)] == ["ok", "out of memory", "ok"]
    assert rows[64].pruning_rate is None and not rows[64].fastest and rows[0].fastest + rows[256].fastest == 1
    rows = measures.tune_lookahead(series, M, SPLIT, [64]).collect()
    assert not rows[0].fastest and rows[0].outcome == "out of memory"
