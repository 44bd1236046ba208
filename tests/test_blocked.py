"""Exact profiles by pairs of blocks against diagonals, and what is built on them."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from novelscan.operators import blocked, chunked, discords


def frame(spark, seed=3, n=1500):
    rng = np.random.default_rng(seed)
    x = np.cumsum(rng.normal(size=n))
    x[400:430] = 1.0  # flat windows
    x[900:960] = x[200:260]  # a distance of nearly nothing
    y = rng.random(n // 2)
    y[100] = np.nan
    rows = [("a", k + 1, float(v)) for k, v in enumerate(x)] + [("b", k + 1, None if np.isnan(v) else float(v)) for k, v in enumerate(y)] + [(None, k + 1, float(v)) for k, v in enumerate(x[:90])]
    return spark.createDataFrame(rows, "series_id string, pos long, value double")


@pytest.mark.parametrize("options", [{}, {"side": "full"}, {"side": "right"}, {"split": 700}, {"side": "full", "split": 301}, {"lag": 150}, {"separation": 5}, {"side": "full", "lag": 300, "separation": 40}])
def test_blocks_equal_diagonals(spark, options):
    df = frame(spark)
    rows = lambda p: {(r.series_id, r.pos): round(r.score, 6) for r in p.collect()}
    want = rows(discords.exact_profile(df, 16, long_points=None, **options))
    got = discords.exact_profile(df, 16, long_points=256, **options)
    assert "mapInArrow" in got._jdf.queryExecution().toString() or "MapInArrow" in got._jdf.queryExecution().toString()
    assert rows(got) == want and len(want) > 100


def test_own_windows(spark):
    df = frame(spark).where("series_id IS NOT NULL")
    m = spark.createDataFrame([("a", 12), ("b", 30)], "series_id string, window long")
    rows = lambda p: {(r.series_id, r.pos): round(r.score, 6) for r in p.collect()}
    assert rows(discords.exact_profile(df, m, side="full", long_points=256)) == rows(discords.exact_profile(df, m, side="full", long_points=None))


def test_gaps_are_refused(spark):
    df = frame(spark).where("series_id = 'a' AND pos <> 777")
    with pytest.raises(Exception, match="without gaps"):
        discords.exact_profile(df, 16, long_points=256).collect()


@pytest.mark.parametrize("split", [None, 301])
def test_full_discord_is_that_of_the_full_profile(spark, split):
    """With flat stretches, repeats and missing values; far fewer pairs than all are compared."""
    df = frame(spark, 7, 3000)
    told = lambda p: {(r.series_id, r.pos, round(r.score, 6)) for r in p.collect()}
    want = told(discords.top_discord(discords.exact_profile(df, 16, side="full", split=split, long_points=None), "score"))
    assert told(discords.full_discord(df, 16, split)) == want and len(want) >= 2
    sine = df.where("series_id = 'a'").select("pos", (100 * F.sin(F.col("pos") / 5) + F.col("value") % 1).alias("value"))
    scan = discords.left_discords(sine, 16, 301, side="both", block_lags=24)
    assert scan.agg(F.sum("points_searched")).first()[0] < 0.2 * 2700 * 3000
    assert told(discords.full_discord(sine, 16, 301)) == told(discords.top_discord(discords.exact_profile(sine, 16, side="full", split=301), "score"))


@pytest.mark.parametrize("combine", ["sum", "max"])
def test_long_series_of_two_dimensions_go_by_chunks(spark, combine):
    rng = np.random.default_rng(5)
    a, b = np.cumsum(rng.normal(size=(2, 1800)), axis=1)
    df = spark.createDataFrame([(k + 1, float(a[k]), float(b[k])) for k in range(1800)], "pos long, a double, b double")
    told = lambda p: [(r.pos, round(r.approx_score, 6), r.nn_pos) for r in discords.discord_records(p).orderBy("pos").collect()]
    options = dict(value_cols=["a", "b"], combine=combine)
    want = told(discords.left_discords(df, 16, 251, long_points=None, **options))
    long = discords.left_discords(df, 16, 251, long_points=500, **options)
    assert told(long) == want and len(want) > 3 and long.count() == 1800 - 15 - 250
    for size in (128, 300):
        assert told(chunked.chunked_profile(df, 16, 251, chunk_len=size, **options)) == want


def test_a_long_series_of_two_dimensions_is_not_refused(spark, monkeypatch):
    monkeypatch.setattr(discords, "MAX_GROUP_POINTS", 500)
    df = spark.range(1, 1200).select(F.col("id").alias("pos"), F.sin("id").alias("a"), F.cos(F.col("id") * F.col("id")).alias("b"))
    assert discords.left_discords(df, 16, 251, value_cols=["a", "b"], long_points=400).count() == 1199 - 15 - 250


def test_a_long_series_of_one_named_dimension_goes_by_chunks(spark):
    """The one dimension need not be called value."""
    rng = np.random.default_rng(5)
    df = spark.createDataFrame([(k + 1, float(a), 0.0) for k, a in enumerate(np.cumsum(rng.normal(size=1800)))], "pos long, a double, b double")
    told = lambda p: [(r.pos, round(r.approx_score, 6), r.nn_pos) for r in discords.discord_records(p).orderBy("pos").collect()]
    want = told(discords.left_discords(df, 16, 251, value_cols=["a"], long_points=None))
    assert told(discords.left_discords(df, 16, 251, value_cols=["a"], long_points=500)) == want and len(want) > 3


def test_symbol_order_by_places_of_words():
    """Scores told are exact distances to the nearest earlier window."""
    from novelscan.operators import baselines

    p = np.arange(1, 3001)
    x = 100 * np.sin(2 * np.pi * p / 64) + 10 * np.random.default_rng(2).random(3000)
    scored = baselines.symbol_order_score(x[None], 64, 501)
    profile = baselines.Windows(x[None], 64)
    at = np.flatnonzero(np.isfinite(scored))
    assert len(at) > 10 and all(abs(scored[i] - profile.nearest(profile.query(i), 0, i - 63)[0]) < 1e-9 for i in at)


@pytest.mark.parametrize("options", [{}, {"side": "full"}, {"side": "right", "split": 301}, {"side": "full", "split": 700, "lag": 2500}, {"separation": 5}])
def test_groups_leave_out_products_and_no_neighbour(options):
    """A rhythm with some noise, repeats and an odd stretch: bounds rule most products out; the profile is that of all pairs."""
    rng = np.random.default_rng(11)
    n, m = 4000, 32
    x = 100 * np.sin(2 * np.pi * np.arange(2 * n + m - 1) / 32) + 5 * rng.random(2 * n + m - 1)
    x[700:740] = rng.random(40)
    x[4500:4600] = x[200:300]
    x[5200:5260] = 7.0
    side, split, lag, sep = options.get("side", "left"), options.get("split", 1), options.get("lag"), options.get("separation", m)
    side_of = lambda k: blocked._Side(blocked.Windows(x[k * n : (k + 1) * n + m - 1], m), k * n + 1, n)
    for i, j in ((1, 0), (1, 1)):
        told = []
        for search in (blocked.nearest_of_pair, blocked.nearest_of_blocks):
            a, b = side_of(i), side_of(j)
            search(a, b, sep, lag, left=side != "right", right=side != "left", split=split)
            told.append([dict(zip(*(v.tolist() for v in own.rows(other, split)[:2]))) for own, other in ((a, b), (b, a))])
        for want, got in zip(*told):
            assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-7 for k in want)
        assert any(len(w) > 1000 for w in told[0])
    a, b = side_of(1), side_of(0)
    assert blocked.nearest_by_groups(a, blocked._Groups(b), b, m, None, np.arange(len(a.at))) < 0.3


@pytest.mark.parametrize("ablation", ["no_doubling", "no_abandon"])
@pytest.mark.parametrize("split, options", [(None, {}), (501, {}), (301, {"lag": 200}), (1, {"separation": 5})])
def test_scan_without_doubling_goes_by_blocks(spark, ablation, split, options):
    """Rows of the step by step scan: scores, bounds, running best and search work."""
    df = frame(spark)
    def rows(p):
        return {(r.series_id, r.pos): (r.status, *(None if v is None else round(v, 6) for v in (r.approx_score, r.upper_bound, r.bsf_after)), r.rounds) for r in p.collect()}
    want = discords.left_discords(df, 16, split, ablation=ablation, long_points=None, **options)
    got = discords.left_discords(df, 16, split, ablation=ablation, long_points=256, **options)
    assert "_points" in got._jdf.queryExecution().toString() and got.schema.simpleString() == want.schema.simpleString()
    assert rows(got) == rows(want)
    work = lambda p: {tuple(r) for r in p.groupBy("series_id").agg(F.sum("points_searched"), F.sum("kernel_calls")).collect()}
    assert work(got) == work(want)


def test_run_logs_count_what_runs_while_a_plan_is_made(spark):
    """Ablations search before their rows are read: that time counts, and the limit stops it."""
    import time

    from novelscan.operators import measures

    def slow():
        time.sleep(0.5)
        return spark.range(10)

    def endless():
        df = spark.range(8).repartition(8)
        df.mapInArrow(lambda batches: (time.sleep(20) or b for b in batches), "id long").count()
        return df

    row = measures.timed("slow", "w", 10, slow)
    assert row[4] >= 0.5 and row[9] == "ok"
    at = time.perf_counter()
    assert measures.timed("endless", "w", 10, endless, limit=1.0)[9] == "over time" and time.perf_counter() - at < 15


def test_ablations_take_one_plan_at_every_length(spark, monkeypatch):
    """What a run of the ablation log does must not depend on the length of the series."""
    from novelscan.operators import measures
    from novelscan.plans import workloads

    used: list[str] = []
    for module, name in ((chunked, "chunked_profile"), (blocked, "blocked_profile")):
        f = getattr(module, name)
        monkeypatch.setattr(module, name, lambda *a, f=f, name=name, **o: used.append(name) or f(*a, **o))
    logged = {}

    def timed(method, workload, n, run, **options):
        used.clear()
        df = run()
        logged[method, n] = list(used)
        if "status" in df.columns and (n, method) == (2800, "no_forward"):
            want = discords.left_discords(sine(None, None, None), 64, 2501, ablation="no_forward", long_points=None)
            told = lambda p: [(r.pos, round(r.approx_score, 6)) for r in discords.discord_records(p).orderBy("pos").collect()]
            assert told(df) == told(want)
        return (method, False, workload, n, 0.0, 0.0, 0, 0, 0, "ok", 0.0, 0.0, 0.0)

    def sine(s, d, name, repeat=1):
        return spark.range(1, 2800 * repeat + 1).select(F.lit("S5").alias("series_id"), F.col("id").alias("pos"), (F.sin(F.col("id") / 10) + (F.hash("id") % 100) / 900).alias("value"))

    monkeypatch.setattr(measures, "timed", timed)
    monkeypatch.setattr(workloads, "E_", sine)
    workloads.ablation(spark, None)
    plans = {"scan": "chunked_profile", "no_forward": "chunked_profile", "no_doubling": "blocked_profile", "no_abandon": "blocked_profile", "full_profile": "blocked_profile"}
    assert logged == {(k, n): [v] for k, v in plans.items() for n in (2800, 5600)}


@pytest.mark.parametrize("m, noise", [(64, 5.0), (24, 60.0)])
def test_symbol_order_compares_positions_together(monkeypatch, m, noise):
    """Rows of the search one position after the other, with few single comparisons."""
    from novelscan.operators import baselines

    rng = np.random.default_rng(4)
    x = 100 * np.sin(2 * np.pi * np.arange(6000) / 64) + noise * rng.exponential(size=6000)
    x[2000:2100], x[3000:3040], x[4000] = 7.0, 60.0, np.nan
    w, split = baselines.Windows(x[None], m), 501
    word = {}
    for i in range(w.n):
        z = (x[i : i + m] - x[i : i + m].mean()) / x[i : i + m].std() if w.usable[i] else np.zeros(m)
        word[i] = tuple(int(np.digitize(part.mean(), [-0.67, 0.0, 0.67])) for part in np.array_split(z, 8))
    places: dict = {}
    for i in range(w.n):
        places.setdefault(word[i], []).append(i)
    want, best = {}, 0.0
    for i in sorted((i for i in range(split - 1, w.n) if w.usable[i]), key=lambda i: (len(places[word[i]]), i)):
        own = [j for j in places[word[i]] if j <= i - m][-16:]
        if min((w.exactly(w.query(i), j) for j in own if w.usable[j]), default=np.inf) >= best and (d := w.nearest(w.query(i), 0, i - m + 1)[0]) < np.inf:
            want[i], best = d, max(best, d)
    calls = []
    for name in ("exactly", "nearest"):
        f = getattr(baselines.Windows, name)
        monkeypatch.setattr(baselines.Windows, name, lambda self, *a, f=f: calls.append(1) or f(self, *a))
    got = baselines.symbol_order_score(x[None], m, split)
    assert np.flatnonzero(np.isfinite(got)).tolist() == sorted(want) and all(abs(got[i] - d) < 1e-9 for i, d in want.items())
    assert len(want) > 20 and len(calls) < 0.6 * len(word)


def test_a_method_out_of_memory_does_not_end_the_archive(spark, monkeypatch):
    """Each method runs once; one that fails has its outcome and no accuracy, the others theirs."""
    from novelscan.operators import baselines
    from novelscan.plans import workloads

    calls = []

    def scores(x, k, m, split):
        calls.append(k)
        if k == "two":
            raise MemoryError
        return x.where("pos > 600").groupBy("series_id").agg(F.max("pos").alias("pos")).withColumn("score", F.lit(1.0))

    x = spark.range(1, 701).select(F.lit("0").alias("series_id"), F.col("id").alias("pos"), (F.sin(F.col("id") / 3) + (F.hash("id") % 10) / 90).alias("value"))
    monkeypatch.setattr(workloads, "_archive", lambda s, d: (x, 24))
    monkeypatch.setattr(baselines, "METHODS", {"one": (None, False), "two": (None, False)})
    monkeypatch.setattr(baselines, "baseline_scores", scores)
    rows = {r.method: r for r in workloads.archive_all_methods(spark, None).collect()}
    assert rows["two"].outcome == "out of memory" and rows["two"].accuracy is None and rows["two"].n_hit is None and rows["two"].n_series == 10
    assert all(rows[k].outcome == "ok" and rows[k].n_hit is not None for k in ("one", "left_scan", "left_scan_sharpened", "full_profile"))
    assert calls.count("two") == 1 and calls.count("one") == 2  # and once to train
    want = discords.top_discord(discords.left_discords(x, 24, 301))
    assert discords.left_discord(x, 24, 301).collect() == want.collect()
